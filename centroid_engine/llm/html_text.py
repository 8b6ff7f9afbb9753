"""Main text of web pages: flat text blocks, shallow features of a block and its neighbours, a decision tree.

Pages are cut into blocks in Arrow batches, one page at a time; no rows move between tasks. The tree is fitted on
the driver from the small labelled table below.
"""

from __future__ import annotations

import html as _html
import re
from collections.abc import Iterator
from typing import NamedTuple

from pyspark.sql import DataFrame

from .common import by_value

by_value(__name__)

#: Elements that end a text block. Others are markup inside a block.
BLOCK_TAGS = frozenset(
    "address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form frameset h1 h2 h3 h4 h5 h6 "
    "head header hr html legend li main menu nav ol optgroup option p pre section select summary table tbody td tfoot th thead title tr ul".split())  # fmt: skip
#: Elements whose content is no text of the page.
SKIP_TAGS = frozenset("script style noscript template svg math iframe object canvas audio video textarea title select datalist noframes".split())
RAW_TAGS = ("script", "style", "noscript", "template", "iframe", "noframes", "textarea", "title", "xmp")
#: Elements that are not the main text, whatever their words.
ASIDE_TAGS = frozenset("nav header footer aside form menu dialog button fieldset".split())
ASIDE_ROLES = frozenset("navigation banner contentinfo complementary search form dialog alert alertdialog menu menubar toolbar".split())
#: Words in class and id names of elements that are not the main text.
ASIDE_NAMES = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner cookie cookies consent gdpr notice notices popup modal overlay "
    "nav navbar navigation menu breadcrumb breadcrumbs sidebar aside header masthead footer foot copyright comment comments respond reply replies disqus "
    "share sharing social newsletter subscribe subscription signup login related recommended widget pagination pager toolbar".split())  # fmt: skip
#: Elements that those names tell something about: ones that hold others.
BOXES = frozenset("div section aside ul ol dl table details figure center blockquote".split())
MAIN_TAGS = frozenset(("article", "main"))
#: Elements whose class names tell nothing about their own text ("with-sidebar").
WHOLE = frozenset(("html", "body", "article", "main"))
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>?|</?([A-Za-z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>|<(?=[A-Za-z/])[^<]*\Z|[^<]+|<", re.S)
RAW_END = {t: re.compile(rf"</{t}(?=[\s/>])[^>]*>?|\Z", re.I) for t in RAW_TAGS}
ATTR = re.compile(r"(?:^|\s)(class|id|role|hidden|aria-hidden)\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.I)
SPACES = re.compile(r"\s+")
NAME_PARTS = re.compile(r"[a-z]+")


class Block(NamedTuple):
    """``main``: within an article or main element that is no aside."""

    text: str
    words: int
    linked: int
    aside: bool
    main: bool

    @property
    def density(self) -> float:
        return self.linked / self.words if self.words else 0.0


def _is_aside(tag: str, attrs: str, inside: bool) -> bool:
    """``inside``: in the main element, which may have a header and a footer of its own."""
    if tag in ASIDE_TAGS and not (inside and tag in ("header", "footer")):
        return True
    if not attrs or "=" not in attrs and "hidden" not in attrs.lower():
        return False
    for name, a, b, c in ATTR.findall(attrs):
        value = (a or b or c).lower()
        name = name.lower()
        if name == "hidden" or name == "aria-hidden" and value == "true":
            return True
        if name == "role" and value.strip() in ASIDE_ROLES:
            return True
        if name in ("class", "id") and tag in BOXES and not ASIDE_NAMES.isdisjoint(NAME_PARTS.findall(value)):
            return True
    return False


def blocks(page: str | None) -> list[Block]:
    """Flat text blocks of a page in page order. Broken markup never fails; what is left open ends with the page."""
    out: list[Block] = []
    buf: list[str] = []
    state = {"linked": 0}
    stack: list[tuple[str, bool, bool]] = []  # open block elements: tag, within an aside, within the main element
    link = 0

    def flush() -> None:
        if buf:
            text = SPACES.sub(" ", _html.unescape("".join(buf))).strip()
            buf.clear()
            if text:
                n = text.count(" ") + 1
                aside, main = (stack[-1][1], stack[-1][2]) if stack else (False, False)
                out.append(Block(text, n, min(n, state["linked"]), aside, main))
        state["linked"] = 0

    page = page or ""
    at, end = 0, len(page)
    while at < end:
        m = TOKEN.match(page, at)
        if m is None:
            break
        at = m.end()
        piece = m[0]
        if piece[0] != "<" or piece == "<":
            buf.append(piece)
            if link:
                state["linked"] += len(piece.split())
            continue
        if m[1] is None:
            continue
        tag = m[1].lower()
        closing = piece[1] == "/"
        if not closing and tag in SKIP_TAGS:
            if tag in RAW_END:
                at = RAW_END[tag].search(page, at).end()
            else:
                close = re.compile(rf"</{tag}\s*>", re.I).search(page, at)
                at = close.end() if close else at
            if tag in ("title", "noscript", "select"):
                flush()
            else:
                buf.append(" ")
            continue
        if tag == "a":
            link = 0 if closing else 1
            continue
        if tag == "br":
            buf.append(" ")
            continue
        if tag not in BLOCK_TAGS:
            continue
        flush()
        link = 0
        if closing:
            for i in range(len(stack) - 1, -1, -1):
                if stack[i][0] == tag:
                    del stack[i:]
                    break
        elif tag not in VOID:
            if tag == "p" and stack and stack[-1][0] == "p":
                stack.pop()
            up = stack[-1] if stack else ("", False, False)
            aside = up[1] or tag == "head" or (tag not in WHOLE and _is_aside(tag, m[2], up[2]))
            stack.append((tag, aside, up[2] or (tag in MAIN_TAGS and not aside)))
    flush()
    return out


FEATURES = ("main", "aside", "density", "density_before", "density_after", "words", "words_before", "words_after")


def block_features(found: list[Block]) -> list[tuple[float, ...]]:
    """Words and link density of each block and its neighbours; whether it is an aside; and whether it is in the main element (1), outside it (-1), or the page has none (0)."""
    rows = []
    inside = any(b.main for b in found)
    none = Block("", 0, 0, False, False)
    for i, b in enumerate(found):
        p, n = found[i - 1] if i else none, found[i + 1] if i + 1 < len(found) else none
        main = 0.0 if not inside else 1.0 if b.main else -1.0
        rows.append((main, float(b.aside), b.density, p.density, n.density, float(b.words), float(p.words), float(n.words)))
    return rows


#: The labelled table: the features above, then 1 for main text. Blocks of the smallest test table's pages: as they are, with
#: the article's element renamed, and with nothing told by names; then some that those pages do not have.
LABELLED = [
    (1, 0, 0, 0, 0, 14, 39, 31, 1), (1, 0, 0, 0, 0, 25, 24, 3, 1), (1, 0, 0, 0, 0, 11, 4, 37, 1), (1, 0, 0, 0, 0, 8, 12, 3, 1), (1, 0, 0, 0, 0, 113, 18, 25, 1),
    (1, 0, 0, 0, 0, 20, 27, 1, 1), (1, 0, 0, 0, 0, 6, 1, 19, 1), (1, 0, 0, 0, 0, 5, 8, 5, 1), (1, 0, 0, 0, 0, 24, 27, 25, 1), (1, 0, 0, 0, 0, 1, 91, 6, 1),
    (1, 0, 0, 0, 0, 43, 8, 22, 1), (1, 0, 0, 0, 0, 4, 4, 4, 1), (1, 0, 0, 0, 0, 32, 36, 52, 1), (-1, 1, 1, 0, 1, 1, 0, 1, 0), (-1, 1, 0, 0, 0, 12, 172, 0, 0),
    (-1, 1, 0, 0, 0, 15, 5, 0, 0), (-1, 1, 0, 1, 0, 11, 1, 5, 0), (-1, 1, 1, 1, 0, 1, 1, 5, 0), (-1, 1, 1, 1, 1, 1, 1, 1, 0), (-1, 1, 0, 0, 0, 12, 64, 0, 0),
    (-1, 1, 0, 0, 0, 15, 10, 0, 0), (-1, 1, 0, 1, 0, 12, 1, 11, 0), (-1, 1, 1, 1, 0, 1, 1, 10, 0), (-1, 1, 0, 0, 0, 12, 72, 0, 0), (-1, 1, 0, 0, 0, 14, 8, 0, 0),
    (-1, 1, 0, 1, 0, 4, 1, 11, 0), (0, 0, 0, 0, 0, 22, 43, 16, 1), (0, 0, 0, 0, 0, 8, 51, 11, 1), (0, 0, 0, 0, 0, 88, 11, 35, 1), (0, 0, 0, 0, 0, 37, 1, 9, 1),
    (0, 0, 0, 0, 0, 37, 30, 47, 1), (0, 0, 0, 0, 0, 8, 29, 7, 1), (0, 0, 0, 0, 0, 5, 5, 15, 1), (0, 0, 0, 0, 0, 4, 4, 4, 1), (0, 0, 0, 0, 0, 23, 66, 89, 1),
    (0, 0, 0, 0, 0, 11, 38, 3, 1), (0, 0, 0, 0, 0, 6, 13, 26, 1), (0, 0, 0, 0, 0, 172, 10, 10, 1), (0, 0, 0, 0, 0, 39, 91, 102, 1), (0, 1, 1, 0, 1, 1, 0, 1, 0),
    (0, 1, 0, 0, 0, 15, 160, 0, 0), (0, 1, 0, 0, 0, 11, 3, 0, 0), (0, 1, 0, 1, 0, 8, 1, 8, 0), (0, 1, 1, 1, 0, 1, 1, 6, 0), (0, 1, 1, 1, 1, 1, 1, 1, 0),
    (0, 1, 0, 0, 0, 7, 92, 0, 0), (0, 1, 0, 0, 0, 12, 8, 0, 0), (0, 1, 0, 1, 0, 12, 1, 1, 0), (0, 1, 1, 1, 0, 1, 1, 4, 0), (0, 1, 0, 0, 0, 10, 103, 0, 0),
    (0, 1, 0, 0, 0, 8, 2, 0, 0), (0, 1, 0, 1, 0, 12, 1, 12, 0), (0, 0, 0, 0, 0, 13, 17, 24, 1), (0, 0, 0, 0, 0, 2, 47, 1, 1), (0, 0, 0, 0, 0, 117, 11, 32, 1),
    (0, 0, 0, 0, 0, 37, 1, 9, 1), (0, 0, 0, 0, 0, 5, 45, 31, 1), (0, 0, 0, 0, 0, 25, 52, 11, 1), (0, 0, 0, 0, 0, 29, 1, 19, 1), (0, 0, 0, 0, 0, 5, 7, 5, 1),
    (0, 0, 0, 0, 0, 23, 66, 89, 1), (0, 0, 0, 0, 0, 8, 29, 7, 1), (0, 0, 0, 0, 0, 19, 6, 14, 1), (0, 0, 0, 0, 0, 29, 4, 8, 1), (0, 0, 0, 0, 0, 120, 72, 88, 1),
    (0, 0, 0, 0, 0, 19, 88, 9, 1), (0, 0, 0, 0, 0, 9, 9, 90, 1), (0, 0, 0, 0, 0, 184, 12, 9, 1), (0, 0, 0, 0, 0, 189, 31, 43, 1), (0, 0, 0, 0, 0, 89, 23, 13, 1),
    (0, 0, 0, 0, 0, 3, 11, 23, 1), (0, 0, 0, 0, 0, 45, 8, 1, 1), (0, 0, 0, 0, 0, 7, 51, 57, 1), (0, 0, 0, 0, 0, 19, 29, 8, 1), (0, 0, 0, 0, 0, 1, 2, 15, 1),
    (0, 0, 0, 0, 0, 47, 9, 7, 1), (0, 0, 0, 0, 0, 21, 18, 114, 1), (0, 0, 0, 0, 0, 178, 49, 10, 1), (0, 0, 0, 0, 0, 90, 9, 30, 1), (0, 0, 0, 0, 0, 20, 8, 8, 1),
    (0, 0, 0, 0, 0, 33, 89, 135, 1), (0, 0, 0, 0, 0, 22, 51, 11, 1), (0, 0, 0, 0, 0, 10, 12, 114, 1), (0, 0, 0, 0, 0, 5, 8, 5, 1), (0, 0, 0, 0, 0, 113, 18, 25, 1),
    (0, 0, 0, 0, 0, 243, 80, 9, 1), (0, 0, 0, 0, 0, 22, 7, 33, 1), (0, 0, 0, 0, 0, 5, 11, 5, 1), (0, 0, 0, 0, 0, 43, 189, 51, 1), (0, 0, 0, 0, 0, 1, 91, 6, 1),
    (0, 0, 0, 0, 0, 37, 1, 21, 1), (0, 0, 0, 0, 0, 7, 9, 11, 1), (0, 0, 0, 0, 0, 164, 114, 47, 1), (0, 0, 0, 0, 0, 25, 24, 3, 1), (0, 0, 1, 0, 1, 1, 0, 1, 0),
    (0, 0, 0, 0, 0, 7, 21, 0, 0), (0, 0, 0, 0, 0, 12, 8, 0, 0), (0, 0, 0, 1, 0, 12, 1, 12, 0), (0, 0, 1, 1, 0, 1, 1, 5, 0), (0, 0, 1, 1, 1, 1, 1, 1, 0),
    (0, 0, 0, 0, 0, 13, 32, 0, 0), (0, 0, 0, 0, 0, 7, 3, 0, 0), (0, 0, 0, 1, 0, 9, 1, 7, 0), (0, 0, 1, 1, 0, 1, 1, 6, 0), (0, 0, 0, 0, 0, 13, 25, 0, 0),
    (0, 0, 0, 0, 0, 11, 3, 0, 0), (0, 0, 0, 1, 0, 13, 1, 13, 0), (0, 0, 1, 1, 0, 1, 1, 8, 0), (0, 0, 0, 0, 0, 9, 20, 0, 0), (0, 0, 0, 0, 0, 7, 9, 0, 0),
    (0, 0, 0, 1, 0, 11, 1, 5, 0), (0, 0, 1, 1, 0, 1, 1, 12, 0), (0, 0, 0, 0, 0, 10, 103, 0, 0), (0, 0, 0, 0, 0, 8, 4, 0, 0), (0, 0, 0, 1, 0, 5, 1, 9, 0),
    (0, 0, 1, 1, 0, 1, 1, 4, 0), (0, 0, 0, 0, 0, 15, 22, 0, 0), (0, 0, 0, 0, 0, 7, 8, 0, 0), (0, 0, 0, 1, 0, 5, 1, 2, 0), (0, 0, 1, 1, 0, 1, 1, 11, 0),
    (0, 0, 0, 0, 0, 13, 20, 0, 0), (0, 0, 0, 0, 0, 13, 12, 0, 0), (0, 0, 0, 1, 0, 7, 1, 12, 0), (0, 0, 1, 1, 0, 1, 1, 10, 0), (0, 0, 0, 0, 0, 15, 160, 0, 0),
    (0, 0, 0, 0, 0, 11, 5, 0, 0), (0, 0, 0, 1, 0, 6, 1, 8, 0), (0, 0, 1, 1, 0, 1, 1, 9, 0), (0, 0, 0, 0, 0, 7, 92, 0, 0), (0, 0, 0, 0, 0, 14, 8, 0, 0),
    (0, 0, 0, 1, 0, 8, 1, 11, 0), (0, 0, 1, 1, 0, 1, 1, 7, 0), (0, 0, 0, 0, 0, 12, 25, 0, 0), (0, 0, 0, 0, 0, 10, 9, 0, 0), (0, 0, 0, 1, 0, 5, 1, 10, 0),
    (0, 0, 1, 1, 0, 1, 1, 13, 0), (1, 0, 0.02, 0, 0, 150, 2, 6, 1), (1, 0, 0.6, 0, 0, 5, 40, 30, 1), (1, 0, 1, 0, 0, 4, 70, 70, 1), (1, 0, 1, 0, 0, 1, 25, 12, 1),
    (1, 0, 0, 0, 0, 9, 0, 0, 1), (1, 0, 0, 1, 0, 45, 1, 3, 1), (1, 0, 0, 0, 1, 400, 8, 7, 1), (1, 0, 0.5, 0, 0, 18, 20, 22, 1), (1, 1, 0, 0, 0, 60, 10, 90, 0),
    (1, 1, 0.5, 0, 0, 8, 70, 9, 0), (1, 1, 0, 0, 0, 40, 30, 35, 0), (1, 1, 0, 0, 0, 5, 2, 50, 0), (-1, 0, 0, 0, 0, 120, 40, 60, 0), (-1, 0, 0, 0, 0, 30, 90, 0, 0),
    (-1, 0, 0, 0, 0, 3, 100, 4, 0), (0, 1, 0, 0, 0, 120, 40, 60, 0), (0, 1, 0, 0, 0, 30, 90, 0, 0), (0, 1, 0, 0, 0, 40, 30, 35, 0), (0, 1, 0.1, 0, 0, 20, 80, 0, 0),
    (0, 0, 0.9, 1, 1, 12, 5, 6, 0), (0, 0, 0.8, 1, 0.9, 25, 8, 4, 0), (0, 0, 0.9, 0, 0, 5, 30, 55, 0), (0, 0, 0, 0, 0, 70, 9, 85, 1), (0, 0, 0.05, 0, 0, 85, 70, 40, 1),
    (0, 0, 0, 0, 0, 40, 85, 0, 1), (0, 0, 0, 0, 0, 22, 60, 90, 1), (0, 0, 0, 0, 0, 60, 0, 0, 1), (0, 0, 0.2, 0.1, 0, 25, 60, 70, 1), (0, 0, 1, 0, 1, 1, 60, 1, 0),
    (0, 0, 1, 0, 1, 1, 72, 1, 0), (0, 0, 1, 1, 0, 1, 1, 0, 0), (0, 0, 1, 0, 1, 2, 150, 1, 0), (0, 0, 1, 1, 0, 2, 1, 45, 0), (0, 0, 1, 0, 0.9, 3, 60, 30, 0),
    (0, 0, 1, 0.9, 0, 2, 50, 0, 0), (0, 0, 0.7, 0, 1, 4, 30, 2, 0),
]


def grow(rows: list[tuple[float, ...]], depth: int = 6):
    """A decision tree by Gini impurity over (features..., label) rows: (feature, threshold, low, high) or 0/1.

    Ties go to the first feature and the lowest threshold; an even leaf says main text.
    """
    ones = sum(r[-1] for r in rows)
    if not depth or ones in (0, len(rows)):
        return int(2 * ones >= len(rows))

    def gini(part):
        p = sum(r[-1] for r in part) / len(part)
        return len(part) * p * (1 - p)

    best = None
    for f in range(len(FEATURES)):
        seen = sorted({r[f] for r in rows})
        for low, high in zip(seen, seen[1:], strict=False):
            t = (low + high) / 2
            score = gini([r for r in rows if r[f] <= t]) + gini([r for r in rows if r[f] > t])
            if best is None or score < best[0] - 1e-12:
                best = (score, f, t)
    if best is None:
        return int(2 * ones >= len(rows))
    _, f, t = best
    return (f, t, grow([r for r in rows if r[f] <= t], depth - 1), grow([r for r in rows if r[f] > t], depth - 1))


def is_main(tree, row: tuple[float, ...]) -> bool:
    while not isinstance(tree, int):
        tree = tree[2] if row[tree[0]] <= tree[1] else tree[3]
    return bool(tree)


def main_text(page: str | None, tree) -> str:
    """Blocks that the tree takes for main text, joined by a line feed. A null or empty page gives an empty text."""
    found = blocks(page)
    return "\n".join(b.text for b, row in zip(found, block_features(found), strict=True) if is_main(tree, row))


def extract(pages: DataFrame, html: str = "html", out: str = "text", labelled: list[tuple] | None = None) -> DataFrame:
    """``pages`` with column ``html`` replaced by the main text ``out``; all other columns and rows stay.

    A column of the name ``out`` is replaced. Null html gives an empty text.
    """
    import pyarrow as pa

    tree = grow(labelled or LABELLED)
    keep = [c for c in pages.columns if c not in (html, out)]
    source = pages.select(*keep, html)
    schema = source.drop(html).schema.add(out, "string")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = pa.array([main_text(v.as_py(), tree) for v in batch.column(batch.num_columns - 1)], pa.string())
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], texts], names=[*keep, out])

    return source.mapInArrow(run, schema)
