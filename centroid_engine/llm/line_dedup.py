"""Fuzzy line deduplication: candidates by shared pieces, edit similarity over characters, one occurrence per connected group.

Equal normalised lines are one class from the start, so the join sees each text of a line once. Two short lines within
``e`` edits share one of e + 1 pieces of the longer, near the same place: all such pairs are found (pigeonhole). Longer
lines meet where they have the same MinHash of their runs of fourteen characters; the README states with what
probability, and why blocks of one SimHash could not do it. The SimHash sorts out chance meetings.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .across import links_across, with_partners
from .common import by_value, cut, discard, fixed_filter, may_hold
from .components import components
from .edits import within

by_value(__name__)

EDIT_PERCENT = 90
CHUNK_CHARS, TURN_CHARS = 300_000, 32_000


LANE_RUNS = 255
#: Runs of so many characters, so many MinHashes of MARK_BYTES each (the last byte: where the run begins, in parts of
#: PLACES of the line); the first characters of words that make the SimHash.
GRAM, MARKS, MARK_BYTES, SIM_GRAM = 14, 16, 6, 4
PLACES = 256
#: Counts of the characters of a line, by their last bits, and the columns of eight bytes that hold them.
BAG = 32
BAG_COLS = [f"b{i}" for i in range(BAG // 8)]
#: Lines that meet are compared in full if their SimHashes differ in at most so many of 64 bits.
SIM_BITS = 24
#: Lines that allow at most so many edits meet by their pieces.
PIECE_EDITS = 3
#: Lines of which a task of the scan sends the classes on together; pairs of rows that are looked at together.
TURN_LINES, TURN_PAIRS = 50_000, 200_000
#: Rows of a block up to which rows without a partner are left out before the components are known.
SMALL_BLOCK = 256
#: What travels of a line, of a class of equal lines, of a piece, of a class in a block, of two classes to compare. Many go
#: as the bytes of one value, so that Spark moves few rows.
LINE = [("doc", "<i8"), ("line", "<i4"), ("size", "<i4"), ("key", "<i8"), ("more", "<i8")]
CLASS = [("node", "<i8"), ("doc", "<i8"), ("sim", "<i8"), ("size", "<i4"), ("marks", "u1", (MARKS * MARK_BYTES,)), ("bag", "u1", (BAG,))]
PIECE = [("node", "<i8"), ("key", "<u8")]
SHARED = [("block", "<u8"), ("node", "<i8"), ("doc", "<i8"), ("sim", "<i8"), ("size", "<i4"), ("place", "<i2"), ("slot", "<i2"), ("bag", "u1", (BAG,))]
EDGE = [("a", "<i8"), ("b", "<i8"), ("doc_a", "<i8"), ("doc_b", "<i8")]


def _folded_slowly(text: str) -> str:
    return re.sub(r"\d", "0", re.sub(r"[^\w\n]|_", " ", text.casefold()))


#: Byte for byte, for texts of Latin letters: what the slow way makes of each (sharp s and micro are seen to apart).
FOLD = bytes(c if c in (0xB5, 0xDF) else ord(_folded_slowly(chr(c))) for c in range(256))
#: Typographic marks that Latin texts hold besides.
TYPOGRAPHIC = "\u2018\u2019\u201c\u201d\u201e\u2013\u2014\u2026\u2039\u203a\u2022\u20ac"


def folded(text: str) -> str:
    """A text in lower case, all but letters and digits as spaces, never two in a row (line feeds stay); runs of digits become one 0."""
    try:
        raw = text.encode("latin-1")
    except UnicodeEncodeError:
        for c in TYPOGRAPHIC:
            text = text.replace(c, " ")
        try:
            raw = text.encode("latin-1")
        except UnicodeEncodeError:
            raw = None
    if raw is None or b"\xb5" in raw:
        out = _folded_slowly(text)
    else:
        out = raw.translate(FOLD).replace(b"\xdf", b"ss").decode("latin-1")
    while "00" in out:
        out = out.replace("00", "0")
    while "  " in out:
        out = out.replace("  ", " ")
    return out


def normalise(line: str) -> str:
    return folded(line).strip()


def simhashes(h, starts, ends):
    """64-bit SimHashes of the lines whose run hashes are h[start:end] (none empty): the majority of each bit.

    Eight bits are counted at once in the byte lanes of one integer, over pieces of at most 255 runs.
    """
    import numpy as np

    sizes = ends - starts
    pieces = -(-sizes // LANE_RUNS)
    first = np.cumsum(pieces) - pieces
    at = np.repeat(starts, pieces) + (np.arange(pieces.sum()) - np.repeat(first, pieces)) * LANE_RUNS
    spans = np.stack([at, np.minimum(at + LANE_RUNS, np.repeat(ends, pieces))], axis=1).ravel()
    h = np.append(h, np.uint64(0))
    lane = np.empty_like(h)
    ones = np.empty((len(at), 8), np.uint64)
    for g in range(8):
        np.right_shift(h, np.uint64(g), out=lane)
        np.bitwise_and(lane, np.uint64(0x0101010101010101), out=lane)
        ones[:, g] = np.add.reduceat(lane, spans)[::2]
    ones = np.add.reduceat(ones.view(np.uint8), first, axis=0, dtype=np.int32)
    return np.packbits(2 * ones > sizes[:, None], axis=1).view(np.int64).ravel()


def most_edits(size: int, percent: int) -> int:
    return (100 - percent) * size // 100


def piece_limit(percent: int) -> int:
    """Lines shorter than this allow at most PIECE_EDITS edits."""
    return -(-100 * (PIECE_EDITS + 1) // (100 - percent)) if percent < 100 else 1 << 30


def piece_places(size: int, percent: int) -> list[tuple[int, int, int, int]]:
    """(length, number, start, end): where a line of ``size`` can hold a piece of one of ``length`` >= size.

    A piece moved by k has at least |k| edits before it and |length - size + k| after it.
    """
    out = []
    for length in range(size, min(size + PIECE_EDITS + 1, piece_limit(percent))):
        edits, more = most_edits(length, percent), length - size
        if not edits or more > edits:
            continue
        for i in range(edits + 1):
            start, end = i * length // (edits + 1), (i + 1) * length // (edits + 1)
            out += [(length, i, start + k, end + k) for k in range(-edits, edits + 1) if abs(k) + abs(more + k) <= edits and start + k >= 0 and end + k <= size]
    return out


def _mix(h):
    """Scrambles 64-bit integers, in place."""
    import numpy as np

    h *= np.uint64(0x9E3779B97F4A7C15)
    h ^= h >> np.uint64(29)
    return h


def grams(lines: list[str]):
    """64-bit hashes of the runs of GRAM and of SIM_GRAM characters, and where each line begins and ends among the characters.

    Runs are polynomials of their characters: one of 2n is made of two of n, other widths of a doubled part and a rest.
    (Runs over the end of a line belong to none.)
    """
    import numpy as np

    chars = np.frombuffer("".join(lines).encode("utf-32-le", "surrogatepass"), np.uint32)
    sizes = np.array([len(x) for x in lines])
    ends = np.cumsum(sizes)
    h = chars.astype(np.uint64)
    h += np.uint64(1)
    power, factor, size = {1: _mix(h)}, np.uint64(0xD6E8FEB86659FD93), 1
    factors = {1: factor}

    def joined(p, q, by):
        out = p[: len(q)] * by
        out += q
        return out

    with np.errstate(over="ignore"):
        while 2 * size <= GRAM:
            power[2 * size], factors[2 * size] = joined(power[size], power[size][size:], factors[size]), factors[size] * factors[size]
            size *= 2
        wide, have = None, 0
        for size in sorted(power):
            if GRAM & size:
                q = power[size][have:]
                wide = q if wide is None else joined(wide, q, factors[size])
                have += size
    return _mix(wide if wide is not power[size] else wide.copy()), power[SIM_GRAM], chars, ends - sizes, ends


def word_simhashes(h, chars, starts, ends):
    """SimHashes of the lines, over the first SIM_GRAM characters of their words."""
    import numpy as np

    begins = np.zeros(len(chars) + 1, bool)
    begins[1:] = chars == 32
    for i in range(1, SIM_GRAM):
        begins[ends - i] = False
    begins[starts] = True
    first = np.flatnonzero(begins[: len(h)])
    at = np.searchsorted(first, starts)
    return simhashes(_mix(h[first]), at, np.append(at[1:], len(first)))


def marks(h, starts, ends):
    """MARKS MinHashes of each line, as unsigned 64-bit integers: of its run hashes (40 bits) the one nearest to a fixed number, and above it the place of the first such run."""
    import numpy as np

    low, deep = np.uint64(0xFFFFFF), np.uint64(24)
    points = _mix(_mix(np.arange(1, MARKS + 1, dtype=np.uint64))) & ~low
    spans = np.stack([starts, ends], axis=1).ravel()
    # the low bits hold the place, so that the least value has the first place too
    at = np.arange(len(h) + 1, dtype=np.uint64) - np.repeat(np.r_[np.int64(0), starts[1:]], np.diff(np.r_[np.int64(0), starts[1:], np.int64(len(h) + 1)])).astype(np.uint64)
    h = (np.append(h, np.uint64(0)) & ~low) | np.minimum(at, low)
    near = np.empty_like(h)
    out = np.empty((len(starts), MARKS), np.uint64)
    for j, c in enumerate(points):
        np.bitwise_xor(h, c, out=near)
        out[:, j] = np.minimum.reduceat(near, spans)[::2] ^ c
    sizes = (ends - starts + GRAM - 1).astype(np.uint64)[:, None]
    return (out >> deep) | (((out & low) * np.uint64(PLACES) // sizes) << np.uint64(40))


def bags(chars, starts, ends):
    """How many characters of each line have each of BAG last bits, 255 at most."""
    import numpy as np

    line = np.repeat(np.arange(len(starts), dtype=np.int64) * BAG, ends - starts)
    return np.minimum(np.bincount(line + (chars & np.uint32(BAG - 1)), minlength=BAG * len(starts)), 255).astype(np.uint8).reshape(-1, BAG)


def _packed(columns: dict, names: list[str]):
    """Rows of numbers and of arrays (as the bytes of one value each) -> a batch."""
    import numpy as np
    import pyarrow as pa

    return pa.RecordBatch.from_arrays([pa.array([x.tobytes() if isinstance(x, np.ndarray) else x for x in columns[c]], pa.binary() if columns[c] and isinstance(columns[c][0], np.ndarray) else pa.int32()) for c in names], names=names)


def _unpacked(values, kind: list):
    """The arrays of a column of bytes as one array."""
    import numpy as np

    return np.frombuffer(b"".join(x for x in values if x), np.dtype(kind))


def _firsts(rows, *names: str, least: str | None = None):
    """The rows in the order of the named columns, of those that are equal in them one (with the least of another column)."""
    import numpy as np

    rows = rows[np.lexsort([rows[c] for c in ((least,) if least else ()) + names[::-1]])]
    new = np.zeros(len(rows), bool)
    new[:1] = True
    for c in names:
        new[1:] |= rows[c][1:] != rows[c][:-1]
    return rows[new]


def _dealt_by(part, parts: int):
    """The order of rows by their part, and where each part begins and ends in it."""
    import numpy as np

    order = np.argsort(part, kind="stable")
    return order, np.searchsorted(part[order], np.arange(parts + 1)).tolist()


def _range_of(keys, parts: int):
    """Which of ``parts`` ranges of 64-bit numbers each is in."""
    import numpy as np

    return ((np.ascontiguousarray(keys).view(np.uint64) >> np.uint64(32)) * np.uint64(parts) >> np.uint64(32)).astype(np.int64)


def line_rows(docs: DataFrame, parts: int, percent: int = EDIT_PERCENT) -> DataFrame:
    """docs(doc_id, text) -> part, lines, classes, pieces (bytes of LINE, CLASS, PIECE): each line that has a letter or digit, its text's hash, sketches and pieces, dealt by hash; one scan."""
    import pyarrow as pa

    limit = piece_limit(percent)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np
        from xxhash import xxh3_64_intdigest, xxh3_128_digest

        places: dict[int, list] = {}

        def made(ids: list[int], nos: list[int], norms: list[str]) -> tuple:
            number: dict[str, int] = {}
            which = np.array([number.setdefault(x, len(number)) for x in norms])
            texts = list(number)
            keys = np.frombuffer(b"".join([xxh3_128_digest(x.encode("utf-8", "surrogatepass")) for x in texts]), np.int64).reshape(-1, 2)
            sizes = np.array([len(x) for x in texts])
            lines = np.zeros(len(norms), LINE)
            lines["doc"], lines["line"], lines["size"], lines["key"], lines["more"] = ids, nos, sizes[which], keys[which, 0], keys[which, 1]
            classes = np.zeros(len(texts), CLASS)
            classes["node"], classes["size"] = keys[:, 0], sizes
            classes["doc"] = np.iinfo(np.int64).max
            np.minimum.at(classes["doc"], which, lines["doc"])
            owner, found = [], []
            for i in np.flatnonzero(sizes < limit).tolist():
                x = texts[i]
                at = places.get(len(x))
                if at is None:
                    at = places[len(x)] = piece_places(len(x), percent)
                own = {xxh3_64_intdigest(f"{w} {k} {x[a:b]}".encode("utf-8", "surrogatepass")) for w, k, a, b in at}
                owner += [i] * len(own)
                found += own
            pieces = np.zeros(len(found), PIECE)
            pieces["node"], pieces["key"] = keys[np.array(owner, np.int64), 0], np.array(found, np.uint64)
            # in turns of so many characters that their hashes stay near the processor
            long_ = np.flatnonzero(100 * sizes >= percent * limit)
            turns = np.flatnonzero(np.diff(np.cumsum(sizes[long_]) // TURN_CHARS, prepend=-1)).tolist()
            for a, b in zip(turns, [*turns[1:], len(long_)], strict=False):
                wide, small, chars, starts, ends = grams([texts[i] for i in long_[a:b]])
                classes["sim"][long_[a:b]] = word_simhashes(small, chars, starts, ends)
                classes["bag"][long_[a:b]] = bags(chars, starts, ends)
                classes["marks"][long_[a:b]] = marks(wide, starts, ends - GRAM + 1).view(np.uint8).reshape(b - a, MARKS, 8)[:, :, :MARK_BYTES].reshape(b - a, -1)
            return lines, classes, pieces

        def sent(turn: list[tuple]) -> pa.RecordBatch:
            lines, classes, pieces = map(np.concatenate, zip(*turn, strict=True))
            classes, pieces = _firsts(classes, "node", least="doc"), _firsts(pieces, "node", "key")
            each = [(x, *_dealt_by(_range_of(x[c], parts), parts)) for x, c in ((lines, "key"), (classes, "node"), (pieces, "node"))]
            rows = {c: [x[order[at[p] : at[p + 1]]] for p in range(parts)] for c, (x, order, at) in zip(("lines", "classes", "pieces"), each, strict=True)}
            return _packed(rows | {"part": list(range(parts))}, ["part", "lines", "classes", "pieces"])

        turn: list[tuple] = []
        ids: list[int] = []
        nos: list[int] = []
        norms: list[str] = []
        held = 0
        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                for no, line in enumerate(folded(text.as_py() or "").split("\n")):
                    norm = line.strip()
                    if not norm:
                        continue
                    ids.append(doc_id)
                    nos.append(no)
                    norms.append(norm)
                    held += len(norm)
                    if held >= CHUNK_CHARS:
                        turn.append(made(ids, nos, norms))
                        ids, nos, norms, held = [], [], [], 0
                        if sum(len(x[0]) for x in turn) >= TURN_LINES:
                            yield sent(turn)
                            turn = []
        if ids:
            turn.append(made(ids, nos, norms))
        if turn:
            yield sent(turn)

    return docs.mapInArrow(run, "part int, lines binary, classes binary, pieces binary")


def line_classes(rows: DataFrame, parts: int) -> DataFrame:
    """The rows of ``line_rows``, one for each part, with each class and piece once."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}
        for batch in batches:
            for part, *values in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                held.setdefault(part, []).append(values)
        for part in sorted(held):
            lines, classes, pieces = (_unpacked(x, kind) for x, kind in zip(zip(*held.pop(part), strict=True), (LINE, CLASS, PIECE), strict=True))
            yield _packed({"part": [part], "lines": [lines], "classes": [_firsts(classes, "node", least="doc")], "pieces": [_firsts(pieces, "node", "key")]}, ["part", "lines", "classes", "pieces"])

    return rows.repartition(parts, "part").mapInArrow(run, "part int, lines binary, classes binary, pieces binary")


def line_texts(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """wanted(node, doc_id) -> node, norm: the normalised lines with the nodes' hashes, from the documents that hold them.

    One scan, which leaves out most other lines by a filter of a fixed size; texts of documents do not move.
    """
    import pyarrow as pa

    bits = fixed_filter(wanted.select(F.col("node").bitwiseXOR(F.col("doc_id"))))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np
        from xxhash import xxh3_128_digest

        for batch in batches:
            norms: list[str] = []
            ids: list[int] = []
            size = 0

            def out() -> pa.RecordBatch:
                nodes = np.frombuffer(b"".join([xxh3_128_digest(x.encode("utf-8", "surrogatepass"))[:8] for x in norms]), np.int64)  # noqa: B023
                at = pa.array(np.flatnonzero(may_hold(bits.value, nodes ^ np.array(ids, np.int64))))  # noqa: B023
                return pa.RecordBatch.from_arrays([pa.array(nodes).take(at), pa.array(norms, pa.string()).take(at)], names=["node", "norm"])  # noqa: B023

            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                found = [x for line in folded(text.as_py() or "").split("\n") if (x := line.strip())]
                norms += found
                ids += [doc_id] * len(found)
                size += sum(map(len, found))
                if size > CHUNK_CHARS:
                    yield out()
                    norms, ids, size = [], [], 0
            if norms:
                yield out()

    return docs.mapInArrow(run, "node long, norm string").join(wanted.select("node"), "node", "left_semi").dropDuplicates(["node"])


def similar(edges: DataFrame, texts: DataFrame, percent: int) -> DataFrame:
    """Edges (a, b) whose lines have 100 * (longer - edits) >= percent * longer, counted in characters."""
    import pyarrow as pa

    left = texts.select(F.col("node").alias("a"), F.col("norm").alias("ta"))
    right = texts.select(F.col("node").alias("b"), F.col("norm").alias("tb"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            one, two = batch.column(2).to_pylist(), batch.column(3).to_pylist()
            ok = within(one, two, [most_edits(max(len(x), len(y)), percent) for x, y in zip(one, two, strict=True)])
            yield batch.select([0, 1]).filter(pa.array(ok))

    return edges.join(right, "b").join(left, "a").select("a", "b", "ta", "tb").mapInArrow(run, "a long, b long")


def length_bounds(percent: int) -> list[int]:
    """Where the classes of line length begin: far enough apart that similar lines are of one class or of two in a row."""
    out = [1]
    while out[-1] < 1 << 40:
        out.append(max(out[-1] + 1, -(-out[-1] * max(150, 10200 // percent) // 100)))
    return out


def _keys_of(classes, pieces, percent: int):
    """The join keys of classes (in the order of their nodes), the rows they belong to, the places of their runs, and which MinHash they are: pieces (both -1), and marks with the class of the length.

    Lines whose lengths are too far apart cannot be similar: a key holds the class of the length, and a line that could
    be similar to one of the next class has keys of that too (MARKS is added to their numbers).
    """
    import numpy as np

    keys, rows = pieces["key"], np.searchsorted(classes["node"], pieces["node"])
    places, slots = np.full(len(keys), -1, np.int16), np.full(len(keys), -1, np.int16)
    has = np.flatnonzero(100 * classes["size"].astype(np.int64) >= percent * piece_limit(percent))
    if len(has):
        raw = np.zeros((len(has), MARKS, 8), np.uint8)
        raw[:, :, :MARK_BYTES] = classes["marks"][has].reshape(len(has), MARKS, MARK_BYTES)
        marked = raw.view(np.uint64)[:, :, 0]
        place, marked = (marked >> np.uint64(40)).astype(np.int16), marked & np.uint64((1 << 40) - 1)
        bounds = np.array(length_bounds(percent))
        size = classes["size"][has].astype(np.int64)
        kind = np.searchsorted(bounds, size, "right") - 1
        near = np.flatnonzero(100 * size >= percent * bounds[kind + 1])
        which = np.concatenate([np.arange(len(has)), near])
        kinds = np.concatenate([kind, kind[near] + 1]).astype(np.uint64)
        mixed = _mix(_mix(marked[which] + (kinds[:, None] << np.uint64(40))) + np.arange(MARKS, dtype=np.uint64))
        rows = np.concatenate([rows, np.repeat(has[which], MARKS)])
        keys = np.concatenate([keys, _mix(mixed).ravel()])
        places = np.concatenate([places, place[which].ravel()])
        slots = np.concatenate([slots, (np.arange(MARKS) + MARKS * (np.arange(len(which)) >= len(has))[:, None]).astype(np.int16).ravel()])
    return keys, rows, places, slots


def _sorted_keys(keys):
    """In order, at most two of each."""
    import numpy as np

    keys = np.sort(keys)
    return keys[(np.arange(len(keys)) < 2) | (keys != np.roll(keys, 2))] if len(keys) > 2 else keys


def _aligned(x, y, p, q, percent: int, size=abs):
    """Whether lines of ``x`` and ``y`` characters that have the same run in places ``p`` and ``q`` can be similar; columns or arrays.

    If the runs stand for each other, what comes before and what comes after differs by no more characters than there
    may be edits. A place is rounded down, by less than a PLACES-th of the line.
    """
    ahead, more = p * x - q * y, PLACES * (x - y)
    longest = (x + y + size(x - y)) / 2
    return (p < 0) | (q < 0) | (100 * (size(ahead) + size(more - ahead)) <= (PLACES * (100 - percent) + 200) * longest)


def repeated_keys(classes: DataFrame, parts: int, percent: int) -> DataFrame:
    """(part, range, bits): of the sorted keys of each part, range by range, which ones another class has too.

    Keys travel as sorted runs, one a part and range, with at most two copies of a key each: so a key that many lines
    share is never many rows, and no key costs a row of its own. The answer is exact, and a bit for each key.
    """
    import pyarrow as pa

    def runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        for batch in batches:
            for part, classes, pieces in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                keys = _sorted_keys(_keys_of(_unpacked([classes], CLASS), _unpacked([pieces], PIECE), percent)[0])
                at = np.searchsorted(_range_of(keys, parts), np.arange(parts + 1)).tolist()
                yield _packed({"range": list(range(parts)), "part": [part] * parts, "run": [keys[a:b] for a, b in zip(at, at[1:], strict=False)]}, ["range", "part", "run"])

    def twice(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        held: dict[int, list] = {}
        for batch in batches:
            for number, part, run in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                held.setdefault(number, []).append((part, run))
        for number in sorted(held):
            part, run = zip(*held.pop(number), strict=True)
            keys = np.frombuffer(b"".join(run), np.uint64)
            order = np.argsort(keys)
            same = keys[order[1:]] == keys[order[:-1]]
            again = np.zeros(len(keys), bool)
            again[order[1:]] = same
            again[order[:-1]] |= same
            at = np.cumsum([0, *(len(x) // 8 for x in run)]).tolist()
            yield _packed({"part": list(part), "range": [number] * len(part), "bits": [np.packbits(again[a:b]) for a, b in zip(at, at[1:], strict=False)]}, ["part", "range", "bits"])

    return classes.select("part", "classes", "pieces").mapInArrow(runs, "range int, part int, run binary").repartition(parts, "range").mapInArrow(twice, "part int, range int, bits binary")


def shared_rows(classes: DataFrame, held: DataFrame, parts: int, percent: int) -> DataFrame:
    """(pack, rows): the rows (SHARED) of all keys that more than one class has, dealt by key."""
    import pyarrow as pa

    def run(own: pa.Table, bits: pa.Table) -> pa.Table:
        import numpy as np

        got = dict(zip(bits.column("range").to_pylist(), bits.column("bits").to_pylist(), strict=True))
        out = []
        for one, two in zip(own.column("classes").to_pylist(), own.column("pieces").to_pylist(), strict=True):
            known = _unpacked([one], CLASS)
            keys, at, places, slots = _keys_of(known, _unpacked([two], PIECE), percent)
            asked = _sorted_keys(keys)
            ends = np.searchsorted(_range_of(asked, parts), np.arange(parts + 1)).tolist()
            again = np.concatenate([np.unpackbits(np.frombuffer(got[i], np.uint8), count=b - a) for i, (a, b) in enumerate(zip(ends, ends[1:], strict=False)) if b > a] or [np.zeros(0, np.uint8)])
            asked = asked[again.astype(bool)]
            hit = np.flatnonzero(asked[np.minimum(np.searchsorted(asked, keys), len(asked) - 1)] == keys) if len(asked) else np.zeros(0, int)
            rows = np.zeros(len(hit), SHARED)
            rows["block"], rows["place"], rows["slot"] = keys[hit], places[hit], slots[hit]
            for c in ("node", "doc", "sim", "size", "bag"):
                rows[c] = known[c][at[hit]]
            order, ends = _dealt_by(_range_of(keys[hit], parts), parts)
            out.append(_packed({"pack": list(range(parts)), "rows": [rows[order[a:b]] for a, b in zip(ends, ends[1:], strict=False)]}, ["pack", "rows"]))
        return pa.Table.from_batches(out)

    return classes.select("part", "classes", "pieces").groupBy("part").cogroup(held.groupBy("part")).applyInArrow(run, "pack int, rows binary")


def met_rows(shared: DataFrame, parts: int, percent: int) -> DataFrame:
    """(edges, inside): pairs (EDGE) of the rows of a block with its least and its greatest node that may be links, and the other rows (SHARED) that may have more."""
    import pyarrow as pa

    may_link = _may_link(percent)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        held: dict[int, list] = {}
        for batch in batches:
            for pack, rows in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                held.setdefault(pack, []).append(rows)
        for pack in sorted(held):
            rows = _firsts(_unpacked(held.pop(pack), SHARED), "block", "node")
            if not len(rows):
                continue
            starts = np.flatnonzero(np.r_[True, rows["block"][1:] != rows["block"][:-1]])
            sizes = np.diff(np.r_[starts, len(rows)])
            columns = {c: np.ascontiguousarray(rows[c]) for c in ("sim", "size", "place", "slot", "bag")}

            def may(x, y):
                return may_link({c: v[x] for c, v in columns.items()}, {c: v[y] for c, v in columns.items()})  # noqa: B023

            first, last, every = np.repeat(starts, sizes), np.repeat(starts + sizes - 1, sizes), np.arange(len(rows))
            found = [np.zeros(0, EDGE)]
            for end, other in ((first, every != first), (last, (every != first) & (every != last))):
                for x in np.array_split(np.flatnonzero(other), other.sum() // TURN_PAIRS + 1):
                    x = x[may(x, end[x])]
                    y = end[x]
                    x, y = np.where(rows["node"][x] < rows["node"][y], x, y), np.where(rows["node"][x] < rows["node"][y], y, x)
                    edges = np.zeros(len(x), EDGE)
                    edges["a"], edges["b"], edges["doc_a"], edges["doc_b"] = rows["node"][x], rows["node"][y], rows["doc"][x], rows["doc"][y]
                    found.append(edges)
            has = np.repeat(sizes > SMALL_BLOCK, sizes)
            for n in np.unique(sizes[(sizes > 3) & (sizes <= SMALL_BLOCK)]).tolist():
                x, y = np.triu_indices(n - 2, 1)
                for at in np.array_split(starts[sizes == n], (sizes == n).sum() * len(x) // TURN_PAIRS + 1):
                    one, two = (at[:, None] + 1 + x).ravel(), (at[:, None] + 1 + y).ravel()
                    ok = may(one, two)
                    has[one[ok]] = has[two[ok]] = True
            has &= (every != first) & (every != last)
            yield _packed({"edges": [_firsts(np.concatenate(found), "a", "b")], "inside": [rows[has]]}, ["edges", "inside"])

    return shared.repartition(parts, "pack").mapInArrow(run, "edges binary, inside binary")


def _rows_of(table: DataFrame, column: str, kind: list, names: list[str]) -> DataFrame:
    """The arrays in a column of bytes as rows; a column of several bytes as numbers of eight."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        for batch in batches:
            for value in batch.column(0).to_pylist():
                rows = _unpacked([value], kind)
                for at in range(0, len(rows), 50_000):
                    part = rows[at : at + 50_000]
                    flat = {c: np.ascontiguousarray(part[c]) for c in names}
                    out = {c: v for c, v in flat.items() if v.ndim == 1} | {f"b{i}": w for v in flat.values() if v.ndim > 1 for i, w in enumerate(v.view(np.int64).T.copy())}
                    yield pa.RecordBatch.from_arrays([pa.array(v.view(np.int64) if v.dtype == np.uint64 else v) for v in out.values()], names=list(out))

    types = {"<i8": "long", "<u8": "long", "<i4": "int", "<i2": "short"}
    fields = [(c, t[1]) for c in names for t in kind if t[0] == c]
    schema = [f"{c} {types[t]}" for c, t in fields if t in types] + [f"{c} long" for c in BAG_COLS if any(t not in types for _, t in fields)]
    return table.select(column).mapInArrow(run, ", ".join(schema))


def _may_link(percent: int):
    """``may`` of two rows of a block: lengths, SimHashes, the places of the run that they share, and how often characters occur."""
    limit = piece_limit(percent)

    def may(one, two):
        import numpy as np

        x, y = one["size"].astype(np.int64), two["size"].astype(np.int64)
        near = (np.minimum(x, y) < limit) | (np.bitwise_count((one["sim"] ^ two["sim"]).view(np.uint64)) <= SIM_BITS)
        near &= (100 * x >= percent * y) & (100 * y >= percent * x)
        near[near] = _aligned(x[near], y[near], one["place"][near].astype(np.int64), two["place"][near].astype(np.int64), percent)
        at = np.flatnonzero(near & (one["slot"] >= 0) & (two["slot"] >= 0))
        p, q = ((v["bag"] if "bag" in v else np.stack([v[c] for c in BAG_COLS], axis=1).view(np.uint8))[at] for v in (one, two))
        # an edit adds at most one character, and takes away at most one
        more = p.astype(np.int16) - q
        ahead = np.maximum(more, 0).sum(axis=1)
        near[at] = np.maximum(ahead, ahead - more.sum(axis=1)) <= (100 - percent) * np.maximum(x[at], y[at]) // 100
        return near

    return may


def _first_meeting(percent: int):
    """``prepared`` of ``links_across``: rows that may be similar, in the first of the blocks where they meet by a MinHash.

    Two lines that have a class of lengths in common meet wherever they have the same MinHash in places that fit.
    """
    may_link = _may_link(percent)

    def prepared(held, norms):
        import numpy as np

        slot, size = held["slot"].astype(np.int64), held["size"].astype(np.int64)
        _, one_of, which = np.unique(held["node"], return_index=True, return_inverse=True)
        marked = np.zeros((len(one_of), MARKS), np.uint64)
        # only lines that meet by MinHashes are here with one
        has = np.zeros(len(one_of), bool)
        has[which[slot >= 0]] = True
        todo = np.flatnonzero(has)
        sizes = np.cumsum(size[one_of[todo]])
        turns = np.flatnonzero(np.diff(sizes // TURN_CHARS, prepend=-1)).tolist()
        for a, b in zip(turns, [*turns[1:], len(todo)], strict=False):
            wide, _, _, starts, ends = grams([norms[i] for i in one_of[todo[a:b]]])
            marked[todo[a:b]] = marks(wide, starts, ends - GRAM + 1)
        hashes, places = marked & np.uint64((1 << 40) - 1), (marked >> np.uint64(40)).astype(np.int64)

        def may(x, y):
            ok = may_link({c: v[x] for c, v in held.items()}, {c: v[y] for c, v in held.items()})
            # of two classes of lengths in common the lower
            ok &= (slot[x] < MARKS) | (slot[y] < MARKS)
            for at in np.array_split(np.flatnonzero(ok & (slot[x] >= 0)), len(x) // 50_000 + 1):
                one, two = x[at], y[at]
                p, q = which[one], which[two]
                before = (hashes[p] == hashes[q]) & (np.arange(MARKS) < (slot[one] % MARKS)[:, None])
                row, col = np.nonzero(before)
                fits = _aligned(size[one[row]], size[two[row]], places[p[row], col], places[q[row], col], percent)
                ok[at[row[fits]]] = False
            return ok

        return may

    return prepared


def _linked(percent: int):
    """``linked`` of ``links_across``."""

    def linked(one, two):
        return within(one, two, [most_edits(max(len(x), len(y)), percent) for x, y in zip(one, two, strict=True)])

    return linked


def line_links(docs: DataFrame, classes: DataFrame, parts: int, percent: int) -> DataFrame:
    """(node, component, keeper) of the classes that have links; ``keeper`` is the first document of the connected group."""
    held = cut(repeated_keys(classes, parts, percent))
    met = cut(met_rows(shared_rows(classes, held, parts, percent), parts, percent))
    discard(held)
    payload = ["sim", "size", "place", "slot"]
    edges = cut(_rows_of(met, "edges", EDGE, ["a", "b", "doc_a", "doc_b"]).distinct())
    inside = _rows_of(met, "inside", SHARED, ["block", "node", "doc", *payload, "bag"])
    ends = edges.select(F.explode(F.array(F.struct(F.col("a").alias("node"), F.col("doc_a").alias("doc_id")), F.struct(F.col("b").alias("node"), F.col("doc_b").alias("doc_id")))).alias("e")).select("e.*")
    # of a class the same document everywhere
    nodes = cut(ends.unionByName(inside.select("node", F.col("doc").alias("doc_id"))).distinct())
    texts = cut(line_texts(docs, nodes))
    links = cut(similar(edges.select("a", "b"), texts, percent))
    comp = cut(components(links))
    # blocks that still hold several groups: links across them, but for the ends, which stars have compared with all others
    inside = inside.drop("doc").join(comp, "node", "left").withColumn("component", F.coalesce("component", "node"))
    near = cut(with_partners(inside, [*payload, *BAG_COLS], _may_link(percent)))
    if near.limit(1).count():
        found = links_across(near.join(texts, "node"), [*payload, *BAG_COLS], "norm", "size", _first_meeting(percent), _linked(percent))
        comp = cut(components(links.unionByName(found)))
    discard(met, texts, edges, near)
    known = comp.join(nodes, "node")
    out = cut(known.join(known.groupBy("component").agg(F.min("doc_id").alias("keeper")), "component").select("node", "component", "keeper"))
    discard(nodes, links, comp)
    return out


def lines_gone(classes: DataFrame, groups: DataFrame, parts: int) -> DataFrame:
    """(doc_id, at): the numbers of the lines of each document that repeat an earlier line of their group; nothing of ``classes`` or ``groups`` is read later."""
    import pyarrow as pa

    kind = [("node", "<i8"), ("component", "<i8"), ("keeper", "<i8")]

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        for batch in batches:
            rows = np.zeros(batch.num_rows, kind)
            for c, v in zip(("node", "component", "keeper"), batch.columns, strict=True):
                rows[c] = v.to_numpy()
            order, at = _dealt_by(_range_of(rows["node"], parts), parts)
            yield _packed({"part": list(range(parts)), "rows": [rows[order[a:b]] for a, b in zip(at, at[1:], strict=False)]}, ["part", "rows"])

    def run(own: pa.Table, linked: pa.Table) -> pa.Table:
        import numpy as np

        lines, groups = _unpacked(own.column("lines").to_pylist(), LINE), _firsts(_unpacked(linked.column("rows").to_pylist(), kind), "node")
        lines = lines[np.lexsort([lines[c] for c in ("line", "doc", "size", "more", "key")])]
        new = np.zeros(len(lines), bool)
        new[:1] = True
        for c in ("key", "more", "size"):
            new[1:] |= lines[c][1:] != lines[c][:-1]
        first = np.maximum.accumulate(np.where(new, np.arange(len(lines)), 0))
        stays = (lines["doc"] == lines["doc"][first]) & (lines["line"] == lines["line"][first])
        at = np.minimum(np.searchsorted(groups["node"], lines["key"]), max(0, len(groups) - 1))
        in_group = groups["node"][at] == lines["key"] if len(groups) else np.zeros(len(lines), bool)
        # in the first document of a connected group the first of its lines stays, whatever its class
        open_ = in_group.copy()
        if len(groups):
            open_[in_group] = lines["doc"][in_group] == groups["keeper"][at[in_group]]
        out = np.flatnonzero(open_ | in_group | ~stays)
        comp = groups["component"][at[out]] if len(groups) else np.zeros(len(out), np.int64)
        return pa.table({"doc_id": pa.array(lines["doc"][out].copy()), "line": pa.array(lines["line"][out].copy()), "component": pa.array(np.ascontiguousarray(comp), mask=~open_[out])})

    found = classes.select("part", "lines").groupBy("part").cogroup(groups.select("node", "component", "keeper").mapInArrow(packed, "part int, rows binary").groupBy("part")).applyInArrow(run, "doc_id long, line int, component long")
    found = cut(found)
    discard(groups)
    open_ = found.where("component is not null").groupBy("doc_id", "component").agg(F.collect_set("line").alias("at"))
    open_ = open_.select("doc_id", F.explode(F.array_except("at", F.array(F.array_min("at")))).alias("line"))
    gone = found.where("component is null").select("doc_id", "line").unionByName(open_)
    return gone.groupBy("doc_id").agg(F.collect_set("line").alias("at"))


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text: str = "text", percent: int = EDIT_PERCENT) -> DataFrame:
    """``docs`` with the lines of ``text`` removed that repeat an earlier line, and columns n_lines, n_removed.

    Lines are equal or, after normalising (no case, digits as 0, only letters and digits, single spaces), have
    ``percent`` edit similarity over characters and share a key of the candidate search (see the README for how many do); of
    each connected group the occurrence of least (id, line number) stays. Lines without letters or digits always
    stay. A text that loses all its lines becomes empty; null stays null with 0 lines. Rows that share an id count
    as one document; rows without an id stay as they are. Ids must be integers. Columns named n_lines or n_removed
    are replaced.
    """
    plain = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).alias("text")).where("doc_id is not null")
    parts = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), plain.rdd.getNumPartitions())
    classes = cut(line_classes(line_rows(plain, parts, percent), parts))
    gone = lines_gone(classes, line_links(plain, classes, parts, percent), parts).select(F.col("doc_id").alias("__id"), F.col("at").alias("__gone"))
    discard(classes)
    keep = [c for c in docs.columns if c not in ("n_lines", "n_removed")]
    # hashed, not sorted: only the short lists are held, the texts stream by
    out = docs.select(*keep).join(gone.hint("shuffle_hash"), F.col(id_col) == F.col("__id"), "left")
    all_lines = F.split(F.col(text), "\n")
    left = F.array_join(F.filter(all_lines, lambda x, i: ~F.array_contains("__gone", i)), "\n")
    return out.select(
        *[F.when(F.col("__gone").isNull(), F.col(text)).otherwise(left).alias(c) if c == text else F.col(c) for c in keep],
        F.when(F.col(text).isNull(), 0).otherwise(F.size(all_lines)).cast("long").alias("n_lines"),
        F.coalesce(F.size("__gone"), F.lit(0)).cast("long").alias("n_removed"))
