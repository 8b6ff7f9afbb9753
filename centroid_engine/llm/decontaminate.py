"""Find benchmark passages in documents by a prefix-filtered set join with exact verification.

Main path: DataFrame functions only. A window of an item is the set of its shingles; since all of it has to be
in the document (containment 1), its necessary prefix is one shingle, the rarest. A first scan counts how often
each shingle of the benchmark stands in the documents, which orders them; the second joins the documents with the
prefixes alone and keeps the words around each match, and the bounds and words of each candidate are checked.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import PUNCT, ascii_lower, cut, doubled_hashes, with_words

WINDOW = 10
SHINGLE = 5
#: Shingles of the benchmark that may be broadcast (about 100 bytes each); above, they are joined by shuffle, with the
#: same result.
BROADCAST_SHINGLES = 400_000


class Search(NamedTuple):
    """What the scans leave: ``every`` (doc_id, doc_key, n_words), one row per document, ``found`` (also pos, left, context, sh),
    one row per match of a prefix, ``prefix`` (w, n, off, sh) and ``windows`` (item_id, w)."""

    every: DataFrame
    found: DataFrame
    prefix: DataFrame
    windows: DataFrame


def item_windows(benchmark: DataFrame, width: int, item: str = "item_id", text: str = "text") -> DataFrame:
    """(item_id, start, words): distinct windows of ``width`` words; a shorter item is one window."""
    items = with_words(benchmark.select(F.col(item).alias("item_id"), ascii_lower(F.col(text)).alias("t")), F.col("t"), PUNCT)
    items = items.where(F.size("words") > 0)
    starts = F.sequence(F.lit(1), F.greatest(F.lit(1), F.size("words") - width + 1))
    return items.select("item_id", "words", F.explode(starts).alias("at")).select("item_id", F.slice("words", F.col("at"), width).alias("w")).distinct()


def shingle_table(windows: DataFrame, size: int) -> DataFrame:
    """(w, off, sh, len): shingles of each distinct window; a window shorter than a shingle is one shingle."""
    texts = windows.select("w").distinct()
    offs = F.sequence(F.lit(0), F.greatest(F.lit(0), F.size("w") - size))
    return texts.select("w", F.explode(offs).alias("off")).select("w", "off", F.slice("w", F.col("off") + 1, size).alias("sh")).withColumn("len", F.size("sh"))


def _hashed(docs: DataFrame, lengths: list[int], doc: str, text: str) -> tuple[DataFrame, Column, Column]:
    """Documents with ``keys``, the hashes of their shingles of all lengths one after the other; and, of a place ``at`` in keys, the length and the position."""
    base = docs.select(F.col(doc).alias("doc_id"), F.xxhash64(F.col(text)).alias("doc_key"), ascii_lower(F.col(text)).alias("__t"))
    base = with_words(base, F.col("__t"), PUNCT).drop("__t").withColumn("n_words", F.size("words"))
    for n in lengths:
        base = doubled_hashes(base, "words", n, f"__k{n}")
    keys = F.concat(*[F.col(f"__k{n}") for n in lengths]) if len(lengths) > 1 else F.col(f"__k{lengths[0]}")
    length, pos, before = F.lit(lengths[0]), F.col("at"), F.lit(0)
    for shorter, n in zip(lengths, lengths[1:], strict=False):
        before = before + F.greatest(F.col("n_words") - shorter + 1, F.lit(0))
        length, pos = F.when(F.col("at") >= before, n).otherwise(length), F.when(F.col("at") >= before, F.col("at") - before).otherwise(pos)
    return base.select("doc_id", "doc_key", "words", "n_words", keys.alias("keys")), length, pos


def search(docs: DataFrame, benchmark: DataFrame, width: int = WINDOW, size: int = SHINGLE, doc: str = "doc_id", text: str = "text",
           item: str = "item_id", item_text: str = "text", broadcast_limit: int = BROADCAST_SHINGLES) -> Search:
    size = min(size, width)
    windows = cut(item_windows(benchmark, width, item, item_text))
    shingles = shingle_table(windows, size)
    lengths = sorted(r[0] for r in shingles.select("len").distinct().collect()) or [size]  # at most ``size`` values
    keyed = None
    for n in lengths:
        some = doubled_hashes(shingles.where(F.col("len") == n), "sh", n, "key").withColumn("key", F.get("key", F.lit(0)))
        keyed = some if keyed is None else keyed.unionByName(some)
    shingles = cut(keyed)
    wanted = shingles.select("key").distinct()
    few = wanted.count() <= broadcast_limit
    base, length, pos = _hashed(docs, lengths, doc, text)

    # rarity, over all documents: sums in each task, and only keys of the benchmark
    # (outer generators: for an inner one Spark would filter on the whole expression again, below)
    counts = base.select(F.explode_outer("keys").alias("key")).join(F.broadcast(wanted) if few else wanted, "key").groupBy("key").agg(F.count(F.lit(1)).alias("freq"))
    ranked = shingles.join(cut(counts), "key")
    # a window with a shingle that stands in no document cannot occur; the prefix is the rarest of the others' shingles
    prefix = ranked.groupBy("w").agg(F.count(F.lit(1)).alias("have"), F.min(F.struct("freq", "off", "key", "sh", "len")).alias("p"))
    prefix = prefix.where(F.col("have") == F.greatest(F.lit(1), F.size("w") - size + 1))
    prefix = cut(prefix.select("w", F.size("w").alias("n"), "p.off", "p.key", "p.sh", "p.len"))
    here = prefix.select("key", "sh", "len").distinct()
    # shingles of one key by chance: one of them leads
    here = cut(here.join(here.groupBy("key").agg(F.min("sh").alias("least")), "key").select("key", "sh", "len", (F.col("sh") == F.col("least")).alias("lead")))

    # words around the shingle, enough for any window that holds it
    left = F.least(F.col("pos"), F.lit(width - size))
    context = F.concat_ws(" ", F.slice("words", F.col("pos") - left + 1, left + width))
    probe = base.select("doc_id", "doc_key", "words", "n_words", F.posexplode_outer("keys").alias("at", "key"))
    if few:
        # the probe, the comparison of words and the context run in the scan's stage; besides matches, the first place
        # of each document leaves it, with the number of words
        # (only functions that compile: else all rows of a document would be held with its words)
        hit = probe.join(F.broadcast(here), "key", "left").where(F.col("sh").isNotNull() | F.col("at").isNull() | (F.col("at") == 0))
        hit = hit.withColumn("pos", pos).withColumn("first", F.coalesce(F.col("at") == 0, F.lit(True)) & F.coalesce("lead", F.lit(True)))
        same = (F.col("len") == length) & (F.slice("words", F.col("pos") + 1, F.col("len")) == F.col("sh"))
        hit = hit.select("doc_id", "doc_key", "n_words", "first", "pos", left.alias("left"), F.when(same, F.concat_ws(" ", "sh")).alias("sh"), F.when(same, context).alias("context"))
        hit = cut(hit.where(F.col("sh").isNotNull() | F.col("first")))
        every, found = hit.where("first").select("doc_id", "doc_key", "n_words"), hit.where("sh is not null").drop("first")
    else:
        hit = probe.withColumn("pos", pos).withColumn("length", length)
        hit = hit.select("doc_id", "doc_key", "n_words", "pos", "key", "length", left.alias("left"), context.alias("context")).join(here.drop("lead"), "key")
        hit = hit.where((F.col("len") == F.col("length")) & (F.slice(F.split("context", " "), F.col("left") + 1, F.col("length")) == F.col("sh")))
        every = cut(base.select("doc_id", "doc_key", "n_words"))
        found = cut(hit.select("doc_id", "doc_key", "n_words", "pos", "left", "context", F.concat_ws(" ", "sh").alias("sh")))
    return Search(every, found, prefix, windows)


def _exact(s: Search) -> DataFrame:
    """(doc_id, doc_key, item_id, start, n) of the candidates that pass the bounds and hold the window word for word."""
    cand = s.found.join(s.prefix.select("w", "n", "off", F.concat_ws(" ", "sh").alias("sh")), "sh")
    start = F.col("pos") - F.col("off")
    cand = cand.where((start >= 0) & (start + F.col("n") <= F.col("n_words")))
    same = F.slice(F.split("context", " "), F.col("left") - F.col("off") + 1, F.col("n")) == F.col("w")
    exact = cand.where(same).select("doc_id", "doc_key", "w", "n", start.alias("start"))
    return exact.join(s.windows, "w").select("doc_id", "doc_key", "item_id", "start", "n")


def occurrences(docs: DataFrame, benchmark: DataFrame, width: int = WINDOW, **names) -> DataFrame:
    """(doc_id, doc_key, item_id, start, n): each occurrence of an item's window in a document, from word ``start``.

    doc_key tells apart documents that share an id. Null texts have no words.
    """
    return _exact(search(docs, benchmark, width, **names))


def contamination(docs: DataFrame, benchmark: DataFrame, width: int = WINDOW, **names) -> DataFrame:
    """One row per row of ``docs``: doc_id, doc_key, n_words, n_hit, n_items, items (sorted strings), spans.

    ``spans`` are the (start, n) word windows found. Null, empty and unmatched texts have n_hit 0. Repeated
    rows each get the same figures. Other columns of ``docs`` are left out; join on (doc_id, doc_key).
    """
    s = search(docs, benchmark, width, **names)
    hits = _exact(s).groupBy("doc_id", "doc_key").agg(
        F.array_sort(F.collect_set(F.struct("start", "n"))).alias("spans"),
        F.array_sort(F.collect_set(F.col("item_id").cast("string"))).alias("items"))
    zero = F.lit(0).cast("int")
    hits = hits.withColumn("n_hit", F.aggregate(
        "spans", F.struct(zero.alias("hit"), zero.alias("end")),
        lambda a, s: F.struct((a["hit"] + F.greatest(zero, s["start"] + s["n"] - F.greatest(a["end"], s["start"]))).alias("hit"), F.greatest(a["end"], s["start"] + s["n"]).alias("end")),
        lambda a: a["hit"]).cast("long"))
    every = s.every.withColumn("n_words", F.col("n_words").cast("long"))
    hits = hits.withColumnsRenamed({"doc_id": "__id", "doc_key": "__key"})
    out = every.join(hits, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("doc_key") == F.col("__key")), "left").drop("__id", "__key")
    return out.select(
        "doc_id", "doc_key", "n_words", F.coalesce("n_hit", F.lit(0).cast("long")).alias("n_hit"), F.coalesce(F.size("items"), F.lit(0)).cast("long").alias("n_items"),
        F.coalesce("items", F.array().cast("array<string>")).alias("items"), F.coalesce("spans", F.array().cast("array<struct<start:int,n:int>>")).alias("spans"))
