"""Repeated passages: every byte under a string of W bytes that also starts in an earlier document is removed.

Distributed prefix doubling. The rank of a position at length 2k is made of the ranks of two positions k apart; as
ranks need to agree across documents but not to be dense, a mix of the pair serves as the rank, and the doubling up
to K bytes runs inside a document. Spark then sorts (rank, document) pairs and drops all that are unique. Not every
position is sorted: of each W-byte window only its least rank of K bytes stands for it (a function of the window's
bytes, so equal windows have equal ranks), which leaves about 2 / (W - K + 2) of the positions. Ranks that are not
unique are extended, first to the stretch of all windows that share the rank, and where stretches differ to single
windows of W bytes, and sorted again; that is past the threshold.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import Window as Over
from pyspark.sql import functions as F

from .common import by_value, cut, discard
from .near_dup import MULTIPLIER, SEED, _mixed

by_value(__name__)

WINDOW_BYTES = 50
RANK_BYTES = 26
#: Windows of a rank with more stretches are sorted one by one, so that no task holds them all.
OFTEN = 20_000


def ranks(data: bytes, k: int):
    """64-bit ranks of all k-byte strings of ``data``, by doubling."""
    import numpy as np

    table = _mixed(np.arange(256, dtype=np.uint64) * np.uint64(MULTIPLIER) + np.uint64(SEED))
    power, size, have, have_size = table[np.frombuffer(data, np.uint8)], 1, None, 0
    while True:
        if k & size:
            if have is None:
                have, have_size = power, size
            else:
                n = len(data) - have_size - size + 1
                have, have_size = (have[:n] * np.uint64(MULTIPLIER)) ^ (power[have_size : have_size + n] >> np.uint64(1)) * np.uint64(SEED | 1), have_size + size
        if 2 * size > k:
            return _mixed(have)
        n = len(power) - size
        power = (power[:n] * np.uint64(MULTIPLIER)) ^ (power[size:] + (power[size:] >> np.uint64(29)))
        power ^= power >> np.uint64(32)
        size *= 2


def window_ranks(data: bytes, window: int, k: int):
    """For each window of ``window`` bytes, the least rank of the k-byte strings in it; empty for shorter data."""
    import numpy as np

    if len(data) < window:
        return np.empty(0, np.uint64)
    r = ranks(data, k)
    width = window - k + 1
    low, size = r, 1
    while 2 * size <= width:
        low = np.minimum(low[: len(low) - size], low[size:])
        size *= 2
    n = len(data) - window + 1
    return np.minimum(low[:n], low[width - size : width - size + n])


def stretches(least):
    """Starts and ends (included) of the runs of equal values."""
    import numpy as np

    at = np.flatnonzero(np.r_[True, least[1:] != least[:-1]])
    return at, np.r_[at[1:] - 1, len(least) - 1]


def _bytes(value) -> bytes:
    return (value.as_py() or "").encode("utf-8", "surrogatepass")


def _ranked(docs: DataFrame, window: int, k: int) -> DataFrame:
    """docs(doc, tkey, text) -> (rank, doc), once per document and rank."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        for batch in batches:
            ids, out, n = [], [], 0
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(2), strict=True):
                r = np.unique(window_ranks(_bytes(text), window, k))
                ids.append(np.full(len(r), doc, np.int64))
                out.append(r)
                n += len(r)
                if n > 200_000:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(out).view(np.int64)), pa.array(np.concatenate(ids))], names=["rank", "doc"])
                    ids, out, n = [], [], 0
            if n:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(out).view(np.int64)), pa.array(np.concatenate(ids))], names=["rank", "doc"])

    return docs.mapInArrow(run, "rank long, doc long")


def _stretch_rows(held: DataFrame, window: int, k: int) -> DataFrame:
    """held(doc, tkey, text, ranks) -> (rank, string, doc, tkey, p1, p2) of the stretches of the ranks named."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np
        from xxhash import xxh3_64_intdigest as digest

        for batch in batches:
            cols: list[list] = [[], [], [], [], [], []]
            n = 0

            def made():
                r, s, d, t, a, b = (np.concatenate(c) for c in cols)  # noqa: B023
                return pa.RecordBatch.from_arrays(
                    [pa.array(r.view(np.int64)), pa.array(s.view(np.int64)), pa.array(d), pa.array(t), pa.array(a.astype(np.int32)), pa.array(b.astype(np.int32))],
                    names=["rank", "string", "doc", "tkey", "p1", "p2"])

            for doc, tkey, text, wanted in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), batch.column(3), strict=True):
                data = _bytes(text)
                least = window_ranks(data, window, k)
                if not len(least):
                    continue
                a, b = stretches(least)
                here = np.isin(least[a].view(np.int64), wanted.values.to_numpy())
                a, b = a[here], b[here]
                view = memoryview(data)
                strings = np.fromiter((digest(view[i : j + window]) for i, j in zip(a.tolist(), b.tolist(), strict=True)), np.uint64, len(a))
                for c, v in zip(cols, (least[a], strings, np.full(len(a), doc, np.int64), np.full(len(a), tkey, np.int32), a, b), strict=True):
                    c.append(v)
                n += len(a)
                if n > 50_000:
                    yield made()
                    cols, n = [[], [], [], [], [], []], 0
            if n:
                yield made()

    return held.mapInArrow(run, "rank long, string long, doc long, tkey int, p1 int, p2 int")


def _body_rows(held: DataFrame, window: int) -> DataFrame:
    """held(doc, tkey, text, parts(rank, p1, p2, often)) -> (rank, string, doc, tkey, p1, body): the bytes of each part, or, of a rank that is often, the hash of each of its windows."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh3_64_intdigest as digest

        for batch in batches:
            cols: list[list] = [[], [], [], [], [], []]
            for doc, tkey, text, parts in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), batch.column(3), strict=True):
                data = _bytes(text)
                rank, p1, p2, often = (parts.values.field(c).to_pylist() for c in ("rank", "p1", "p2", "often"))
                strings, bodies = [None] * len(rank), [data[i : j + window] for i, j in zip(p1, p2, strict=True)]
                if True in often:
                    at = [(r, i, w) for r, i, j, w in zip(rank, p1, p2, often, strict=True) for i in (range(i, j + 1) if w else (i,))]
                    body_of = dict(zip(p1, bodies, strict=True))
                    rank, p1 = [r for r, _, _ in at], [i for _, i, _ in at]
                    strings = [digest(data[i : i + window]) - (1 << 63) if w else None for _, i, w in at]
                    bodies = [None if w else body_of[i] for _, i, w in at]
                for c, v in zip(cols, (rank, strings, [doc] * len(rank), [tkey] * len(rank), p1, bodies), strict=True):
                    c.extend(v)
                if len(cols[0]) > 50_000:
                    yield made(cols)
                    cols = [[], [], [], [], [], []]
            if cols[0]:
                yield made(cols)

    def made(cols: list[list]) -> pa.RecordBatch:
        kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.binary()]
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["rank", "string", "doc", "tkey", "p1", "body"])

    return held.mapInArrow(run, "rank long, string long, doc long, tkey int, p1 int, body binary")


def _later_windows(rows: DataFrame, window: int) -> DataFrame:
    """Rows of ``_body_rows``, those of a rank (and string) in a row, by document -> (doc, tkey, p1, p2): windows that a lesser document has too.

    Windows are made of the bytes where they meet, so that parts move and not each of their windows.
    """
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np
        from xxhash import xxh3_64_digest as digest

        def made(doc, tkey, p1, p2) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(doc), pa.array(tkey), pa.array(p1.astype(np.int32)), pa.array(p2.astype(np.int32))], names=["doc", "tkey", "p1", "p2"])

        def whole(held: pa.Table) -> pa.RecordBatch:
            """All parts of some ranks."""
            rank, doc, tkey, p1 = (held.column(c).to_numpy() for c in ("rank", "doc", "tkey", "p1"))
            bodies = held.column("body").to_pylist()
            n = np.array([len(x) for x in bodies]) - window + 1
            s = np.frombuffer(b"".join([digest(x[i : i + window]) for x in bodies for i in range(len(x) - window + 1)]), ">u8").astype(np.uint64)
            part = np.repeat(np.arange(len(n)), n)
            at = np.arange(len(part)) - np.repeat(np.cumsum(n) - n, n) + p1[part]
            order = np.lexsort((doc[part], s, rank[part]))
            r, t, d = rank[part][order], s[order], doc[part][order]
            first = np.flatnonzero(np.r_[True, (r[1:] != r[:-1]) | (t[1:] != t[:-1])])
            later = np.zeros(len(part), bool)
            later[order] = d > np.repeat(d[first], np.diff(np.r_[first, len(d)]))
            # windows in a row as one
            got = np.flatnonzero(later)
            begin = np.r_[True, (np.diff(got) > 1) | (np.diff(part[got]) > 0)][: len(got)]
            one, two = got[begin], got[np.r_[begin[1:], True][: len(got)]]
            return made(doc[part[one]], tkey[part[one]], at[one], at[two])

        held, before = [], None
        for batch in batches:
            has = batch.column("string").is_valid()
            often, rest = batch.filter(has), batch.filter(pa.array(~np.asarray(has)))
            if often.num_rows:
                r, t, d = (often.column(c).to_numpy() for c in ("rank", "string", "doc"))
                first = np.flatnonzero(np.r_[True, (r[1:] != r[:-1]) | (t[1:] != t[:-1])])
                lo = d[first].copy()
                if before is not None and before[:2] == (r[0], t[0]):
                    lo[0] = before[2]
                before = (r[-1], t[-1], lo[-1])
                later = d > np.repeat(lo, np.diff(np.r_[first, len(d)]))
                p = often.column("p1").to_numpy()[later]
                yield made(d[later], often.column("tkey").to_numpy()[later], p, p)
            if rest.num_rows:
                r = rest.column("rank").to_numpy()
                last = int(np.searchsorted(r, r[-1]))
                if last or held and held[-1].column("rank")[0].as_py() != r[0]:
                    yield whole(pa.Table.from_batches([*held, rest.slice(0, last)]))
                    held = []
                held.append(rest.slice(last))
        if held:
            yield whole(pa.Table.from_batches(held))

    return rows.mapInArrow(run, "doc long, tkey int, p1 int, p2 int")


def covered_spans(starts, ends):
    """The union of byte ranges (ends excluded): starts and ends of its maximal runs, in order."""
    import numpy as np

    order = np.argsort(starts, kind="stable")
    starts, reach = starts[order], np.maximum.accumulate(ends[order])
    first = np.r_[True, starts[1:] > reach[:-1]]
    return starts[first], reach[np.r_[np.flatnonzero(first)[1:] - 1, len(reach) - 1]]


def repeated_spans(docs: DataFrame, window: int = WINDOW_BYTES, k: int = RANK_BYTES) -> DataFrame:
    """docs(doc, tkey, text) -> (doc, tkey, p1, p2): windows from p1 to p2 (included) start in an earlier document too.

    tkey tells apart texts that share an id.
    """
    of = Over.partitionBy("rank")
    shared = _ranked(docs, window, k).withColumn("lo", F.min("doc").over(of)).withColumn("hi", F.max("doc").over(of)).where("lo < hi")
    shared = cut(shared.select("doc", "rank"))
    lists = shared.groupBy("doc").agg(F.collect_list("rank").alias("ranks"))
    runs = _stretch_rows(docs.join(lists, "doc").select("doc", "tkey", "text", "ranks"), window, k)
    # one sort by rank and string: where the strings of a rank differ, its stretches are looked into
    marked = runs.withColumn("lo", F.min("doc").over(Over.partitionBy("rank", "string"))).withColumn("several", F.min("string").over(of) != F.max("string").over(of))
    marked = cut(marked.where("doc > lo or several").select(F.when(F.col("doc") == F.col("lo"), F.col("rank")).alias("rank"), "doc", "tkey", "p1", "p2"))
    discard(shared)
    wanted = marked.where("rank is not null")
    often = wanted.groupBy("rank").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > OFTEN).select("rank", F.lit(True).alias("often"))
    wanted = wanted.join(F.broadcast(often), "rank", "left").withColumn("often", F.coalesce("often", F.lit(False)))
    parts = wanted.groupBy("doc", "tkey").agg(F.collect_list(F.struct("rank", "p1", "p2", "often")).alias("parts"))
    held = docs.join(parts, ["doc", "tkey"]).dropDuplicates(["doc", "tkey"]).select("doc", "tkey", "text", "parts")
    bodies = _body_rows(held, window).repartition("rank", "string").sortWithinPartitions("rank", "string", "doc")
    windows = cut(_later_windows(bodies, window))
    return marked.where("rank is null").select("doc", "tkey", "p1", "p2").unionByName(windows)


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text: str = "text", window: int = WINDOW_BYTES, k: int = RANK_BYTES) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_bytes, spans (start, end of the removed bytes), n_removed, rest (bytes), rest_sha256.

    Strings are judged on the input; matches never cross documents. Rows that share an id never remove from one
    another; equal rows get equal results. Null texts are empty; texts under ``window`` bytes lose nothing. What is
    left may not be valid UTF-8, so ``rest`` is binary. Ids must be integers and not null.
    """
    import pyarrow as pa

    plain = docs.select(F.col(id_col).cast("long").alias("doc"), F.hash(F.coalesce(F.col(text), F.lit(""))).alias("tkey"), F.col(text).alias("text"))
    spans = repeated_spans(plain, window, k).groupBy("doc", "tkey").agg(F.collect_list(F.struct("p1", "p2")).alias("parts"))
    held = plain.join(spans, ["doc", "tkey"], "left").select("doc", "text", "parts")
    kinds = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from hashlib import sha256

        for batch in batches:
            sizes, all_spans, gone, rest = [], [], [], []
            for value, parts in zip(batch.column(1), batch.column(2), strict=True):
                data = _bytes(value)
                found: list[tuple[int, int]] = []
                if parts.is_valid:
                    a, b = covered_spans(parts.values.field("p1").to_numpy(), parts.values.field("p2").to_numpy() + window)
                    found = list(zip(a.tolist(), b.tolist(), strict=True))
                left, at = [], 0
                for a, b in found:
                    left.append(data[at:a])
                    at = b
                left.append(data[at:])
                sizes.append(len(data))
                all_spans.append([{"start": a, "end": b} for a, b in found])
                gone.append(sum(b - a for a, b in found))
                rest.append(b"".join(left))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(sizes, pa.int64()), pa.array(all_spans, kinds), pa.array(gone, pa.int64()), pa.array(rest, pa.binary()), pa.array([sha256(x).hexdigest() for x in rest], pa.string())],
                names=["doc_id", "n_bytes", "spans", "n_removed", "rest", "rest_sha256"])

    return held.mapInArrow(run, "doc_id long, n_bytes long, spans array<struct<start:int,end:int>>, n_removed long, rest binary, rest_sha256 string")
