"""Near-duplicate documents: one-permutation MinHash with optimal densification, banded buckets, star edges.

Texts with the same set of shingles are one class from the start. Classes meet in banded buckets; each bucket
offers the edges from its least and its greatest class only. Edges are confirmed on the full sets. Where a bucket
still holds classes of more than one component, the pairs across components are tried too, in squares of bounded
size, so that no link that a bucket can show is lost and no row is made for a pair that cannot be one. Before any sets
are compared, pairs pass a bound that no link fails: the parity sketches of two sets (each shingle flips one bit)
differ in no more bits than the sets differ in shingles.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .across import pairs_across
from .common import by_value, cut, fixed_filter, may_hold
from .components import components

by_value(__name__)

SHINGLE_WORDS = 4
THRESHOLD = 80  # percent
#: 32 bands of 4 bins: a pair at the threshold is missed with probability (1 - 0.8^4)^32 = 5e-8.
BANDS, BAND_ROWS = 32, 4
MULTIPLIER, MIX1, MIX2, SEED = 0x9E3779B97F4A7C15, 0xFF51AFD7ED558CCD, 0xC4CEB9FE1A85EC53, 0x5851F42D4C957F2D
#: Bits of the parity sketch.
PARITY_BITS = 1024
#: Documents of one batch that leaves a worker, about.
BATCH_ROWS = 500


def _mixed(x):
    import numpy as np

    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(MIX1)
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(MIX2)
    return x ^ (x >> np.uint64(33))


def shingle_set(text: str | None, words: int):
    """Sorted distinct 64-bit hashes of the ``words``-word shingles of a text whose A-Z are lower-cased.

    A text of fewer words is one shingle; null or a text without words has none. (bytes.lower and bytes.split know
    ASCII letters and the six white space bytes only, as the word contract does.)
    """
    import numpy as np
    from xxhash import xxh3_64_intdigest as digest

    found = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not found:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(digest, found), np.uint64, len(found))
    n = min(words, len(h))
    out = np.full(len(h) - n + 1, n, np.uint64)
    for i in range(n):
        out = out * np.uint64(MULTIPLIER) + h[i : len(h) - n + 1 + i]
    return np.unique(_mixed(out))


def _probes(bins: int, tries: int = 1024, first: int = 0):
    """Where an empty bin looks, try by try from the ``first``: the same for all sets."""
    import numpy as np

    at = np.arange(bins, dtype=np.uint64)[:, None] + np.arange(first, first + tries, dtype=np.uint64)[None, :] * np.uint64(bins)
    return (_mixed(at * np.uint64(MULTIPLIER) + np.uint64(SEED)) % np.uint64(bins)).astype(np.int64)


def signature(s, probes):
    """One-permutation MinHash: the least hash of each of the bins, which are ranges of the hash.

    An empty bin takes the value of the first bin that its own probe sequence finds filled.
    """
    import numpy as np

    bins = len(probes)
    which = (s >> np.uint64(64 - (bins.bit_length() - 1))).astype(np.int64)
    first = np.flatnonzero(np.r_[True, which[1:] != which[:-1]])
    filled = np.zeros(bins, bool)
    filled[which[first]] = True
    sig = np.zeros(bins, np.uint64)
    sig[which[first]] = s[first]
    todo = np.flatnonzero(~filled)
    at, width, begun = 0, 16, 0
    while len(todo):
        if at - begun >= probes.shape[1]:
            begun, probes = at, _probes(bins, probes.shape[1], at)
        hit = filled[probes[todo, at - begun : at - begun + width]]
        ok = hit.any(axis=1)
        sig[todo[ok]] = sig[probes[todo[ok], at - begun + hit[ok].argmax(axis=1)]]
        todo = todo[~ok]
        at, width = at + hit.shape[1], width * 2
    return sig


def band_keys(sig, bands: int, rows: int):
    import numpy as np

    out = np.arange(bands, dtype=np.uint64) + np.uint64(SEED)
    for i in range(rows):
        out = _mixed(out * np.uint64(MULTIPLIER) + sig.reshape(bands, rows)[:, i])
    return out.view(np.int64)


def parity_sketch(s):
    """The bits that an odd number of the shingles falls on, as 64-bit integers."""
    import numpy as np

    odd = np.bincount((s & np.uint64(PARITY_BITS - 1)).astype(np.int64), minlength=PARITY_BITS) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64)


def may_link(a: str, b: str, na: str, nb: str, percent: int):
    """False only for pairs that are no link: sizes too far apart, or sketches that differ in too many bits.

    100 * common >= percent * union means that the sets differ in at most (100 - percent) / (100 + percent) of the
    sum of their sizes.
    """
    bits = F.lit(0)
    for i in range(PARITY_BITS // 64):
        bits = bits + F.bit_count(F.get(F.col(a), F.lit(i)).bitwiseXOR(F.get(F.col(b), F.lit(i))))
    x, y = F.col(na), F.col(nb)
    return (x * 100 >= percent * y) & (y * 100 >= percent * x) & ((100 + percent) * bits <= (100 - percent) * (x + y))


def _long_lists(arrays):
    import numpy as np
    import pyarrow as pa

    offsets = np.zeros(len(arrays) + 1, np.int32)
    np.cumsum([len(a) for a in arrays], out=offsets[1:])
    flat = np.concatenate(arrays) if arrays else np.empty(0, np.int64)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat.view(np.int64)))


def _set_key(s) -> bytes:
    import xxhash

    return xxhash.xxh3_128_digest(s.tobytes())


def signatures(docs: DataFrame, words: int, bands: int, rows: int) -> DataFrame:
    """docs(doc_id, text) -> doc_id, n_shingles, set_key (of the whole set), node (its first half), bands, odd (sketch); one scan, no shuffle."""
    import pyarrow as pa

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import numpy as np

        probes = _probes(bands * rows)
        for whole in batches:
            for at in range(0, whole.num_rows, BATCH_ROWS):
                batch = whole.slice(at, BATCH_ROWS)
                sizes, keys, out, odd = [], [], [], []
                for v in batch.column(1):
                    s = shingle_set(v.as_py(), words)
                    sizes.append(len(s))
                    keys.append(_set_key(s) if len(s) else None)
                    out.append(band_keys(signature(s, probes), bands, rows) if len(s) else np.empty(0, np.int64))
                    odd.append(parity_sketch(s))
                nodes = [None if k is None else int.from_bytes(k[:8], "little", signed=True) for k in keys]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0), pa.array(sizes, pa.int64()), pa.array(keys, pa.binary()), pa.array(nodes, pa.int64()), _long_lists(out), _long_lists(odd)],
                    names=["doc_id", "n_shingles", "set_key", "node", "bands", "odd"])

    return docs.mapInArrow(run, "doc_id long, n_shingles long, set_key binary, node long, bands array<long>, odd array<long>")


def full_sets(docs: DataFrame, words: int, wanted: DataFrame) -> DataFrame:
    """docs(doc_id, text), wanted(node, doc_id) -> node, shingles: the sets wanted, from the documents that have them.

    A fixed-size filter keeps most other documents out before their sets are made; a join takes the rest out.
    """
    import pyarrow as pa

    shared = fixed_filter(wanted.select(F.xxhash64("doc_id")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            left = whole.filter(pa.array(may_hold(shared.value, whole.column(2).to_numpy())))
            for at in range(0, left.num_rows, BATCH_ROWS):
                sets = [s for v in left.column(1).slice(at, BATCH_ROWS) if len(s := shingle_set(v.as_py(), words))]
                nodes = [int.from_bytes(_set_key(s)[:8], "little", signed=True) for s in sets]
                yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), _long_lists(sets)], names=["node", "shingles"])

    sets = docs.where("doc_id is not null").withColumn("__at", F.xxhash64("doc_id")).mapInArrow(run, "node long, shingles array<long>")
    return sets.join(wanted, "node", "left_semi").dropDuplicates(["node"])


def confirmed(edges: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Edges (a, b) whose sets have 100 * intersection >= percent * union."""
    left = sets.select(F.col("node").alias("a"), F.col("shingles").alias("sa"))
    right = sets.select(F.col("node").alias("b"), F.col("shingles").alias("sb"))
    common = F.size(F.array_intersect("sa", "sb"))
    return edges.join(right, "b").join(left, "a").where(100 * common >= percent * (F.size("sa") + F.size("sb") - common)).select("a", "b")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text: str = "text", words: int = SHINGLE_WORDS, percent: int = THRESHOLD,
                    bands: int = BANDS, band_rows: int = BAND_ROWS) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_shingles, class_id, component_id, kept.

    class_id is the least id with the same set of shingles, component_id the least id reachable over links of
    100 * intersection >= percent * union; kept where doc_id = component_id. Null and empty texts have no shingles
    and stand alone. Rows that share an id are one node of the graph, with the links of all their texts. Rows without
    an id link with nothing: class_id and component_id are null, kept is true. Ids must be integers.
    """
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).alias("text"))
    sig = cut(signatures(docs, words, bands, band_rows))
    known = sig.where("doc_id is not null and n_shingles > 0")
    # 128 bits tell sets apart; among the classes of one corpus the first 64 are their names
    reps = cut(known.groupBy("set_key", "node").agg(F.min("doc_id").alias("rep"), F.first("n_shingles").alias("n"), F.first("bands").alias("bands"), F.first("odd").alias("odd")))
    buckets = reps.select("node", F.explode("bands").alias("bucket"))
    ends = buckets.groupBy("bucket").agg(F.min("node").alias("lo"), F.max("node").alias("hi"), F.count(F.lit(1)).alias("size")).where("lo < hi")
    shared = cut(buckets.join(ends, "bucket"))
    one = reps.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col("odd").alias("oa"))
    two = reps.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.col("odd").alias("ob"))
    star = shared.select(F.explode(F.array("lo", "hi")).alias("end"), "node").where("end <> node").select(F.least("end", "node").alias("a"), F.greatest("end", "node").alias("b")).distinct()
    edges = cut(star.join(two, "b").join(one, "a").where(may_link("oa", "ob", "na", "nb", percent)).select("a", "b"))

    def verified(edges: DataFrame) -> DataFrame:
        wanted = reps.join(edges.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "node", "left_semi").select("node", F.col("rep").alias("doc_id"))
        return confirmed(edges, cut(full_sets(docs, words, wanted)), percent)

    # an id with several texts joins their classes
    several = known.groupBy("doc_id").agg(F.min("node").alias("a"), F.max("node").alias("z")).where("a < z").select("doc_id", "a")
    same_id = known.select("doc_id", F.col("node").alias("b")).join(several, "doc_id").where("a <> b").select("a", "b").distinct()
    links = cut(verified(edges).unionByName(same_id))
    comp = cut(components(links))

    # buckets of three or more that still join classes of several components: the pairs across
    inside = shared.where("size > 2").select("bucket", "node").join(comp, "node", "left").join(reps.select("node", "n", "odd"), "node")
    inside = inside.select(F.col("bucket").alias("block"), "node", F.coalesce("component", "node").alias("component"), "n", "odd")

    def may(x, y):
        import numpy as np

        bits = np.bitwise_count((x["odd"] ^ y["odd"]).view(np.uint64)).sum(axis=1, dtype=np.int64)
        return (x["n"] * 100 >= percent * y["n"]) & (y["n"] * 100 >= percent * x["n"]) & ((100 + percent) * bits <= (100 - percent) * (x["n"] + y["n"]))

    more = cut(pairs_across(inside, ["n", "odd"], may).join(edges, ["a", "b"], "left_anti"))
    if more.limit(1).count():
        comp = cut(components(links.unionByName(verified(more))))
    # a component is named by its least id
    of = reps.select("set_key", "node", "rep").join(comp, "node", "left").select("set_key", "rep", F.coalesce("component", "node").alias("component"))
    of = of.join(of.groupBy("component").agg(F.min("rep").alias("least")), "component").select("set_key", "rep", "least")
    out = sig.select("doc_id", "n_shingles", "set_key").join(of, "set_key", "left")
    mine = F.col("doc_id").isNotNull()
    component = F.when(mine, F.coalesce("least", "doc_id"))
    return out.select("doc_id", "n_shingles", F.when(mine, F.coalesce("rep", "doc_id")).alias("class_id"), component.alias("component_id"), (~mine | (F.col("doc_id") == component)).alias("kept"))
