"""Centroid updates: the shuffle variant, and the combine variant with a weighted or a mean-of-means merge."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from centroid_engine.functions.shipping import by_value
from centroid_engine.operators.assign import batch_matrix, nearest_matrix
from centroid_engine.operators.points import Centroids, coord_names

by_value(__name__)

#: Rows that the shuffle variant may send across in one pass, unless told otherwise: it is there for study.
SHUFFLE_ROWS = 2_000_000_000


def _sums(xs: list[str], weight: str | None, wide: bool) -> list[Column]:
    """n and s0, s1, ...; wide sums are DECIMAL(38,0), for coordinates whose BIGINT sums could overflow."""
    w = F.col(weight) if weight else None
    kind = "decimal(38,0)" if wide else "bigint"
    out = [(F.sum(w) if weight else F.count(F.lit(1))).cast("bigint").alias("n")]
    for i, x in enumerate(xs):
        v = F.col(x).cast(kind) if wide else F.col(x)
        out.append(F.sum(v * w if weight else v).alias(f"s{i}"))
    return out


def _weight(df: DataFrame) -> str | None:
    return "w" if "w" in df.columns else None


def update_combine(assigned: DataFrame, wide: bool = False) -> DataFrame:
    """cid, n, s0..: each task adds up its own objects first, so at most k rows leave a task."""
    return assigned.groupBy("cid").agg(*_sums(coord_names(assigned), _weight(assigned), wide))


def source_bytes(df: DataFrame) -> int:
    """Spark's estimate of the largest source that a plan reads."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    sources = [leaves.apply(i) for i in range(leaves.size())]
    # rows from the driver have no estimate
    return max((int(str(s.stats().sizeInBytes())) for s in sources if "RDD" not in s.nodeName()), default=0)


def update_shuffle(assigned: DataFrame, parts: int | None = None, wide: bool = False, max_rows: int | None = SHUFFLE_ROWS) -> DataFrame:
    """cid, n, s0..: every assigned object crosses to the task of its cluster, and is added up there.

    The repartition stands below the partial sums, so nothing is combined before the shuffle. Refuses plans whose
    largest source has more bytes than ``max_rows`` points (None: no check).
    """
    xs = coord_names(assigned)
    if max_rows is not None and (size := source_bytes(assigned)) > max_rows * 8 * (len(xs) + 1):
        raise ValueError(f"the shuffle variant would send about {size / 1e9:.0f} GB in each pass; use the combine variant")
    held = assigned.select("cid", *xs, *([_weight(assigned)] if _weight(assigned) else []))
    parts = parts or int(assigned.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return held.repartition(parts, "cid").groupBy("cid").agg(*_sums(xs, _weight(assigned), wide))


def update_grouped(assigned: DataFrame) -> DataFrame:
    """The shuffle variant with a dictionary of whole groups in the workers' memory: small tables only, for demonstration."""
    import pandas as pd

    xs = coord_names(assigned)

    def reduce(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame([[key[0], len(group), *[int(group[x].sum()) for x in xs]]], columns=["cid", "n", *[f"s{i}" for i in range(len(xs))]])

    return assigned.select("cid", *xs).groupBy("cid").applyInPandas(reduce, "cid int, n bigint, " + ", ".join(f"s{i} bigint" for i in range(len(xs))))


def by_mapper(pts: DataFrame, x: int, id_col: str = "id") -> DataFrame:
    """A logical mapper for each object, the same in every run."""
    return pts.withColumn("mapper_id", F.pmod(F.col(id_col), F.lit(x)).cast("int"))


def local_partials(assigned: DataFrame, x: int | None = None) -> DataFrame:
    """mapper_id, cid, n, s0..: what each logical mapper sends; at most k rows from each."""
    df = assigned if x is None else by_mapper(assigned, x)
    return df.groupBy("mapper_id", "cid").agg(*_sums(coord_names(assigned), _weight(assigned), False))


def merge_weighted(partials: DataFrame) -> DataFrame:
    """cid, n, s0..: sums of sums, exact whatever the mappers hold."""
    sums = [c for c in partials.columns if c[:1] == "s" and c[1:].isdigit()]
    return partials.groupBy("cid").agg(F.sum("n").alias("n"), *[F.sum(s).alias(s) for s in sums])


def merge_unweighted(partials: DataFrame) -> DataFrame:
    """cid, n, c0..: the plain average of the mappers' means, added in order of the mappers.

    Equals the true mean only where each mapper holds equally many members of the cluster. A cluster gathers at
    most one row per mapper.
    """
    sums = [c for c in partials.columns if c[:1] == "s" and c[1:].isdigit()]
    means = F.struct("mapper_id", *[(F.col(s).cast("double") / F.col("n")).alias(f"m{i}") for i, s in enumerate(sums)])
    lists = partials.groupBy("cid").agg(F.sum("n").alias("n"), F.array_sort(F.collect_list(means)).alias("l"))
    fold = lambda i: F.aggregate("l", F.lit(0.0), lambda a, m: a + m[f"m{i}"]) / F.size("l")
    return lists.select("cid", "n", *[fold(i).alias(f"c{i}") for i in range(len(sums))])


def centroids_of(sums: DataFrame) -> DataFrame:
    """cid, n, c0.. of cid, n, s0..: one division each."""
    cols = [c for c in sums.columns if c[:1] == "s" and c[1:].isdigit()]
    return sums.select("cid", "n", *[(F.col(s).cast("double") / F.col("n")).alias(f"c{i}") for i, s in enumerate(cols)])


def combine_arrow(pts: DataFrame, cen: Centroids) -> DataFrame:
    """Assignment and local sums in one pass over Arrow batches: each task sends at most k rows (cid, n, s0..)."""
    names = ["v"] if "v" in pts.columns else coord_names(pts)
    centroids = [list(map(float, c)) for c in cen]
    d = len(cen[0])

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        n, s = np.zeros(len(centroids), np.int64), np.zeros((len(centroids), d), np.int64)
        for batch in batches:
            x = batch_matrix(batch, names)
            cid, _ = nearest_matrix(x, centroids)
            n += np.bincount(cid, minlength=len(n))
            np.add.at(s, cid, x.astype(np.int64))
        held = np.flatnonzero(n).astype(np.int32)
        yield pa.RecordBatch.from_arrays([pa.array(held), pa.array(n[held]), *[pa.array(s[held, i]) for i in range(d)]], names=["cid", "n", *[f"s{i}" for i in range(d)]])

    return merge_weighted(pts.mapInArrow(run, "cid int, n bigint, " + ", ".join(f"s{i} bigint" for i in range(d))))
