"""Nearest-centroid assignment: four kernels, and the ways to hand the centroids to the tasks."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from centroid_engine.functions.shipping import by_value
from centroid_engine.functions.distance import euclid2
from centroid_engine.operators.points import Centroids, coord_names

by_value(__name__)

#: Largest number of terms (clusters x dimensions) that is unrolled into one expression.
UNROLLED_TERMS = 256


def flat(cen: Centroids) -> list[float]:
    return [float(x) for c in cen for x in c]


def publish(pts: DataFrame, cen: Centroids, mode: str = "row", path: str | None = None) -> tuple[DataFrame, list[list[Column]]]:
    """Points with the centroids within reach of each task, and the columns that hold them.

    "row": one broadcast row with a flat array: the plan, and so its compiled code, is the same in every pass.
    "literal": numbers in the plan, for scoring once. "file": the row is read from ``path``, which it is written to.
    """
    k, d = len(cen), len(cen[0])
    if mode == "literal":
        return pts, [[F.lit(float(x)) for x in c] for c in cen]
    spark = pts.sparkSession
    row = spark.createDataFrame([(flat(cen),)], "__c array<double>")
    if mode == "file":
        row.coalesce(1).write.mode("overwrite").parquet(path)
        row = spark.read.schema(row.schema).parquet(path)
    elif mode != "row":
        raise ValueError(mode)
    return pts.crossJoin(F.broadcast(row)), [[F.get("__c", F.lit(j * d + i)) for i in range(d)] for j in range(k)]  # one row


def nearest_unrolled(pts: DataFrame, cen: Centroids, mode: str = "row", path: str | None = None) -> DataFrame:
    """Least struct (distance, cid) over inlined distances: one compiled expression, ties to the lowest cid."""
    xs = coord_names(pts)
    held, cols = publish(pts, cen, mode, path)
    each = [F.struct(euclid2(xs, c).alias("d"), F.lit(j).alias("c")) for j, c in enumerate(cols)]
    best = F.least(*each) if len(each) > 1 else each[0]
    out = held.withColumn("__b", best)
    return out.select(*pts.columns, F.col("__b")["c"].alias("cid"), F.col("__b")["d"].alias("dist2"))


def nearest_array(pts: DataFrame, cen: Centroids) -> DataFrame:
    """Higher-order functions over a packed vector (wide points are packed on the way); no Python workers."""
    vector = F.col("v") if "v" in pts.columns else F.array(*coord_names(pts))
    table = F.array(*[F.struct(F.lit(j).alias("c"), F.array(*[F.lit(float(x)) for x in c]).alias("z")) for j, c in enumerate(cen)])
    squares = lambda z: F.aggregate(F.zip_with("__v", z, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda a, s: a + s)
    best = F.array_min(F.transform(table, lambda t: F.struct(squares(t["z"]).alias("d"), t["c"].alias("c"))))
    out = pts.withColumn("__v", vector.cast("array<double>")).withColumn("__b", best)
    return out.select(*pts.columns, F.col("__b")["c"].alias("cid"), F.col("__b")["d"].alias("dist2"))


def nearest_matrix(x, cen):
    """Row by row: (cid, dist2) of a matrix of points. Explicit differences, added in order of the dimensions, so that
    the result is bit for bit that of the other kernels."""
    import numpy as np

    best = np.full(len(x), np.inf)
    cid = np.zeros(len(x), np.int32)
    for j, c in enumerate(cen):
        dist = np.zeros(len(x))
        for i, v in enumerate(c):
            step = x[:, i] - v
            dist += step * step
        nearer = dist < best
        cid[nearer] = j
        best[nearer] = dist[nearer]
    return cid, best


def batch_matrix(batch, names: list[str]):
    """The coordinates of an Arrow batch as a matrix of doubles; ["v"] is a packed vector column."""
    import numpy as np

    if names == ["v"]:
        column = batch.column(batch.schema.get_field_index("v"))
        return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), -1)
    return np.stack([batch.column(batch.schema.get_field_index(n)).to_numpy(zero_copy_only=False).astype(np.float64) for n in names], axis=1)


def nearest_arrow(pts: DataFrame, cen: Centroids) -> DataFrame:
    """Matrix arithmetic on Arrow batches, for many dimensions or clusters."""
    names = ["v"] if "v" in pts.columns else coord_names(pts)
    schema = T.StructType([*pts.schema.fields, T.StructField("cid", T.IntegerType()), T.StructField("dist2", T.DoubleType())])
    centroids = [list(map(float, c)) for c in cen]

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            cid, dist = nearest_matrix(batch_matrix(batch, names), centroids)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(cid), pa.array(dist)], names=[*batch.schema.names, "cid", "dist2"])

    return pts.mapInArrow(run, schema)


def nearest_join(pts: DataFrame, cen: Centroids) -> DataFrame:
    """Each point beside each centroid, then the least per id: N x k rows and a shuffle; for reference and tests.

    The side that is broadcast has k rows. Needs a unique id.
    """
    xs = coord_names(pts)
    spark = pts.sparkSession
    table = spark.createDataFrame([(j, *map(float, c)) for j, c in enumerate(cen)], "c int, " + ", ".join(f"z{i} double" for i in range(len(xs))))
    both = pts.crossJoin(F.broadcast(table)).withColumn("d", euclid2(xs, [F.col(f"z{i}") for i in range(len(xs))]))
    best = both.groupBy(*pts.columns).agg(F.min(F.struct("d", "c")).alias("b"))
    return best.select(*pts.columns, F.col("b")["c"].alias("cid"), F.col("b")["d"].alias("dist2"))


KERNELS = {"unrolled": nearest_unrolled, "array": nearest_array, "arrow": nearest_arrow, "join": nearest_join}


def assign(pts: DataFrame, cen: Centroids, kernel: str = "auto", mode: str = "row", path: str | None = None) -> DataFrame:
    """``pts`` with ``cid`` (nearest centroid, the lowest on ties) and ``dist2`` (squared distance). No shuffle but in "join"."""
    if not cen:
        raise ValueError("no centroids")
    if kernel == "auto":
        kernel = "arrow" if "v" in pts.columns or len(cen) * len(cen[0]) > UNROLLED_TERMS else "unrolled"
    return nearest_unrolled(pts, cen, mode, path) if kernel == "unrolled" else KERNELS[kernel](pts, cen)


def cluster_sizes(assigned: DataFrame) -> DataFrame:
    return assigned.groupBy("cid").agg((F.sum("w") if "w" in assigned.columns else F.count(F.lit(1))).alias("n"))
