"""Accuracy and cost measures of clusterings, and of runs."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from centroid_engine.functions.distance import euclid2
from centroid_engine.operators import update as up
from centroid_engine.operators.assign import assign
from centroid_engine.operators.fit import KMeansResult
from centroid_engine.operators.points import Centroids, coord_names


def sse(assigned: DataFrame) -> float:
    return float(assigned.agg(F.sum("dist2")).first()[0] or 0.0)


def sse_moments(assigned: DataFrame) -> DataFrame:
    """cid, n, s0.., q (sum of squared coordinates): the SSE about the means is sum q - sum_j |s_j|^2 / n_j, exact on a lattice."""
    xs = coord_names(assigned)
    w = F.col("w") if "w" in assigned.columns else F.lit(1).cast("bigint")
    square = sum((F.col(x) * F.col(x) for x in xs[1:]), F.col(xs[0]) * F.col(xs[0]))
    return assigned.groupBy("cid").agg(F.sum(w).alias("n"), *[F.sum(F.col(x) * w).alias(f"s{i}") for i, x in enumerate(xs)], F.sum(square * w).alias("q"))


def cluster_profile(assigned: DataFrame) -> DataFrame:
    """cid, n, radius (largest distance), mean_dist2"""
    return assigned.groupBy("cid").agg(F.count(F.lit(1)).alias("n"), F.sqrt(F.max("dist2")).alias("radius"), F.avg("dist2").alias("mean_dist2"))


def silhouette_simplified(pts: DataFrame, cen: Centroids) -> float:
    """Mean of (b - a) / max(a, b): a, b the distances to the nearest and the second nearest centroid."""
    xs = coord_names(pts)
    two = F.slice(F.array_sort(F.array(*[F.sqrt(euclid2(xs, c)) for c in cen])), 1, 2)
    a, b = F.get("t", F.lit(0)), F.get("t", F.lit(1))
    return float(pts.select(two.alias("t")).agg(F.avg(F.when(b > 0, (b - a) / b).otherwise(0.0))).first()[0] or 0.0)


def between_within_ratio(moments: DataFrame) -> float:
    """Sum of squares between the clusters over that within, from ``sse_moments``."""
    rows = moments.collect()  # k rows
    d = len([c for c in moments.columns if c[:1] == "s"])
    n = sum(r["n"] for r in rows)
    mean = [sum(r[f"s{i}"] for r in rows) / n for i in range(d)]
    within = sum(r["q"] - sum(r[f"s{i}"] ** 2 for i in range(d)) / r["n"] for r in rows)
    between = sum(r["n"] * sum((r[f"s{i}"] / r["n"] - mean[i]) ** 2 for i in range(d)) for r in rows)
    return between / within if within else float("inf")


def contingency(assigned: DataFrame) -> DataFrame:
    return assigned.groupBy("truth", "cid").agg(F.count(F.lit(1)).alias("n"))


def purity(table: DataFrame) -> float:
    """Share of the non-noise objects (truth >= 0) whose cluster's commonest truth is theirs."""
    kept = table.where("truth >= 0").groupBy("cid").agg(F.max("n").alias("best"), F.sum("n").alias("n"))
    best, n = kept.agg(F.sum("best"), F.sum("n")).first()
    return best / n if n else 1.0


def adjusted_rand(table: DataFrame) -> float:
    """Agreement of two partitions, corrected for chance, from their contingency table (clusters x classes rows)."""
    rows = table.collect()
    pairs = lambda counts: sum(c * (c - 1) / 2 for c in counts)
    by_t: dict = {}
    by_c: dict = {}
    for r in rows:
        by_t[r["truth"]] = by_t.get(r["truth"], 0) + r["n"]
        by_c[r["cid"]] = by_c.get(r["cid"], 0) + r["n"]
    total = pairs([sum(by_t.values())])
    a, b, both = pairs(by_t.values()), pairs(by_c.values()), pairs(r["n"] for r in rows)
    chance = a * b / total if total else 0.0
    return 1.0 if (a + b) / 2 == chance else (both - chance) / ((a + b) / 2 - chance)


def same_clustering(a: DataFrame, b: DataFrame) -> int:
    """Rows (id, cid) that are in one result only: 0 for the same members."""
    x, y = a.select("id", "cid"), b.select("id", "cid")
    return x.exceptAll(y).count() + y.exceptAll(x).count()


def merge_deviation(pts: DataFrame, cen: Centroids, x: int) -> dict:
    """After one pass with x mappers: largest coordinate shift of the mean-of-means merge from the weighted one, objects
    that then change their cluster, and the ratio of the SSEs."""
    near = assign(pts, cen)
    parts = up.local_partials(near, x)
    table = lambda df: {r["cid"]: tuple(r[f"c{i}"] for i in range(len(cen[0]))) for r in df.collect()}
    true, means = table(up.centroids_of(up.merge_weighted(parts))), table(up.merge_unweighted(parts))
    fill = lambda t: tuple(t.get(j, c) for j, c in enumerate(cen))
    p, q = assign(pts, fill(true)), assign(pts, fill(means))
    both = p.select("id", F.col("cid").alias("a")).join(q.select("id", F.col("cid").alias("b")), "id")
    return {"shift": max(abs(u - v) for j in true for u, v in zip(true[j], means[j], strict=True)), "moved": both.where("a <> b").count(), "sse_ratio": sse(q) / sse(p)}


def shuffle_rows(assigned: DataFrame, variant: str, x: int) -> int:
    """Rows that one pass sends between the phases: all objects, or one per mapper and cluster."""
    return assigned.count() if variant == "shuffle" else up.by_mapper(assigned, x).select("mapper_id", "cid").distinct().count()


def shuffle_bytes(assigned: DataFrame, variant: str, x: int) -> int:
    """Bytes that one pass sends between the phases, as rows of eight-byte fields: a cluster and its coordinates, or a cluster, a count and its sums."""
    fields = len(coord_names(assigned)) + (1 if variant == "shuffle" else 2)
    return 8 * fields * shuffle_rows(assigned, variant, x)


def mapper_skew(assigned: DataFrame, x: int) -> dict:
    """Largest and median rows of a mapper: the reduce phase waits for the largest."""
    rows = up.by_mapper(assigned, x).groupBy("mapper_id").agg(F.count(F.lit(1)).alias("n"))
    r = rows.agg(F.max("n").alias("most"), F.percentile("n", 0.5).alias("median")).first()
    return {"most": r["most"], "median": r["median"], "spread": r["most"] / r["median"]}


def timed_fit(fit: Callable[[], KMeansResult], variant: str, n: int, k: int, d: int, x: int) -> tuple[KMeansResult, dict]:
    began = time.perf_counter()
    result = fit()
    return result, {"variant": variant, "n": n, "k": k, "d": d, "x": x, "seconds": time.perf_counter() - began, "iterations": result.iterations}


def speedup_table(runs: DataFrame) -> DataFrame:
    """runs(variant, n, k, x, seconds) -> also speedup, improvement and efficiency against the least x of the group."""
    first = F.first_value("seconds").over(W.partitionBy("variant", "n", "k").orderBy("x"))
    return runs.withColumn("speedup", first / F.col("seconds")).withColumn("improvement", (first - F.col("seconds")) / first).withColumn("efficiency", first / F.col("seconds") / F.col("x"))


def breakeven(runs: DataFrame, x_max: int) -> DataFrame:
    """(variant, n, k) -> nodes: the least x that beats the serial run of the same n and k; censored where none up to x_max does."""
    serial = runs.where("variant = 'serial'").groupBy("n", "k").agg(F.min("seconds").alias("serial"))
    rest = runs.where("variant <> 'serial'")
    wins = rest.join(serial, ["n", "k"]).where((F.col("seconds") < F.col("serial")) & (F.col("x") <= x_max)).groupBy("variant", "n", "k").agg(F.min("x").alias("nodes"))
    return rest.select("variant", "n", "k").distinct().join(wins, ["variant", "n", "k"], "left").withColumn("censored", F.col("nodes").isNull())


def fit_overhead(runs: list[dict]) -> dict[str, float]:
    """Least squares of seconds on 1, N, x and N / x: the overhead as a function of the input and the nodes."""
    import numpy as np

    a = np.array([[1.0, r["n"], r["x"], r["n"] / r["x"]] for r in runs])
    sol, *_ = np.linalg.lstsq(a, np.array([r["seconds"] for r in runs]), rcond=None)
    return dict(zip(("fixed", "per_object", "per_node", "per_share"), map(float, sol), strict=True))
