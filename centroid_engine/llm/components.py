"""Connected components of a link table, by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut


def _minima(pairs: DataFrame) -> DataFrame:
    """(u, v) -> (u, v, m): m is the least v of u. Partial sums first, and a join that Spark can split for a hot u."""
    least = pairs.groupBy("u").agg(F.min("v").alias("m")).withColumnRenamed("u", "__u")
    return pairs.join(least, F.col("u") == F.col("__u")).drop("__u")


def components(links: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component) for each node that has a link; component is the least node reachable.

    Self links and repeated links change nothing; links with a null end are left out. No links: empty result.
    Each round links every node to the least node among its neighbours, first larger ones, then smaller ones;
    the number of rounds grows with the logarithm of the longest path, and nothing is collected but counts.
    """
    pairs = links.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b)))
    pairs = cut(pairs.distinct())
    while True:
        # stars: no smaller end is a larger end of another pair, and each node has one pair
        ends = pairs.select(F.explode(F.array(F.struct(F.col("u").alias("x"), F.lit(1).alias("larger")), F.struct(F.col("v").alias("x"), F.lit(0).alias("larger")))).alias("e")).select("e.*")
        ends = ends.groupBy("x").agg(F.sum("larger").alias("n"), F.min("larger").alias("least"))
        if not ends.where("n > 1 or (n = 1 and least = 0)").limit(1).count():
            return pairs.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(
                pairs.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
        both = pairs.unionByName(pairs.select(F.col("v").alias("u"), F.col("u").alias("v")))
        wide = _minima(both).where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.least("m", "u").alias("v")).distinct()
        near = _minima(wide)
        near = near.select(F.explode(F.array(F.struct(F.col("u"), F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("p"))
        pairs = cut(near.select("p.u", "p.v").where(F.col("u") != F.col("v")).distinct())
