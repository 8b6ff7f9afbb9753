"""Tables over run records: curves by number of mappers, the effect of k, the overhead of a pass.

A run record is a row (variant, n, k, d, x, seconds, iterations); there are a few hundred at most, so that plans stay
small. All are DataFrame in, DataFrame out.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

RUN_SCHEMA = "variant string, n long, k int, d int, x int, seconds double, iterations int"


def runs_table(spark: SparkSession, runs: list[dict]) -> DataFrame:
    """Run records as a table; other fields of the dictionaries are ignored."""
    names = [c.split()[0] for c in RUN_SCHEMA.split(", ")]
    return spark.createDataFrame([tuple(r.get(c) for c in names) for r in runs], RUN_SCHEMA)


def scaling_curve(runs: DataFrame) -> DataFrame:
    """(variant, n, k, x, seconds, pass_seconds, speedup, improvement, efficiency): time against mappers, relative to the fewest mappers.

    Several runs of one point count by their fastest. Efficiency is relative to the mappers of the first point.
    """
    points = runs.groupBy("variant", "n", "k", "x").agg(F.min("seconds").alias("seconds"), F.min(F.col("seconds") / F.col("iterations")).alias("pass_seconds"))
    base = W.partitionBy("variant", "n", "k").orderBy("x").rowsBetween(W.unboundedPreceding, W.currentRow)
    first = F.first("seconds").over(base)
    ratio = F.col("x") / F.first("x").over(base)
    speedup = first / F.col("seconds")
    return points.select("variant", "n", "k", "x", "seconds", "pass_seconds", speedup.alias("speedup"), (1 - 1 / speedup).alias("improvement"), (speedup / ratio).alias("efficiency"))


def k_effect(runs: DataFrame) -> DataFrame:
    """(n, x, variant, k, ratio, falls): time of a pass against the serial pass at the same k, and whether it is lower than at the next smaller k.

    Published: the larger k, the less a distributed pass costs in proportion.
    """
    each = runs.groupBy("variant", "n", "k", "x").agg(F.min(F.col("seconds") / F.col("iterations")).alias("pass_seconds"))
    serial = each.where("variant = 'serial'").groupBy("n", "k").agg(F.min("pass_seconds").alias("serial_seconds"))
    ratio = F.col("pass_seconds") / F.col("serial_seconds")
    out = each.where("variant <> 'serial'").join(serial, ["n", "k"]).select("n", "x", "variant", "k", ratio.alias("ratio"))
    return out.withColumn("falls", F.col("ratio") < F.lag("ratio").over(W.partitionBy("n", "x", "variant").orderBy("k")))


def pass_overhead(runs: DataFrame) -> DataFrame:
    """(variant, k, n, start_seconds, shared_seconds): least squares of the seconds of a pass on 1/x within each (variant, k, n).

    The part that does not shrink with mappers is the overhead of a pass, the slope the work that they share. Needs
    two numbers of mappers; others are left out.
    """
    each = runs.where("variant <> 'serial'").select("variant", "k", "n", (1 / F.col("x")).alias("share"), (F.col("seconds") / F.col("iterations")).alias("y"))
    fit = each.groupBy("variant", "k", "n").agg(F.regr_intercept("y", "share").alias("start_seconds"), F.regr_slope("y", "share").alias("shared_seconds"), F.countDistinct("share").alias("points"))
    return fit.where("points > 1").drop("points")
