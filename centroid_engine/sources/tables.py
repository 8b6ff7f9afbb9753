"""Table access and the point sets of the experiments, all on an integer lattice."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from centroid_engine.functions.mixing import bell, uniform


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def write_points(df: DataFrame, path: str, fmt: str = "parquet", partition_by: str | None = None, mode: str = "errorifexists") -> None:
    """Write points or clusters as parquet, orc, json or csv (with header), optionally one folder per ``partition_by``."""
    writer = df.write.format(fmt).mode(mode)
    if fmt == "csv":
        writer = writer.option("header", "true")
    if partition_by:
        writer = writer.partitionBy(partition_by)
    writer.save(path)


def read_points(spark: SparkSession, path: str, schema, fmt: str = "parquet") -> DataFrame:
    """Read points back under an explicit schema; nothing is inferred."""
    reader = spark.read.format(fmt).schema(schema)
    return (reader.option("header", "true") if fmt == "csv" else reader).load(path)


def cents(c: Column) -> Column:
    return F.round(c * 100).cast("bigint")


def days_since(c: Column, day: str) -> Column:
    return F.datediff(c, F.lit(day).cast("date")).cast("bigint")


def minutes_since(c: Column, day: str) -> Column:
    return days_since(c, day) * 1440 + F.hour(c) * 60 + F.minute(c)


def orders2d(spark: SparkSession, sf_dir: str, *extra: str) -> DataFrame:
    """id, x0 (price in steps of 200), x1 (day of the order)"""
    o = read_table(spark, sf_dir, "orders")
    price = cents(F.col("o_totalprice"))
    return o.select(F.col("o_orderkey").alias("id"), ((price - price % 20000) / 20000).cast("bigint").alias("x0"), days_since(F.col("o_orderdate"), "1995-01-01").alias("x1"), *extra)


def lineitem3d(spark: SparkSession, sf_dir: str) -> DataFrame:
    """x0 (quantity), x1 (discount in percent), x2 (tax in percent); no id"""
    li = read_table(spark, sf_dir, "lineitem")
    return li.select(F.round("l_quantity").cast("bigint").alias("x0"), cents(F.col("l_discount")).alias("x1"), cents(F.col("l_tax")).alias("x2"))


def events2d(spark: SparkSession, sf_dir: str, *extra: str) -> DataFrame:
    """id, x0 (value in cents), x1 (minute of the event)"""
    e = read_table(spark, sf_dir, "events")
    return e.select(F.col("event_id").alias("id"), cents(F.col("value")).alias("x0"), minutes_since(F.col("ts"), "2024-01-01").cast("bigint").alias("x1"), *extra)


def customer2d(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = read_table(spark, sf_dir, "customer")
    return c.select(F.col("c_custkey").alias("id"), cents(F.col("c_acctbal")).alias("x0"), (F.col("c_nationkey").cast("bigint") * 10000).alias("x1"))


def part2d(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = read_table(spark, sf_dir, "part")
    return p.select(F.col("p_partkey").alias("id"), (F.col("p_size").cast("bigint") * 200).alias("x0"), (cents(F.col("p_retailprice")) - 90000).alias("x1"))


def users3d(spark: SparkSession, sf_dir: str) -> DataFrame:
    """id (user), x0 (events), x1 (sum of cents), x2 (days from the user's last event to the last of all)"""
    e = read_table(spark, sf_dir, "events").select("user_id", cents(F.col("value")).alias("c"), days_since(F.col("ts"), "2024-01-01").alias("d"))
    last = e.agg(F.max("d").alias("last"))
    users = e.groupBy("user_id").agg(F.count(F.lit(1)).alias("x0"), F.sum("c").alias("x1"), F.max("d").alias("seen"))
    return users.crossJoin(F.broadcast(last)).select(F.col("user_id").alias("id"), "x0", "x1", (F.col("last") - F.col("seen")).alias("x2"))  # one row of last


def docs4d(spark: SparkSession, sf_dir: str) -> DataFrame:
    """id, x0 (characters), x1 (words), x2 (lines), x3 (digits in 1,000 characters)"""
    d = read_table(spark, sf_dir, "documents").where(F.col("text").isNotNull())
    chars = F.length("text").cast("bigint")
    digits = F.regexp_count("text", F.lit("[0-9]")).cast("bigint")
    return d.select(
        F.col("doc_id").alias("id"), chars.alias("x0"), F.regexp_count("text", F.lit("[^ \\n]+")).cast("bigint").alias("x1"),
        (F.regexp_count("text", F.lit("\\n")) + 1).cast("bigint").alias("x2"), F.floor(1000 * digits / F.greatest(chars, F.lit(1))).cast("bigint").alias("x3"))


def embeddings64(spark: SparkSession, sf_dir: str) -> DataFrame:
    """id, v (packed lattice vector)"""
    e = read_table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").alias("id"), F.transform("embedding", lambda x: F.floor(x.cast("double") * 1048576).cast("bigint")).alias("v"))


def planted(ids: DataFrame, d: int = 3, id_col: str = "event_id") -> DataFrame:
    """id, x0.., truth: blobs, a strip, a hollow diamond, two densities and noise (truth -1), by the id alone.

    The recipe is integer arithmetic only, so SQL can rebuild it.
    """
    i = F.col(id_col).cast("bigint")
    kind = i % 8
    t = uniform(i, 111, 3000) - 1500
    side = 1 - 2 * (uniform(i, 112, 1000) % 2)
    blobs = {0: ((2000, 2000, 2000), 300), 6: ((2000, 2000, 2000), 300), 1: ((8000, 2000, 3000), 900), 4: ((2000, 7000, 8000), 500), 5: ((5000, 3000, 8000), 500)}
    strip = (5000 + uniform(i, 101, 5000) - 2500, 8000 + bell(i, 2, 200), 5000 + bell(i, 3, 200))
    ring = (8000 + t, 8000 + side * (1500 - F.abs(t)), 8000 + bell(i, 3, 100))
    axes = []
    for a in range(d):
        x = uniform(i, 121 + a, 10000)
        x = F.when(kind == 2, strip[a]).when(kind == 3, ring[a]).otherwise(x)
        for c, (centre, spread) in blobs.items():
            x = F.when(kind == c, centre[a] + bell(i, a + 1, spread)).otherwise(x)
        axes.append(x.cast("bigint").alias(f"x{a}"))
    truth = F.when(kind == 7, -1).when(kind == 6, 0).otherwise(kind).cast("int")
    return ids.select(i.alias("id"), *axes, truth.alias("truth"))


def planted3d(spark: SparkSession, sf_dir: str) -> DataFrame:
    return planted(read_table(spark, sf_dir, "events"), 3)


def planted2d(spark: SparkSession, sf_dir: str) -> DataFrame:
    return planted(read_table(spark, sf_dir, "events"), 2)


def generated(spark: SparkSession, n: int, d: int = 3) -> DataFrame:
    """Planted points of ids 0..n-1, made where they are used."""
    return planted(spark.range(n).withColumnRenamed("id", "event_id"), d)
