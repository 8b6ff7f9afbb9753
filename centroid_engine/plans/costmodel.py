"""Operation counts of the serial, shuffle and combine variants, and the break-even number of nodes.

N objects, k clusters, M passes, x mappers. Each count is an arithmetic expression of its arguments, so it takes
numbers or columns alike. form="printed" is the published algebra; form="audited" counts every pass of the combine
variant (M times the local sums, and k rows from each of x mappers at the merge).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Published break-even nodes: (N in millions, k, shuffle, combine); None stands for "more than 20".
PUBLISHED_BREAKEVEN = (
    (10, 2, None, 6), (10, 4, 7, 2), (10, 10, 2, 2),
    (100, 2, 11, 2), (100, 4, 10, 2), (100, 10, 2, 2),
    (500, 2, 16, 2), (500, 4, 16, 2), (500, 10, 2, 2),
    (1000, 2, None, 2), (1000, 4, 20, 3), (1000, 10, 2, 2),
)
#: Published seconds to converge by nodes, 100 K objects.
PUBLISHED_SECONDS = ((1, 110.0), (4, 71.0))
MOST_NODES = 20


def cost_serial(n, k, m):
    return n * k * m


def cost_shuffle_map(n, k, m, x):
    return n * k * m / x


def cost_shuffle_reduce(n, k, m):
    """One step to file each object under its cluster, one to add it up."""
    return n * m * 2


def cost_shuffle(n, k, m, x):
    return cost_shuffle_map(n, k, m, x) + cost_shuffle_reduce(n, k, m)


def cost_combine_map(n, k, m, x, form: str = "printed"):
    return (n * k * m + n) / x if form == "printed" else (n * k + n) * m / x


def cost_combine_reduce(n, k, m, x, form: str = "printed"):
    return n + k if form == "printed" else k * x * m


def cost_combine(n, k, m, x, form: str = "printed"):
    return cost_combine_map(n, k, m, x, form) + cost_combine_reduce(n, k, m, x, form)


def shuffle_wins(k, x):
    """Whether the shuffle variant needs no more operations than serial: k > 2 and x >= k / (k - 2), in whole numbers."""
    return (k > 2) & (x * (k - 2) >= k)


def combine_wins(n, k, m, x):
    """Whether the printed combine count is at most the shuffle count: the map term M k N / x stands on both sides."""
    return n + (n + k) * x <= n * m * 2 * x


def breakeven_model(n: int, k: int, m: int, variant: str = "shuffle", form: str = "printed", most: int = MOST_NODES) -> int | None:
    """The least number of nodes at which a variant needs fewer operations than serial; None if none up to ``most``.

    The shuffle variant may tie, as in the published inequality; the combine variant has to be below.
    """
    for x in range(1, most + 1):
        if variant == "shuffle" and cost_shuffle(n, k, m, x) <= cost_serial(n, k, m):
            return x
        if variant == "combine" and cost_combine(n, k, m, x, form) < cost_serial(n, k, m):
            return x
    return None


def grid(spark: SparkSession, sizes: DataFrame | None = None, **axes: list[int]) -> DataFrame:
    """All combinations of the axes' values, made where they are used; with ``sizes``, for each of its rows (such as n, counted from a table)."""
    df = spark.range(1).select() if sizes is None else sizes
    for name, values in axes.items():
        df = df.select("*", F.explode(F.array(*[F.lit(v).cast("bigint") for v in values])).alias(name))
    return df


def _sized(spark: SparkSession, sizes: DataFrame | None, ns, **axes: list[int]) -> DataFrame:
    return grid(spark, n=list(ns), **axes) if sizes is None else grid(spark, sizes.select("n"), **axes)


def cost_grid(spark: SparkSession, ns=(100, 100000, 10000000), ks=(2, 3, 4, 10), ms=(1, 2, 10), xs=(1, 2, 4, 8, 20), sizes: DataFrame | None = None) -> DataFrame:
    n, k, m, x = (F.col(c).cast("double") for c in "nkmx")
    return _sized(spark, sizes, ns, k=list(ks), m=list(ms), x=list(xs)).select(
        "n", "k", "m", "x", cost_serial(n, k, m).alias("serial"), cost_shuffle_map(n, k, m, x).alias("shuffle_map"), cost_shuffle_reduce(n, k, m).alias("shuffle_reduce"),
        cost_shuffle(n, k, m, x).alias("shuffle"), cost_combine_map(n, k, m, x).alias("combine_map"), cost_combine_reduce(n, k, m, x).alias("combine_reduce"),
        cost_combine(n, k, m, x).alias("combine_printed"), cost_combine_map(n, k, m, x, "audited").alias("combine_map_audited"),
        cost_combine_reduce(n, k, m, x, "audited").alias("combine_reduce_audited"), cost_combine(n, k, m, x, "audited").alias("combine_audited"))


def eq8_region(spark: SparkSession) -> DataFrame:
    k, x = F.col("k"), F.col("x")
    return grid(spark, k=list(range(2, 13)), x=list(range(1, 22))).select("k", "x", shuffle_wins(k, x).alias("wins"))


def counted_region(spark: SparkSession, sizes: DataFrame, m: int = 10) -> DataFrame:
    """The region of ``eq8_region`` from the operation counts themselves, for each n of ``sizes``: n, k, x, wins (in whole numbers)."""
    n, k, x = (F.col(c) for c in "nkx")
    return grid(spark, sizes.select("n"), k=list(range(2, 13)), x=list(range(1, 22))).select("n", "k", "x", (n * k * m + cost_shuffle_reduce(n, k, m) * x <= cost_serial(n, k, m) * x).alias("wins"))


def combine_region(spark: SparkSession, n: int = 1000, sizes: DataFrame | None = None) -> DataFrame:
    return _sized(spark, sizes, [n], k=list(range(2, 13)), m=list(range(1, 21)), x=list(range(1, 22))).select("n", "k", "m", "x", combine_wins(*(F.col(c) for c in "nkmx")).alias("wins"))


def breakeven_grid(spark: SparkSession, ns=(10000000, 100000000, 1000000000), ks=(2, 3, 4, 10), ms=(2, 10, 50), sizes: DataFrame | None = None) -> DataFrame:
    """n, k, m, form ("shuffle", "combine printed", "combine audited"), nodes (null: none up to MOST_NODES)."""
    g = _sized(spark, sizes, ns, k=list(ks), m=list(ms), x=list(range(1, MOST_NODES + 1)))
    n, k, m, x = (F.col(c).cast("double") for c in "nkmx")
    serial = cost_serial(n, k, m)
    wins = {"shuffle": cost_shuffle(n, k, m, x) <= serial, "combine printed": cost_combine(n, k, m, x) < serial, "combine audited": cost_combine(n, k, m, x, "audited") < serial}
    rows = g.select("n", "k", "m", "x", F.explode(F.array(*[F.struct(F.lit(f).alias("form"), w.alias("wins")) for f, w in wins.items()])).alias("f"))
    return rows.groupBy("n", "k", "m", F.col("f")["form"].alias("form")).agg(F.min(F.when(F.col("f")["wins"], F.col("x"))).alias("nodes"))


def published_breakeven(spark: SparkSession, m: int = 10, sizes: DataFrame | None = None) -> DataFrame:
    """The published table beside the model: n_million, k, variant, nodes (null where censored), censored, model_nodes, agrees.

    With ``sizes``, the model is of each n counted there, in a column n.
    """
    rows = [(n, k, v, nodes, nodes is None) for n, k, s, c in PUBLISHED_BREAKEVEN for v, nodes in (("shuffle", s), ("combine", c))]
    table = spark.createDataFrame(rows, "n_million bigint, k bigint, variant string, nodes bigint, censored boolean")
    g = grid(spark, x=list(range(1, MOST_NODES + 1)))
    both = table.crossJoin(F.broadcast(g))  # 20 rows
    n = F.col("n_million").cast("double") * 1000000
    if sizes is not None:
        both, n = sizes.select("n").crossJoin(both), F.col("n").cast("double")
    k, x = F.col("k").cast("double"), F.col("x").cast("double")
    wins = F.when(F.col("variant") == "shuffle", cost_shuffle(n, k, m, x) <= cost_serial(n, k, m)).otherwise(cost_combine(n, k, m, x) < cost_serial(n, k, m))
    out = both.groupBy(*(["n"] if sizes is not None else []), *table.columns).agg(F.min(F.when(wins, F.col("x"))).alias("model_nodes"))
    return out.withColumn("agrees", F.col("nodes").eqNullSafe(F.col("model_nodes")))
