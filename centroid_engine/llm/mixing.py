"""Mix sources to target weights: hash-random order, distributed prefix sums, exact budgets.

Main path: DataFrame functions only. Documents are placed in hash-random order inside their source; that order
is cut in equal ranges of the hash (a range sort whose bounds need no sample, as hashes are uniform), sizes are
summed by range, and each range knows the words that stand before it. So no source is ever in one task.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import SPACE, cut

WEIGHTS = (3, 1, 2)
BUDGET_PERCENT = 150
MAX_EPOCHS = 2
ROWS_PER_RANGE = 512
MAX_RANGES = 1 << 16
SEED = 20240229
#: Hash-random keys are numbers below this prime.
PRIME = 2147483647


def n_ranges(rows: int) -> int:
    """Ranges of the hash per source, from the number of all rows: a power of two."""
    return min(MAX_RANGES, 1 << max(0, math.ceil(math.log2(max(1, rows) / ROWS_PER_RANGE)))) if rows > ROWS_PER_RANGE else 1


def targets(sizes: DataFrame, weights=WEIGHTS, percent: int = BUDGET_PERCENT, epochs: int = MAX_EPOCHS) -> DataFrame:
    """(source, source_size) -> also ``target``: shares by weight, none above ``epochs`` times its size.

    Sources in code point order, null last, take the weights in turn. Filling is solved in closed form: sources
    sorted by cap/weight reach their cap in that order, so the level that spends the budget is found from running
    sums over the table of sources.
    """
    listed = F.array(*[F.lit(float(w)) for w in weights])
    order = W.orderBy(F.col("source").isNull(), F.col("source"))
    s = sizes.withColumn("__w", F.get(listed, (F.row_number().over(order) - 1) % len(weights))).withColumn("__cap", (epochs * F.col("source_size")).cast("double"))
    by_ratio = W.orderBy(F.col("__cap") / F.col("__w"), F.col("source").isNull(), F.col("source"))
    before = by_ratio.rowsBetween(W.unboundedPreceding, -1)
    rest = by_ratio.rowsBetween(W.currentRow, W.unboundedFollowing)
    s = s.withColumn("__capped", F.coalesce(F.sum("__cap").over(before), F.lit(0.0))).withColumn("__open", F.sum("__w").over(rest))
    budget = F.sum("source_size").over(W.partitionBy()) * percent / 100
    s = s.withColumn("__level", (budget - F.col("__capped")) / F.col("__open"))
    # the first source whose cap is not reached sets the level of all after it
    fits = F.col("__level") * F.col("__w") <= F.col("__cap")
    s = s.withColumn("__first", F.first(F.when(fits, F.struct("__capped", "__open")), ignorenulls=True).over(by_ratio.rowsBetween(W.unboundedPreceding, W.currentRow)))
    share = (budget - F.col("__first")["__capped"]) * F.col("__w") / F.col("__first")["__open"]
    return s.select("source", "source_size", F.when(F.col("__first").isNull(), F.col("__cap")).otherwise(F.least(share, F.col("__cap"))).alias("target"))


def order_key(id_: Column, seed: int = SEED) -> Column:
    """A hash-random number below PRIME, by integer arithmetic that any engine can repeat; an id that is no integer is hashed first, null counts as 0."""
    mixed = F.pmod(F.pmod(F.coalesce(id_.cast("long"), F.lit(0)), F.lit(PRIME)) * 48271 + seed, F.lit(PRIME))
    for by in (16807, 69621):
        mixed = F.pmod((mixed.bitwiseXOR(F.shiftright(mixed, 15))) * by + seed, F.lit(PRIME))
    return mixed


def word_count(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(f"[^{SPACE}]+")).cast("long")


def mix(docs: DataFrame, id_col: str = "doc_id", text: str = "text", source: str = "source", seed: int = SEED,
        weights=WEIGHTS, percent: int = BUDGET_PERCENT, epochs: int = MAX_EPOCHS) -> DataFrame:
    """One row per document: id, source, size, source_size, target, copies, taken.

    A source with target t and size S is read floor(t / S) times in whole (``copies``), and once more up to
    the exact budget: in hash order, until the words before a document reach the rest; the document on the edge
    is taken in part. ``taken`` counts words, repeats included. Null texts have size 0 and are taken 0; a source
    without words has target 0. Repeated rows (same id, same text) share a hash and are ordered next to each
    other, each counted. Empty table: empty result. Extra columns are ignored.
    """
    whole_number = docs.schema[id_col].dataType.typeName() in ("byte", "short", "integer", "long")
    key = order_key(F.col(id_col) if whole_number else F.xxhash64(id_col), seed)
    # texts are read once; what follows needs four numbers of each
    d = cut(docs.select(F.col(id_col).alias("doc_id"), F.col(source).alias("source"), word_count(F.col(text)).alias("size"), key.alias("__key")))
    ranges = n_ranges(d.count())
    d = d.withColumn("__range", F.expr(f"__key div {-(-PRIME // ranges)}"))
    sums = d.groupBy("source", "__range").agg(F.sum("size").alias("__sum"))
    per_source = targets(sums.groupBy("source").agg(F.sum("__sum").alias("source_size")), weights, percent, epochs)
    within = W.partitionBy("source").orderBy("__range").rowsBetween(W.unboundedPreceding, -1)
    starts = sums.withColumn("__start", F.coalesce(F.sum("__sum").over(within), F.lit(0)).cast("long")).select("source", "__range", "__start")
    starts = starts.join(per_source, starts["source"].eqNullSafe(per_source["source"])).drop(per_source["source"])
    starts = starts.withColumnsRenamed({"source": "__s", "__range": "__r"})
    run = W.partitionBy("source", "__range").orderBy("__key", "doc_id", "size").rowsBetween(W.unboundedPreceding, -1)
    d = d.withColumn("__inside", F.coalesce(F.sum("size").over(run), F.lit(0)))
    d = d.join(starts, d["source"].eqNullSafe(F.col("__s")) & (F.col("__range") == F.col("__r")))
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    rest = F.floor(F.col("target")).cast("long") - whole * F.col("source_size")
    part = F.greatest(F.lit(0).cast("long"), F.least(F.col("size"), rest - (F.col("__start") + F.col("__inside"))))
    return d.select("doc_id", "source", "size", "source_size", "target", whole.alias("copies"), (whole * F.col("size") + part).cast("long").alias("taken"))
