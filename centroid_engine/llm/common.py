"""Word expressions, table access and lineage cuts shared by the training-data operators."""

from __future__ import annotations

import sys
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of the word contracts, as a Java character class body.
SPACE = r"\x20\x09-\x0D"
#: Separators of the alphanumeric word contract (after A-Z became a-z).
PUNCT = r"\x00-\x2F\x3A-\x60\x7B-\x7F"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def by_value(module: str) -> None:
    """Send the functions of ``module`` to executors whole, so that they need not have this package installed."""
    from pyspark import cloudpickle

    cloudpickle.register_pickle_by_value(sys.modules[module])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, or the checkpoint folder of the context."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return named.rstrip("/")


#: Lets Spark delete the shuffle files of a query when it ends. Off for most sessions, and set only while a cut is written.
CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def cut(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared folder and read it back, so later stages never recompute it, nor need its shuffle files."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/cut-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEAN, None)
    spark.conf.set(CLEAN, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(CLEAN, before) if before is not None else spark.conf.unset(CLEAN)
    return spark.read.schema(df.schema).parquet(path)


#: Bits of the filter of ``probable``: 4 MB, whatever the tables hold.
FILTER_BITS = 1 << 25


def fixed_filter(hashes: DataFrame):
    """A broadcast bit map of the 64-bit hashes in the one column of ``hashes``, two bits each; ``may_hold`` reads it."""
    import numpy as np

    h = hashes.toDF("h")
    at = h.select(F.explode(F.array(F.col("h").bitwiseAND(F.lit(FILTER_BITS - 1)), F.shiftrightunsigned("h", 32).bitwiseAND(F.lit(FILTER_BITS - 1)))).alias("at"))
    at = at.select((F.col("at") + 1).alias("at"))  # Spark counts positions from 1
    rows = at.groupBy(F.expr("bitmap_bucket_number(at)").alias("part")).agg(F.expr("bitmap_construct_agg(bitmap_bit_position(at))").alias("bits")).collect()  # at most 1,025 rows of 4 KB
    held = np.zeros((FILTER_BITS // 32768 + 2, 4096), np.uint8)
    for r in rows:
        held[r["part"]] = np.frombuffer(r["bits"], np.uint8)
    return hashes.sparkSession.sparkContext.broadcast(held)


def may_hold(bits, hashes):
    """Which of the hashes are in the bit map, or share both bits with others that are."""
    import numpy as np

    out = np.ones(len(hashes), bool)
    for at in (hashes & (FILTER_BITS - 1), (hashes >> 32) & (FILTER_BITS - 1)):
        bucket, bit = at // 32768 + 1, at % 32768
        out &= ((bits[bucket, bit // 8] >> (bit % 8).astype(np.uint8)) & 1).astype(bool)
    return out


def probable(df: DataFrame, key: str, wanted: DataFrame) -> DataFrame:
    """The rows of ``df`` whose ``key`` may be in ``wanted`` (its first column), before a join moves them.

    A filter of a fixed size: it never drops a row that is wanted, and lets through more of the others the
    more keys are wanted.
    """
    import pyarrow as pa

    shared = fixed_filter(wanted.select(F.xxhash64(wanted.columns[0])))

    def run(batches):
        for batch in batches:
            left = batch.filter(pa.array(may_hold(shared.value, batch.column(batch.num_columns - 1).to_numpy())))
            yield pa.RecordBatch.from_arrays(left.columns[:-1], names=left.schema.names[:-1])

    return df.withColumn("__at", F.xxhash64(key)).mapInArrow(run, df.schema)


def ascii_lower(text: Column) -> Column:
    """A-Z only; other letters stay as they are."""
    return F.translate(text, UPPER, LOWER)


def with_words(df: DataFrame, text: Column, separators: str, out: str = "words") -> DataFrame:
    """Add the array of words of ``text`` (null: empty), cut at runs of ``separators``."""
    raw = f"__{out}_raw"
    df = df.withColumn(raw, F.split(F.coalesce(text, F.lit("")), f"[{separators}]+"))
    lead = F.when(F.col(raw)[0] == "", 1).otherwise(0)
    trail = F.when(F.element_at(raw, -1) == "", 1).otherwise(0)
    return df.withColumn(out, F.slice(raw, lead + 1, F.greatest(F.size(raw) - lead - trail, F.lit(0)))).drop(raw)


def doubled_hashes(df: DataFrame, words: str, width: int, out: str) -> DataFrame:
    """Add the array of 64-bit hashes of all ``width``-word windows of ``words``, by doubling.

    A window of 2k words hashes the hashes of its halves; other widths join a doubled part and a rest, so
    each word is hashed once and each window costs about log2(width) mixes.
    """
    df = df.withColumn("__h1", F.transform(F.col(words), lambda w: F.xxhash64(w)))
    have, size, made = "__h1", 1, ["__h1"]
    bits = bin(width)[3:]
    for bit in bits:
        # windows of size 2*size, then 2*size+1 where the bit is set
        have2 = f"__h{2 * size}"
        n = F.size(have) - size
        df = df.withColumn(have2, F.zip_with(F.slice(have, 1, F.greatest(n, F.lit(0))), F.when(n > 0, F.slice(have, size + 1, n)).otherwise(F.slice(have, 1, 0)), lambda a, b: F.xxhash64(a, b)))
        have, size = have2, 2 * size
        made.append(have)
        if bit == "1":
            odd = f"__h{size + 1}"
            n = F.size(have) - 1
            df = df.withColumn(odd, F.zip_with(F.slice(have, 1, F.greatest(n, F.lit(0))), F.when(n > 0, F.slice("__h1", size + 1, n)).otherwise(F.slice(have, 1, 0)), lambda a, b: F.xxhash64(a, b)))
            have, size = odd, size + 1
            made.append(odd)
    return df.withColumnRenamed(have, out).drop(*[m for m in made if m != have])


def discard(*tables: DataFrame) -> None:
    """Delete the tables of ``cut`` that nothing will read again."""
    for df in tables:
        spark = df.sparkSession
        jvm = spark.sparkContext._jvm
        for name in df.inputFiles()[:1]:
            path = jvm.org.apache.hadoop.fs.Path(name).getParent()
            if "/cut-" in path.toString():
                path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


by_value(__name__)
