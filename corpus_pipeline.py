"""A corpus from raw documents: quality rules, line dedup, near-duplicate removal, decontamination, mixing.

Each stage takes (spark, docs, sf_dir), works on all rows its predecessor kept and returns the columns of
``documents``, but for the last, which adds the mix. ``run`` writes each stage as Parquet to the shared folder
and reads it again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from centroid_engine.llm import decontaminate, line_dedup, mixing, near_dup, quality_rules
from centroid_engine.llm.common import cut, table

#: Near-duplicate stage: shingles of five words.
STAGE_SHINGLE = 5


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the rules, from hosts that are not refused."""
    return quality_rules.judge(docs).where("kept").select(*docs.columns)


def unique_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without lines that stand in an earlier one; those with no text left go."""
    out = line_dedup.dedup_lines(docs).where((F.col("n_removed") == 0) | F.col("text").rlike(r"\S")).select(*docs.columns)
    return out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else out


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, the one of least id, of each group of near duplicates.

    Different texts that share this id all stay, as do documents without an id.
    """
    kept = near_dup.near_duplicates(docs, words=STAGE_SHINGLE).where("kept and doc_id is not null").select("doc_id").distinct()
    found = docs.join(kept, "doc_id", "left_semi").withColumn("__key", F.xxhash64("text")).dropDuplicates(["doc_id", "__key"]).drop("__key")
    return found.unionByName(docs.where("doc_id is null"))


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no window of a benchmark item."""
    found = decontaminate.occurrences(docs, table(spark, sf_dir, "benchmark")).select("doc_id", F.col("doc_key").alias("__key")).distinct()
    return docs.withColumn("__key", F.xxhash64("text")).join(found, ["doc_id", "__key"], "left_anti").select(*docs.columns)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the mix takes, with size, source_size, target, copies and taken words (columns of those names are replaced)."""
    taken = mixing.mix(docs).where("taken > 0").drop("source")
    return docs.drop(*[c for c in taken.columns if c != "doc_id"]).join(taken, "doc_id")


STAGES = [("quality", quality), ("line_dedup", unique_lines), ("near_dedup", near_duplicates), ("decontaminate", decontaminated), ("mix", mixed)]
#: Line and near-duplicate groups need connected components; tested against brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
