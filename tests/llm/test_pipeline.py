"""The pipeline's stages, each on what the one before kept."""

from conftest import SF
from pyspark.sql import functions as F

import corpus_pipeline
from centroid_engine.llm import decontaminate, near_dup, quality_rules
from centroid_engine.llm.common import cut


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    held = {}
    for name, stage in corpus_pipeline.STAGES:
        out = cut(stage(spark, docs, sf))
        held[name] = (docs, out)
        if name != "mix":
            assert sorted(out.columns) == sorted(docs.columns)
        docs = out
    before, after = held["quality"]
    kept = quality_rules.judge(before).where("kept").select("doc_id")
    assert kept.exceptAll(after.select("doc_id")).count() == 0 == after.select("doc_id").exceptAll(kept).count()
    before, after = held["near_dedup"]
    assert near_dup.near_duplicates(after, words=5).where("not kept").count() == 0
    assert near_dup.near_duplicates(before, words=5).select("component_id").distinct().count() == after.count()
    before, after = held["decontaminate"]
    bench = spark.read.parquet(f"{sf}/benchmark.parquet")
    assert decontaminate.contamination(after, bench).where("n_hit > 0").count() == 0
    assert before.count() - after.count() == decontaminate.contamination(before, bench).where("n_hit > 0").count()
    before, after = held["mix"]
    assert after.where(F.col("taken") > 2 * F.col("size")).count() == 0 and 0 < after.count() <= before.count()
    run = corpus_pipeline.run(spark, SF)
    assert run.select("doc_id", "taken").exceptAll(after.select("doc_id", "taken")).count() == 0


def test_stages_take_odd_documents(spark, sf):
    schema = "doc_id bigint, text string, lang string, source string, n_chars bigint"
    good = " ".join(f"w{i}" for i in range(60))
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (3, good, None, "a", None), (3, good, None, "a", None), (4, good + " end", "en", None, 5)]
    for docs in (spark.createDataFrame(rows, schema), spark.createDataFrame([], schema)):
        docs = docs.withColumn("size", F.lit("mine")).withColumn("key", F.lit(1))
        for _, stage in corpus_pipeline.STAGES:
            docs = cut(stage(spark, docs, sf))
        assert docs.count() <= 2
