"""The registered queries of the training-data operators: each over its whole table, with production settings."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, html_text, line_dedup, mixing, near_dup, pii, quality_rules, quotes, suffix_dedup, url_filter
from .common import table

#: Host, path start and verdict of the URL rules.
URL_RULES = [
    url_filter.Rule("org", "/", "allow"),
    url_filter.Rule("example.org", "/es/", "block"),
    url_filter.Rule("example.org", "/en/1", "block"),
    url_filter.Rule("com", "/fr/", "allow"),
    url_filter.Rule("com", "/de/", "block"),
]


def labelled_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(url, blocked): a page's path ends in the id of its document; it is to be blocked if that is labelled
    toxic or of low quality."""
    _, path = url_filter.split_url(F.col("url"))
    pages = table(spark, sf_dir, "pages").select("url", F.regexp_extract(path, r"^/[^/]*/([0-9]{1,18})", 1).try_cast("long").alias("doc_id"))
    labels = table(spark, sf_dir, "labels").select("doc_id", F.when((F.col("quality") == 0) | (F.col("toxic") == 1), 1).otherwise(0).alias("blocked"))
    return pages.where(F.col("doc_id").isNotNull()).join(labels, "doc_id").select("url", "blocked")


def op1_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    model = url_filter.fit(labelled_urls(spark, sf_dir))
    judged = url_filter.judge(table(spark, sf_dir, "pages").select("page_id", "url"), URL_RULES, model)
    return judged.select("page_id", "host", "path", "rule", "verdict", "score")


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate.contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.concat_ws(",", "items"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = quality_rules.judge(table(spark, sf_dir, "documents"), carry=["doc_id"])
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


QUERIES = {
    "op1_url_filters": op1_url_filters,
    "op8_decontamination": op8_decontamination,
    "op9_mixing": op9_mixing,
    "op10_quality_rules": op10_quality_rules,
}


def op2_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dup.near_duplicates(table(spark, sf_dir, "documents")).drop("class_id")


def op5_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extract(table(spark, sf_dir, "pages").select("page_id", "url", "html")).withColumn("n_chars", F.length("text").cast("long"))


QUERIES |= {"op2_minhash_near_dedup": op2_minhash_near_dedup, "op5_html_extraction": op5_html_extraction}


def op7_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_dedup.dedup_lines(table(spark, sf_dir, "documents").select("doc_id", "text")).select("doc_id", "n_lines", "n_removed", "text")


QUERIES |= {"op7_line_dedup": op7_line_dedup}

#: Of the surrogates; a production run passes its own.
SURROGATE_KEY = "surrogates-1"


def op3_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii.pseudonymise(table(spark, sf_dir, "documents").select("doc_id", "text"), SURROGATE_KEY)


def op4_quotation_linking(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quotes.link_quotes(table(spark, sf_dir, "conversations"))


QUERIES |= {"op3_pii_surrogates": op3_pii_surrogates, "op4_quotation_linking": op4_quotation_linking}


def op6_suffix_array_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = suffix_dedup.remove_repeats(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "n_bytes", "n_removed", F.size("spans").cast("long").alias("n_spans"), F.col("rest_sha256").alias("kept_sha256"))


QUERIES["op6_suffix_array_dedup"] = op6_suffix_array_dedup
