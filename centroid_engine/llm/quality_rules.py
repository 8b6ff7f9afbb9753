"""Quality rules per document, and verdicts on hosts with few or many failing documents.

Main path: DataFrame functions only. One scan computes the rules; only (host, counts) rows are shuffled.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, cut, doubled_hashes, with_words

MIN_WORDS = 20
MAX_REPEAT_PERCENT = 30
WINDOW = 8
#: A host whose shrunken failure rate is above this is refused as a whole.
HOST_FAILURE_LIMIT = 0.8


def measures(docs: DataFrame, text: str = "text") -> DataFrame:
    """Add n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed to ``docs``.

    Null or empty texts have all measures 0 and fail for too few words. Repeated rows are judged alone.
    Windows are compared by 64-bit hashes within one text.
    """
    keep = docs.columns
    body = F.coalesce(F.col(text), F.lit(""))
    df = docs.withColumn("__text", body)
    df = with_words(df, F.col("__text"), SPACE, "__words")
    df = doubled_hashes(df, "__words", WINDOW, "__win")
    df = df.withColumn("__lines", F.filter(F.split("__text", "\n"), lambda x: x.rlike(f"[^{SPACE}]")))
    df = df.withColumn("__many", F.size(F.array_distinct("__win")) < F.size("__win"))
    # Only texts with a repeated window sort their windows.
    df = df.withColumn("__win", F.when(F.col("__many"), F.col("__win")).otherwise(F.slice("__win", 1, 0)))
    df = df.withColumn("__sorted", F.sort_array(F.transform("__win", lambda h, i: F.struct(h.alias("h"), i.alias("p")))))
    near = F.transform("__sorted", lambda x, i: F.when((F.get("__sorted", i - 1)["h"] == x["h"]) | (F.get("__sorted", i + 1)["h"] == x["h"]), x["p"]))
    df = df.withColumn("__hit", F.sort_array(F.filter(near, lambda p: p.isNotNull())))
    covered = F.aggregate(
        "__hit", F.struct(F.lit(0).cast("long").alias("n"), F.lit(-WINDOW).alias("last")),
        lambda a, p: F.struct((a["n"] + F.least(F.lit(WINDOW), p - a["last"])).alias("n"), p.alias("last")), lambda a: a["n"])
    df = df.select(
        *keep,
        F.size("__words").cast("long").alias("n_words"),
        F.length(F.regexp_replace("__text", f"[{SPACE}]+", "")).cast("long").alias("word_chars"),
        F.regexp_count("__text", F.lit("[#*$%&|<>]")).cast("long").alias("n_symbols"),
        (F.size("__lines") - F.size(F.array_distinct("__lines"))).cast("long").alias("n_dup_lines"),
        covered.alias("n_repeat_words"),
    )
    return df.withColumn("base_failed", base_failed())


def base_failed() -> Column:
    return (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))


def host_verdicts(measured: DataFrame, host: str, limit: float = HOST_FAILURE_LIMIT) -> DataFrame:
    """(host, n_docs, n_failed, shrunk_rate, host_kept), one row per host; a null host is a host of its own.

    The beta prior has the mean and (by moments, weighted by documents) the spread of the hosts' rates: with
    one host, or hosts as alike as chance makes them, all rates shrink to the common mean. Sums are taken over
    integers, so that no order of rows changes them.
    """
    hosts = measured.groupBy(F.col(host).alias("host")).agg(F.count(F.lit(1)).alias("n_docs"), F.count_if("base_failed").alias("n_failed"))
    total = hosts.agg(
        F.sum("n_docs").alias("n"), F.sum("n_failed").alias("f"), F.count(F.lit(1)).alias("k"),
        F.sum((1000000 * F.col("n_failed") * F.col("n_failed")).cast("decimal(38,0)") / F.col("n_docs").cast("decimal(18,0)")).cast("double").alias("q"),
        F.sum((F.col("n_docs") * F.col("n_docs")).cast("decimal(38,0)")).cast("double").alias("n2"))
    m = F.col("f") / F.col("n")
    # between-host variance by moments, from sum n_i (p_i - m)^2
    spread = F.col("q") / 1e6 - F.col("n") * m * m
    tau2 = (spread - (F.col("k") - 1) * m * (1 - m)) / (F.col("n") - F.col("n2") / F.col("n") - (F.col("k") - 1) + 1e-9)
    strength = F.when((tau2 > 0) & (m > 0) & (m < 1), F.greatest(m * (1 - m) / tau2 - 1, F.lit(1e-3))).otherwise(F.lit(1e9))
    prior = total.select((m * strength).alias("a"), ((1 - m) * strength).alias("b"))
    rate = (F.col("n_failed") + F.col("a")) / (F.col("n_docs") + F.col("a") + F.col("b"))
    return hosts.crossJoin(F.broadcast(prior)).select("host", "n_docs", "n_failed", rate.alias("shrunk_rate"), (rate <= limit).alias("host_kept"))  # one row of prior


def judge(docs: DataFrame, text: str = "text", host: str = "source", limit: float = HOST_FAILURE_LIMIT, carry: list[str] | None = None) -> DataFrame:
    """``docs`` with the measures, ``shrunk_rate`` and ``kept`` (false for a failed rule or a refused host).

    An empty table gives an empty result. The measures are written once to the shared folder and read for
    both the host counts and the join, with the columns ``carry`` of ``docs`` and the host (None: all columns, so
    also the texts); columns of ``docs`` that carry the name of a measure are replaced.
    """
    own = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "shrunk_rate", "host_kept", "kept"]
    measured = measures(docs.select(*[c for c in docs.columns if c not in own]), text)
    if carry is not None:
        measured = measured.select(*dict.fromkeys([*carry, host]), *[c for c in own if c in measured.columns])
    measured = cut(measured)
    hosts = host_verdicts(measured, host, limit).select(F.col("host").alias("__host"), "shrunk_rate", "host_kept")
    joined = measured.join(hosts, F.col(host).eqNullSafe(F.col("__host")), "left")
    return joined.withColumn("kept", ~F.col("base_failed") & F.coalesce(F.col("host_kept"), F.lit(True))).drop("__host", "host_kept")
