"""Clusters on streams. The events are scored with a frozen model; windows, joins and state follow on the scores."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from centroid_engine.functions.shipping import by_value
from centroid_engine.operators.assign import assign
from centroid_engine.operators.points import Centroids
from centroid_engine.operators.update import update_combine
from centroid_engine.sources.tables import cents, minutes_since

by_value(__name__)


def event_points(events: DataFrame) -> DataFrame:
    """id, x0, x1, user_id, ts of a batch or a stream of events."""
    return events.select(F.col("event_id").alias("id"), cents(F.col("value")).alias("x0"), minutes_since(F.col("ts"), "2024-01-01").cast("bigint").alias("x1"), "user_id", F.col("ts").cast("timestamp").alias("ts"))


def score(events: DataFrame, cen: Centroids) -> DataFrame:
    """Stateless: the model is literals of the plan, so the same code runs on batches and streams."""
    return assign(event_points(events), cen, "unrolled", "literal")


def read_events(spark: SparkSession, path: str, schema, per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def rate_points(spark: SparkSession, rows_per_second: int = 100) -> DataFrame:
    """A generated stream in the shape of ``event_points``, for load tests: ids from the rate source, planted coordinates."""
    from centroid_engine.sources.tables import planted

    rate = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return planted(rate.withColumnRenamed("value", "event_id"), 2)


def write_scores(scored: DataFrame, path: str, checkpoint: str):
    """Scores as parquet files, each batch once; resumes from its checkpoint."""
    return scored.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def tumbling(scored: DataFrame, size: str = "1 day") -> DataFrame:
    return scored.groupBy(F.window("ts", size), "cid").agg(F.count(F.lit(1)).alias("n"))


def sliding(scored: DataFrame, size: str = "1 day", step: str = "6 hours") -> DataFrame:
    return scored.groupBy(F.window("ts", size, step), "cid").agg(F.count(F.lit(1)).alias("n"))


def sessions(scored: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return scored.groupBy(F.session_window("ts", gap), "cid").agg(F.count(F.lit(1)).alias("n"))


def window_minutes(df: DataFrame, column: str) -> DataFrame:
    """The window's start as minutes since 2024, in place of the window."""
    start = (F.col(column)["start"].cast("bigint") - 1704067200) / 60
    return df.select(F.floor(start).cast("bigint").alias("start_minute"), "cid", "n")


def with_late_limit(scored: DataFrame, delay: str = "2 hours") -> DataFrame:
    """Rows later than ``delay`` behind the newest seen are dropped by the windows above."""
    return scored.withWatermark("ts", delay)


def centroid_names(scored: DataFrame, cen: Centroids) -> DataFrame:
    """Stream-static join with the centroid table, which has k rows."""
    table = scored.sparkSession.createDataFrame([(j, *map(float, c)) for j, c in enumerate(cen)], "cid int, c0 double, c1 double")
    return scored.join(F.broadcast(table), "cid")


def follow_ups(left: DataFrame, right: DataFrame, within: str = "1 hour", delay: str = "2 hours") -> DataFrame:
    """Interval join of two streams: events of a user on the right that follow one on the left within a time."""
    a = left.select(F.col("id").alias("a"), F.col("user_id").alias("ua"), F.col("ts").alias("ta")).withWatermark("ta", delay)
    b = right.select(F.col("id").alias("b"), F.col("user_id").alias("ub"), F.col("ts").alias("tb")).withWatermark("tb", delay)
    return a.join(b, F.expr(f"ua = ub and tb > ta and tb <= ta + interval {within}"))


def once_each(events: DataFrame, delay: str = "2 hours") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["id"])


class MiniBatchKMeans:
    """Decayed sums by cluster, one update per batch; a batch that runs again starts from the state before it, so it counts once.

    Only the last batch can run again, so the states of the last two batches are all that is held.
    """

    def __init__(self, cen: Centroids, decay: float = 1.0):
        self.decay = decay
        self.states: dict[int, list[tuple]] = {-1: [(0.0, *(0.0 for _ in c)) for c in cen]}
        self.models: dict[int, Centroids] = {-1: cen}

    @property
    def last(self) -> int:
        return max(self.models)

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        before = max(b for b in self.models if b < batch_id)
        cen, state = self.models[before], self.states[before]
        rows = {r["cid"]: r for r in update_combine(assign(batch, cen).select("cid", *[c for c in batch.columns if c[:1] == "x"])).collect()}  # k rows
        new_state, new_cen = [], []
        for j, c in enumerate(cen):
            n, *s = (self.decay * v for v in state[j])
            if j in rows:
                n += rows[j]["n"]
                s = [v + rows[j][f"s{i}"] for i, v in enumerate(s)]
            new_state.append((n, *s))
            new_cen.append(tuple(v / n for v in s) if n > 0 else c)
        self.states[batch_id], self.models[batch_id] = new_state, tuple(new_cen)
        for old in sorted(self.models)[:-2]:
            del self.states[old], self.models[old]


def cluster_changes(scored: DataFrame) -> DataFrame:
    """user_id, was, now: emitted whenever a user's latest event falls in another cluster than the one before.

    Needs the RocksDB state store: spark.sql.streaming.stateStore.providerClass.
    """
    import pandas as pd
    from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

    class LastCluster(StatefulProcessor):
        def init(self, handle: StatefulProcessorHandle) -> None:
            self.last = handle.getValueState("last", "cid int")

        def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:  # noqa: N802, N803
            all_rows = pd.concat(list(rows)).sort_values(["ts", "id"])
            was = self.last.get()[0] if self.last.exists() else None
            out = []
            for now in all_rows["cid"]:
                now = int(now)
                if was is not None and now != was:
                    out.append((key[0], was, now))
                was = now
            self.last.update((was,))
            yield pd.DataFrame(out, columns=["user_id", "was", "now"])

        def close(self) -> None:
            pass

    return scored.groupBy("user_id").transformWithStateInPandas(LastCluster(), outputStructType="user_id bigint, was int, now int", outputMode="Append", timeMode="None")
