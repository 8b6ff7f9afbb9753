"""Streams equal their batch twins; late rows are dropped; batches that run again count once."""

import os

import pytest
from pyspark.sql import functions as F

from centroid_engine.plans.streams import E4
from centroid_engine.sources.tables import read_table
from centroid_engine.streaming import clusters


@pytest.fixture(scope="module")
def staged(spark, sf, tmp_path_factory):
    """The events as three files."""
    base = tmp_path_factory.mktemp("events")
    e = read_table(spark, sf, "events")
    for i in range(3):
        e.where(F.col("event_id") % 3 == i).coalesce(1).write.mode("append").parquet(f"{base}/in")
    return f"{base}/in", e.schema


def drain(df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def test_scores_and_windows(spark, sf, staged):
    path, schema = staged
    batch = clusters.score(read_table(spark, sf, "events"), E4)
    stream = clusters.score(clusters.read_events(spark, path, schema), E4)
    got = drain(stream, "scores")
    assert got.exceptAll(batch).count() == 0 and got.count() == batch.count()
    for name, f, column in (("tumbling", clusters.tumbling, "window"), ("sliding", clusters.sliding, "window")):
        got = clusters.window_minutes(drain(f(clusters.score(clusters.read_events(spark, path, schema), E4)), name, "complete"), column)
        want = clusters.window_minutes(f(batch), column)
        assert got.exceptAll(want).count() == 0 and got.count() == want.count()


def test_joins_and_dedup(spark, sf, staged):
    path, schema = staged
    stream = lambda: clusters.score(clusters.read_events(spark, path, schema), E4)
    n = read_table(spark, sf, "events").count()
    assert drain(clusters.centroid_names(stream(), E4), "named").count() == n
    one = clusters.event_points(clusters.read_events(spark, path, schema, 10))
    assert drain(clusters.once_each(one.unionByName(one.select("*"))), "once").count() == n
    pairs = drain(clusters.follow_ups(clusters.event_points(clusters.read_events(spark, path, schema, 10)), clusters.event_points(clusters.read_events(spark, path, schema, 10))), "pairs")
    batch = clusters.event_points(read_table(spark, sf, "events"))
    a, b = batch.select("id", "user_id", "ts").toDF("a", "u", "ta"), batch.select("id", "user_id", "ts").toDF("b", "v", "tb")
    want = a.join(b, F.expr("u = v and tb > ta and tb <= ta + interval 1 hour")).count()
    assert pairs.count() == want


def test_late_rows_are_dropped(spark, tmp_path):
    # the limit that one batch sets holds for rows from the batch after the next
    rows = [(1, "2024-01-01 00:00:00"), (2, "2024-01-03 00:00:00"), (3, "2024-01-03 01:00:00"), (4, "2024-01-01 01:00:00"), (5, "2024-01-06 00:00:00")]
    schema = "event_id bigint, user_id bigint, ts timestamp_ntz, event_type string, value double, props string"
    (tmp_path / "in").mkdir()
    for i, (e, t) in enumerate(rows):
        row = spark.sql(f"SELECT {e}L AS event_id, 1L AS user_id, timestamp_ntz'{t}' AS ts, 'click' AS event_type, 1.0D AS value, '' AS props")
        row.coalesce(1).write.parquet(str(tmp_path / f"step{i}"))
        part = next((tmp_path / f"step{i}").glob("part-*.parquet"))
        os.utime(part, (1_700_000_000 + i, 1_700_000_000 + i))  # files are read in order of their time
        part.rename(tmp_path / "in" / f"part-{i}.parquet")
    stream = clusters.with_late_limit(clusters.score(clusters.read_events(spark, str(tmp_path / "in"), schema), E4))
    got = drain(clusters.tumbling(stream), "late").groupBy(F.dayofmonth("window.start").alias("day")).agg(F.sum("n").alias("n")).collect()
    assert {r["day"]: r["n"] for r in got} == {1: 1, 3: 2}  # event 4 came two days late; the last window is still open


def test_mini_batch_counts_a_batch_once(spark, sf, staged):
    path, schema = staged
    keep = clusters.MiniBatchKMeans(E4)
    clusters.event_points(clusters.read_events(spark, path, schema)).writeStream.foreachBatch(keep).trigger(availableNow=True).start().awaitTermination()
    total = sum(s[0] for s in keep.states[keep.last])
    assert total == read_table(spark, sf, "events").count()
    before = keep.models[keep.last]
    keep(clusters.event_points(spark.read.schema(schema).parquet(path).where("event_id % 3 = 2")), keep.last)
    again = keep.models[keep.last]
    keep(clusters.event_points(spark.read.schema(schema).parquet(path).where("event_id % 3 = 2")), keep.last)
    assert keep.models[keep.last] == again and len(before) == len(again)


def test_cluster_changes(spark, sf, staged):
    path, schema = staged
    key = "spark.sql.streaming.stateStore.providerClass"
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        got = drain(clusters.cluster_changes(clusters.score(clusters.read_events(spark, path, schema, 10), E4)), "changes")
        rows = clusters.score(read_table(spark, sf, "events"), E4).orderBy("user_id", "ts", "id").collect()
        want = sum(a["user_id"] == b["user_id"] and a["cid"] != b["cid"] for a, b in zip(rows, rows[1:], strict=False))
        assert got.count() == want
    finally:
        spark.conf.unset(key)


def test_parquet_sink_resumes(spark, sf, staged, tmp_path):
    path, schema = staged
    for _ in range(2):
        clusters.write_scores(clusters.score(clusters.read_events(spark, path, schema), E4), str(tmp_path / "out"), str(tmp_path / "state")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == read_table(spark, sf, "events").count()


def test_rate_source_has_points(spark):
    df = clusters.rate_points(spark)
    assert df.isStreaming and {"id", "x0", "x1", "truth"} == set(df.columns)
