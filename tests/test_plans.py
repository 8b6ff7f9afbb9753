"""Physical plans, sources and sinks."""

import pytest
from pyspark.sql import functions as F

from centroid_engine.operators import update as up
from centroid_engine.operators.assign import assign
from centroid_engine.plans.registry import C4
from centroid_engine.sources import tables


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_combine_adds_up_before_the_exchange(spark, sf):
    text = plan(up.update_combine(assign(tables.orders2d(spark, sf), C4, mode="literal")))
    assert text.index("Exchange") < text.index("partial_sum") and "CartesianProduct" not in text
    assert "o_totalprice" in text and "o_orderpriority" not in text


def test_shuffle_variant_moves_all_rows(spark, sf):
    text = plan(up.update_shuffle(assign(tables.orders2d(spark, sf), C4, mode="literal")))
    assert text.index("partial_sum") < text.index("Exchange") and "REPARTITION" in text


def test_filters_reach_the_scan(spark, sf):
    from centroid_engine.plans import QUERIES

    text = plan(QUERIES["scan_pushdown"](spark, sf))
    assert "GreaterThan(o_totalprice,250000.0)" in text and "GreaterThanOrEqual(o_orderdate" in text


def test_published_row_is_a_broadcast_of_one_row(spark, sf):
    text = plan(assign(tables.orders2d(spark, sf), C4))
    assert "BroadcastNestedLoopJoin" in text and "Exchange hash" not in text


@pytest.mark.parametrize("fmt", ["parquet", "orc", "json", "csv"])
def test_round_trip(spark, sf, tmp_path, fmt):
    pts = tables.orders2d(spark, sf)
    tables.write_points(pts, str(tmp_path / fmt), fmt)
    back = tables.read_points(spark, str(tmp_path / fmt), pts.schema, fmt)
    assert back.exceptAll(pts).count() == 0 and back.count() == pts.count()


def test_partitioned_sink_prunes(spark, sf, tmp_path):
    near = assign(tables.orders2d(spark, sf), C4)
    tables.write_points(near, str(tmp_path / "c"), partition_by="cid")
    back = spark.read.parquet(str(tmp_path / "c")).where("cid = 2")
    assert back.count() == near.where("cid = 2").count()
    assert "PartitionFilters: [isnotnull(cid" in plan(back)


def test_generated_points(spark):
    a, b = tables.generated(spark, 64), tables.planted(spark.range(64).select(F.col("id").alias("event_id")))
    assert a.exceptAll(b).count() == 0 and tables.docs4d(spark, "/root/testdata/sf0.001").count() > 0
