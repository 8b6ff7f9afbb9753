"""Tables over run records, restart of a fit, packed points."""

import pytest

from centroid_engine.operators import init, metrics, scaling
from centroid_engine.operators.fit import kmeans_fit
from centroid_engine.operators.points import pack
from centroid_engine.sources import tables

RUNS = [
    {"variant": v, "n": 100, "k": k, "d": 2, "x": x, "seconds": 2 * (o + k * 8 / x), "iterations": 2}
    for v, o in (("combine", 1.0), ("shuffle", 5.0)) for k in (2, 4) for x in (1, 2, 4)
] + [{"variant": "serial", "n": 100, "k": k, "d": 2, "x": 1, "seconds": k * 10.0, "iterations": 2} for k in (2, 4)]


def test_curves(spark):
    runs = scaling.runs_table(spark, RUNS)
    curve = {(r["variant"], r["k"], r["x"]): r for r in scaling.scaling_curve(runs.where("variant <> 'serial'")).collect()}
    at = curve["combine", 4, 4]
    assert at["pass_seconds"] == 9.0 and at["speedup"] == pytest.approx(33 / 9) and at["efficiency"] == pytest.approx(33 / 36) and at["improvement"] == pytest.approx(24 / 33)
    assert all(r["speedup"] == 1 for (_, _, x), r in curve.items() if x == 1)
    effect = {(r["variant"], r["x"], r["k"]): r for r in scaling.k_effect(runs).collect()}
    assert effect["shuffle", 4, 2]["ratio"] == pytest.approx(9 / 10) and effect["shuffle", 4, 2]["falls"] is None
    assert effect["shuffle", 4, 4]["ratio"] == pytest.approx(13 / 20) and effect["shuffle", 4, 4]["falls"]
    for r in scaling.pass_overhead(runs).collect():
        assert r["start_seconds"] == pytest.approx({"combine": 1.0, "shuffle": 5.0}[r["variant"]]) and r["shared_seconds"] == pytest.approx(8 * r["k"])
    assert scaling.scaling_curve(runs.limit(0)).count() == scaling.k_effect(runs.limit(0)).count() == 0


def test_restart(spark, sf, tmp_path):
    pts = tables.orders2d(spark, sf)
    whole = kmeans_fit(pts, 4, init="first")
    kmeans_fit(pts, 4, init="first", max_iter=3, checkpoint=f"{tmp_path}/m")
    again = kmeans_fit(pts, 4, init="density", checkpoint=f"{tmp_path}/m")
    assert again.centroids == whole.centroids and again.iterations == whole.iterations and again.converged and len(again.history) == whole.iterations - 3
    assert kmeans_fit(pts, 4, checkpoint=f"{tmp_path}/m").history == []


def test_packed_points(spark, sf):
    pts = tables.orders2d(spark, sf)
    wide = kmeans_fit(pts, 3, init="first", max_iter=4)
    for variant in ("combine", "shuffle", "arrow"):
        assert kmeans_fit(pack(pts), 3, init="first", max_iter=4, variant=variant).centroids == wide.centroids
    assert len(kmeans_fit(pack(pts), 3, init="slabs", max_iter=2).centroids) == 3


def test_slabs_and_bytes(spark, sf, monkeypatch):
    pts = tables.orders2d(spark, sf)
    monkeypatch.setattr(init, "EXACT_ROWS", 10)
    with pytest.raises(ValueError):
        init.init_density_slabs(pts, 4, exact=True)
    near = pts.selectExpr("*", "cast(id % 2 as int) as cid")
    assert metrics.shuffle_bytes(near, "shuffle", 4) == 24 * pts.count() and metrics.shuffle_bytes(near, "combine", 4) <= 32 * 8


def test_exact_slabs_by_counts(spark, sf, monkeypatch):
    from centroid_engine.plans import QUERIES
    from centroid_engine.sources.tables import orders2d

    pts = orders2d(spark, sf)
    for k in (2, 4, 7):
        assert init.init_exact_slabs(pts, k, buckets=16) == init.init_density_slabs(pts, k, exact=True)
    want = [tuple(r) for r in QUERIES["w_init_slabs"](spark, sf).collect()]
    monkeypatch.setattr(init, "EXACT_ROWS", 10)
    assert [tuple(r) for r in QUERIES["w_init_slabs"](spark, sf).collect()] == want
    # one id twice at the end of a slab; all objects in one place
    few = spark.createDataFrame([(1, 0, 0), (2, 5, 5), (2, 5, 5), (3, 9, 9)], "id long, x0 long, x1 long")
    assert init.init_exact_slabs(few, 2) == ((2.5, 2.5), (7.0, 7.0))
    assert init.init_exact_slabs(spark.range(7).selectExpr("id", "5 as x0", "id - id as x1"), 3) == ((5.0, 0.0),) * 3
