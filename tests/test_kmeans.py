"""Hand-worked cases, identity of the variants, invariants and golden numbers."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from centroid_engine.operators import baseline, init, metrics
from centroid_engine.operators import update as up
from centroid_engine.operators.assign import KERNELS, assign, cluster_sizes
from centroid_engine.operators.estimator import CentroidClusterer
from centroid_engine.operators.fit import KMeansResult, fixed_passes, has_converged, kmeans_fit, load_model, needs_wide_sums, one_pass, resolve_empty, save_model, shift
from centroid_engine.operators.points import PointSpec, as_points, bounding_box, collapse, melt_points, pack, replicate, scale_points, unpack, widen_points
from centroid_engine.sources import tables


def line(spark, values, ids=None):
    return spark.createDataFrame([(i, v) for i, v in zip(ids or range(len(values)), values, strict=True)], "id bigint, x0 bigint")


@pytest.fixture(scope="module")
def worked(spark):
    """Mapper 0 (even ids) holds 0, 2, 10; mapper 1 holds 4, 12, 14."""
    return line(spark, [0, 2, 10, 4, 12, 14], [0, 2, 4, 1, 3, 5])


START = ((0.0,), (12.0,))


def test_weighted_merge(worked):
    got = kmeans_fit(worked, 2, init=START)
    assert got.centroids == ((2.0,), (12.0,)) and got.sizes == (3, 3) and got.iterations == 2 and got.converged
    assert metrics.sse(assign(worked, got.centroids)) == 16.0


def test_mean_of_means(worked):
    got = kmeans_fit(worked, 2, init=START, merge="unweighted", x=2)
    assert got.centroids == ((2.5,), (11.5,)) and got.iterations == 2
    near = assign(worked, got.centroids)
    assert metrics.sse(near) == 17.5
    assert metrics.same_clustering(near, assign(worked, ((2.0,), (12.0,)))) == 0


@pytest.mark.parametrize("kernel", sorted(KERNELS))
def test_tie_goes_to_the_lowest_cid(spark, kernel):
    row = assign(line(spark, [6]), START, kernel).first()
    assert (row["cid"], row["dist2"]) == (0, 36.0)


def test_empty_policies(worked):
    far = (*START, (1000.0,))
    for policy, want in (("drop", ((2.0,), (12.0,))), ("keep", ((2.0,), (12.0,), (1000.0,)))):
        cen, sizes = resolve_empty(far, one_pass(worked, far), policy, worked)
        assert cen == want and sizes == ((3, 3) if policy == "drop" else (3, 3, 0))
    cen, _ = resolve_empty(far, one_pass(worked, far), "reseed", worked)
    assert cen[2] == (4.0,)  # squared distance 16, the only one


def test_degenerate(spark, worked):
    assert kmeans_fit(worked, 1, init=((5.0,),)).centroids == ((7.0,),)
    own = tuple((float(v),) for v in (0, 2, 10, 4, 12, 14))
    assert metrics.sse(assign(worked, kmeans_fit(worked, 6, init=own).centroids)) == 0.0
    same = kmeans_fit(line(spark, [5, 5, 5]), 2, init=((5.0,), (5.0,)))
    assert same.sizes == (3, 0)
    with pytest.raises(ValueError):
        init.init_first(worked, 7)
    one = kmeans_fit(worked, 2, init=START, merge="unweighted", x=1)
    assert one.centroids == ((2.0,), (12.0,))


@pytest.mark.parametrize("parts", [1, 3, 7])
def test_all_variants_equal_serial(spark, sf, parts):
    pts = tables.orders2d(spark, sf).repartition(parts)
    cen = init.init_first(pts, 4)
    x = baseline.to_matrix(pts)
    for _ in range(2):
        serial = baseline.kmeans_serial(x, cen, max_iter=1).centroids
        for variant in ("combine", "shuffle", "partials", "arrow", "grouped"):
            assert resolve_empty(cen, one_pass(pts, cen, variant, x=4))[0] == serial, variant
        cen = serial


@pytest.mark.parametrize("x", [1, 2, 4, 21])
def test_partials_and_deviation(spark, sf, x):
    pts = tables.orders2d(spark, sf)
    near = assign(pts, init.init_first(pts, 4))
    whole = {r["cid"]: tuple(r) for r in up.update_combine(near).collect()}
    assert {r["cid"]: tuple(r) for r in up.merge_weighted(up.local_partials(near, x)).collect()} == whole
    got = metrics.merge_deviation(pts, init.init_first(pts, 4), x)
    assert (got["shift"] == 0) == (x == 1) and got["moved"] >= 0
    assert metrics.shuffle_rows(near, "combine", x) <= 4 * x < metrics.shuffle_rows(near, "shuffle", x)


@pytest.mark.parametrize(("k", "passes", "sse", "sizes"), [(2, 13, 903801009.5, (777, 723)), (4, 18, 378155411.3, (380, 345, 418, 357))])
def test_golden_orders(spark, sf, k, passes, sse, sizes):
    if not sf.endswith("sf0.001"):
        pytest.skip("golden at the smallest scale")
    got = kmeans_fit(tables.orders2d(spark, sf).cache(), k, init="first", with_sse=True)
    assert got.converged and got.iterations == passes and got.sizes == sizes
    assert metrics.sse(assign(tables.orders2d(spark, sf), got.centroids)) == pytest.approx(sse, rel=1e-9)
    costs = [h["sse"] for h in got.history]
    assert all(a >= b for a, b in zip(costs, costs[1:], strict=False)) and sum(got.sizes) == 1500


def test_collapsed_equals_plain(spark, sf):
    plain, packed = tables.lineitem3d(spark, sf), collapse(tables.lineitem3d(spark, sf))
    cen = init.init_diagonal(plain, 4)
    assert fixed_passes(plain, cen, 2).centroids == fixed_passes(packed, cen, 2).centroids
    assert sum(r["n"] for r in cluster_sizes(assign(packed, cen)).collect()) == plain.count()


def test_planted_recovery(spark, sf):
    pts = tables.planted3d(spark, sf).cache()
    got = kmeans_fit(pts.drop("truth"), 6, init="density")
    table = metrics.contingency(assign(pts, got.centroids))
    assert metrics.purity(table) == 1.0 and metrics.adjusted_rand(table.where("truth >= 0")) > 0.99
    again = kmeans_fit(pts.drop("truth"), 6, init=got.centroids)
    assert again.centroids == got.centroids and again.iterations == 1
    assert 0.5 < metrics.silhouette_simplified(pts.drop("truth"), got.centroids) <= 1


@pytest.mark.parametrize("name", ["random", "slabs", "diagonal", "parallel", "first", "density"])
def test_inits_start_a_fit(spark, sf, name):
    got = kmeans_fit(tables.orders2d(spark, sf), 3, init=name, max_iter=2)
    assert len(got.centroids) == 3 and sum(got.sizes) == 1500


def test_canopies(spark, sf):
    assert [m for _, m in init.canopies([[0.0], [1.0], [10.0], [11.0]], 3.0, 2.0)] == [2, 2]
    assert len(init.init_canopy(tables.orders2d(spark, sf), 4, 900.0, 450.0)) == 4
    with pytest.raises(ValueError):
        init.init_canopy(tables.orders2d(spark, sf), 4, 1.0, 2.0)


def test_stop_rules():
    a, b = ((0.0,), (5.0,)), ((0.5,), (5.0,))
    assert has_converged(a, a) and not has_converged(a, b) and shift(a, b) == 0.5
    assert has_converged(a, b, "tolerance", 0.5) and not has_converged(a, b, "tolerance", 0.4)
    assert has_converged(a, b, "members", moved=0) and not has_converged(a, b, "members", moved=3)


def test_members_stop(worked):
    got = kmeans_fit(worked, 2, init=START, stop="members")
    assert got.converged and got.centroids == ((2.0,), (12.0,))


def test_model_file_and_publish(spark, worked, tmp_path):
    got = kmeans_fit(worked, 2, init=START, checkpoint=str(tmp_path / "passes"))
    save_model(spark, got, str(tmp_path / "model"), seed=1)
    back, params = load_model(spark, str(tmp_path / "model"))
    assert back.centroids == got.centroids and back.sizes == got.sizes and params["seed"] == 1
    assert load_model(spark, str(tmp_path / "passes" / "pass=2"))[0].centroids == got.centroids
    rows = [assign(worked, got.centroids, "unrolled", m, str(tmp_path / "row")).orderBy("id").collect() for m in ("row", "literal", "file")]
    assert rows[0] == rows[1] == rows[2]


def test_points(spark):
    df = spark.createDataFrame([(1, 1.5, True), (2, float("nan"), False), (3, None, True)], "id bigint, a double, b boolean")
    got = as_points(df, PointSpec("id", ("a", "b"), (100, 1))).collect()
    assert [tuple(r) for r in got] == [(1, 150, 1)]
    with pytest.raises(Exception, match="null or NaN"):
        as_points(df, PointSpec("id", ("a",), nulls="error")).collect()
    with pytest.raises(TypeError):
        as_points(spark.sql("SELECT 'x' AS s"), PointSpec(None, ("s",)))
    pts = spark.createDataFrame([(1, 0, 5), (2, 10, 5)], "id bigint, x0 bigint, x1 bigint")
    assert bounding_box(pts) == ([0, 5], [10, 5])
    assert [tuple(r) for r in scale_points(pts, "minmax").orderBy("id").collect()] == [(1, 0.0, 0.0), (2, 1.0, 0.0)]
    assert [r["x0"] for r in scale_points(pts, "zscore").orderBy("id").collect()] == [-1.0, 1.0]
    assert unpack(pack(pts), 2).orderBy("id").collect() == pts.orderBy("id").collect()
    assert widen_points(melt_points(pts), 2).orderBy("id").collect() == pts.orderBy("id").collect()
    more = replicate(pts, 3)
    assert more.count() == 6 and more.select("id").distinct().count() == 6
    assert not needs_wide_sums(pts) and needs_wide_sums(pts.withColumn("x0", F.lit(1 << 62)))
    assert one_pass(pts, ((0.0, 5.0), (10.0, 5.0)), wide=True)[1][1:] == (10.0, 5.0)


def test_overflow_needs_wide_sums(spark):
    big = spark.createDataFrame([(i, 1 << 62) for i in range(4)], "id bigint, x0 bigint")
    assert one_pass(big, ((0.0,),), wide=True)[0] == (4, float(1 << 62))


def test_estimator_and_library(spark, sf, worked):
    model = CentroidClusterer(2, init=START).fit(worked)
    assert isinstance(model.result, KMeansResult) and model.transform(worked).count() == 6
    _, cost = baseline.kmeans_library(tables.planted3d(spark, sf).drop("truth"), 6, max_iter=20)
    ours = kmeans_fit(tables.planted3d(spark, sf).drop("truth"), 6)
    assert metrics.sse(assign(tables.planted3d(spark, sf), ours.centroids)) <= cost * 1.001


def test_serial_refuses_large_input(spark):
    with pytest.raises(ValueError):
        baseline.to_matrix(spark.range(20).select(F.col("id").alias("x0")), max_rows=10)
    with pytest.raises(ValueError):
        up.update_shuffle(assign(tables.orders2d(spark, "/root/testdata/sf0.001"), ((0.0, 0.0),)), max_rows=10)


def test_moments_follow_the_distances(spark, sf):
    got = kmeans_fit(tables.orders2d(spark, sf), 2, init="first")
    near = assign(tables.orders2d(spark, sf), got.centroids)
    rows = metrics.sse_moments(near).collect()
    exact = sum(r["q"] - (r["s0"] ** 2 + r["s1"] ** 2) / r["n"] for r in rows)
    assert exact == pytest.approx(metrics.sse(near), rel=1e-12)
    assert np.isfinite(metrics.between_within_ratio(metrics.sse_moments(near)))
