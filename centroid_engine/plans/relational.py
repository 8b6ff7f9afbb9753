"""Scans, filters, joins, aggregates, windows, set operations, functions and subqueries on cluster data."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from centroid_engine.functions import sqlapi
from centroid_engine.functions.distance import cosine, euclid, euclid2, manhattan
from centroid_engine.operators import init
from centroid_engine.operators.assign import assign
from centroid_engine.operators.fit import fixed_passes, one_pass, resolve_empty
from centroid_engine.operators.points import bounding_box, collapse, null_counts, scale_points
from centroid_engine.operators.update import centroids_of, update_combine
from centroid_engine.plans.registry import C4, EVENTS2D, LINEITEM3D, ORDERS2D, A, assigned, nearest_sql, passes_sql, query, values_sql
from centroid_engine.sources.tables import cents, customer2d, days_since, events2d, lineitem3d, orders2d, part2d, read_table

P2 = f"p AS ({ORDERS2D})"
CUSTOMER2D = "SELECT c_custkey AS id, round(c_acctbal * 100)::BIGINT AS x0, c_nationkey::BIGINT * 10000 AS x1 FROM customer"


# --- scans, projections, filters ----------------------------------------------------------------------------------
@query("proj_points2d", sql=f"WITH {P2} SELECT id, x0, x1 FROM p")
def proj_points2d(spark, sf):
    return orders2d(spark, sf)


@query("proj_customer_part", sql=f"SELECT 'customer' AS kind, id, x0, x1 FROM ({CUSTOMER2D}) UNION ALL SELECT 'part', p_partkey, p_size::BIGINT * 200, round(p_retailprice * 100)::BIGINT - 90000 FROM part")
def proj_customer_part(spark, sf):
    return customer2d(spark, sf).select(F.lit("customer").alias("kind"), "*").unionByName(part2d(spark, sf).select(F.lit("part").alias("kind"), "*"))


@query("scan_parquet_points", "agg_collapse_weights", sql=f"SELECT x0, x1, x2, count(*) AS w FROM ({LINEITEM3D}) GROUP BY ALL")
def scan_parquet_points(spark, sf):
    return collapse(lineitem3d(spark, sf))


@query("scan_pushdown", sql=f"WITH {P2} SELECT id, x0, x1 FROM p WHERE o_totalprice > 250000 AND o_orderdate >= TIMESTAMP '1997-01-01'")
def scan_pushdown(spark, sf):
    """The filter stands on the raw columns, so the scan takes it."""
    return orders2d(spark, sf, "o_totalprice", "o_orderdate").where("o_totalprice > 250000D and o_orderdate >= timestamp_ntz'1997-01-01'").select("id", "x0", "x1")


@query("filter_bbox", sql=f"WITH {P2} SELECT id, x0, x1 FROM p WHERE x0 BETWEEN 400 AND 1200 AND x1 BETWEEN 500 AND 1500")
def filter_bbox(spark, sf):
    return orders2d(spark, sf).where(F.col("x0").between(400, 1200) & F.col("x1").between(500, 1500))


@query("filter_radius", sql=f"WITH {A} SELECT id, dist2 FROM a WHERE cid = 1 AND dist2 <= 300.0::DOUBLE * 300.0::DOUBLE")
def filter_radius(spark, sf):
    return assigned(spark, sf).where((F.col("cid") == 1) & (F.col("dist2") <= 300.0 * 300.0)).select("id", "dist2")


@query("filter_null_nan", sql="SELECT count(*) FILTER (v IS NOT NULL AND NOT isnan(v)) AS kept, count(*) FILTER (v IS NULL OR isnan(v)) AS dropped FROM "
       "(SELECT CASE event_id % 10 WHEN 0 THEN NULL WHEN 1 THEN 'NaN'::DOUBLE ELSE value END AS v FROM events)")  # fmt: skip
def filter_null_nan(spark, sf):
    e = read_table(spark, sf, "events")
    v = F.when(F.col("event_id") % 10 == 0, None).when(F.col("event_id") % 10 == 1, float("nan")).otherwise(F.col("value"))
    return null_counts(e.select(v.alias("v")), ["v"])


@query("filter_in_like_case", sql="SELECT p_partkey AS id, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'middle' ELSE 'large' END AS band FROM part WHERE p_brand IN ('Brand#11', 'Brand#12', 'Brand#13', 'Brand#21') OR p_type LIKE '%STEEL%' OR p_name LIKE '%a%'")
def filter_in_like_case(spark, sf):
    p = read_table(spark, sf, "part").where(F.col("p_brand").isin("Brand#11", "Brand#12", "Brand#13", "Brand#21") | F.col("p_type").like("%STEEL%") | F.col("p_name").like("%a%"))
    return p.select(F.col("p_partkey").alias("id"), F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "middle").otherwise("large").alias("band"))


SEGMENTS = ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")


@query("proj_onehot", sql="SELECT c_custkey AS id, " + ", ".join(f"CASE WHEN c_mktsegment = '{s}' THEN 1 ELSE 0 END::INTEGER AS x{i}" for i, s in enumerate(SEGMENTS)) + " FROM customer")
def proj_onehot(spark, sf):
    return read_table(spark, sf, "customer").select(F.col("c_custkey").alias("id"), *[F.when(F.col("c_mktsegment") == s, 1).otherwise(0).alias(f"x{i}") for i, s in enumerate(SEGMENTS)])


@query("proj_scaled_minmax", sql=f"WITH p AS ({CUSTOMER2D}), b AS (SELECT min(x0) AS l0, max(x0) AS h0, min(x1) AS l1, max(x1) AS h1 FROM p) "
       "SELECT id, (x0 - l0)::DOUBLE / (h0 - l0)::DOUBLE AS x0, (x1 - l1)::DOUBLE / (h1 - l1)::DOUBLE AS x1 FROM p, b")  # fmt: skip
def proj_scaled_minmax(spark, sf):
    return scale_points(customer2d(spark, sf), "minmax")


@query("proj_zscore", sql=f"WITH p AS ({CUSTOMER2D}) SELECT count(*) AS n, sum(x0)::BIGINT AS s0, sum(x1)::BIGINT AS s1, sum(x0 * x0)::BIGINT AS q0, sum(x1 * x1)::BIGINT AS q1 FROM p")
def proj_zscore(spark, sf):
    """The integer moments that z-scores follow from."""
    c = customer2d(spark, sf)
    return c.agg(F.count(F.lit(1)).alias("n"), *[F.sum(x).alias(f"s{i}") for i, x in enumerate(("x0", "x1"))], *[F.sum(F.col(x) * F.col(x)).alias(f"q{i}") for i, x in enumerate(("x0", "x1"))])


# --- joins --------------------------------------------------------------------------------------------------------
@query("join_hash_orders_customer", sql=f"WITH {A} SELECT c_mktsegment, cid, count(*) AS n, sum(x0)::BIGINT AS s0 FROM a JOIN customer ON o_custkey = c_custkey GROUP BY ALL")
def join_hash_orders_customer(spark, sf):
    c = read_table(spark, sf, "customer").select("c_custkey", "c_mktsegment")
    return assigned(spark, sf, "o_custkey").join(c, F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment", "cid").agg(F.count(F.lit(1)).alias("n"), F.sum("x0").alias("s0"))


@query("join_broadcast_nation_region", sql="SELECT r_name, n_name, count(*) AS n, sum(round(c_acctbal * 100)::BIGINT)::BIGINT AS cents FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")
def join_broadcast_nation_region(spark, sf):
    n, r = read_table(spark, sf, "nation"), read_table(spark, sf, "region")
    # 25 and 5 rows at every scale
    c = read_table(spark, sf, "customer").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return c.groupBy("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"), F.sum(cents(F.col("c_acctbal"))).alias("cents"))


@query("join_sortmerge_lineitem_orders", sql=f"WITH {A} SELECT cid, count(*) AS n, sum(round(l_quantity)::BIGINT)::BIGINT AS quantity FROM a JOIN lineitem ON id = l_orderkey GROUP BY cid")
def join_sortmerge_lineitem_orders(spark, sf):
    li = read_table(spark, sf, "lineitem").select("l_orderkey", F.round("l_quantity").cast("bigint").alias("q"))
    return assigned(spark, sf).join(li.hint("merge"), F.col("id") == F.col("l_orderkey")).groupBy("cid").agg(F.count(F.lit(1)).alias("n"), F.sum("q").alias("quantity"))


C5 = (*C4, (100000.0, 100000.0))
A5 = f"{P2}, c5 AS ({values_sql(C5)}), a AS ({nearest_sql('p', 'c5', 'id, x0, x1', 2)})"


@query("join_left_empty_clusters", sql=f"WITH {A5} SELECT c5.cid::INTEGER AS cid, count(a.id) AS n FROM c5 LEFT JOIN a ON a.cid = c5.cid GROUP BY ALL")
def join_left_empty_clusters(spark, sf):
    sizes = assign(orders2d(spark, sf), C5, mode="literal").groupBy("cid").agg(F.count(F.lit(1)).alias("n"))
    every = spark.range(len(C5)).select(F.col("id").cast("int").alias("cid"))
    return every.join(sizes, "cid", "left").select("cid", F.coalesce("n", F.lit(0)).cast("bigint").alias("n"))


M1 = f"{A}, m1 AS (SELECT cid, sum(x0)::BIGINT::DOUBLE / count(*) AS c0, sum(x1)::BIGINT::DOUBLE / count(*) AS c1 FROM a GROUP BY cid)"


@query("join_full_compare_models", sql=f"WITH {M1}, m2 AS (SELECT cid + 1 AS cid, c0 FROM c4) SELECT coalesce(m1.cid, m2.cid)::INTEGER AS cid, m1.c0 AS left0, m2.c0 AS right0 FROM m1 FULL JOIN m2 ON m1.cid = m2.cid")
def join_full_compare_models(spark, sf):
    sums = update_combine(assigned(spark, sf))
    left = sums.select("cid", (F.col("s0").cast("double") / F.col("n")).alias("left0"))
    right = spark.createDataFrame([(j + 1, c[0]) for j, c in enumerate(C4)], "cid int, right0 double")
    return left.join(right, "cid", "full")


@query("join_semi_in_cluster", sql=f"WITH {A} SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM a WHERE o_custkey = c_custkey AND cid = 0)")
def join_semi_in_cluster(spark, sf):
    near = assigned(spark, sf, "o_custkey").where("cid = 0")
    return read_table(spark, sf, "customer").select("c_custkey").join(near, F.col("o_custkey") == F.col("c_custkey"), "left_semi")


@query("join_anti_unassigned", sql=f"WITH {A} SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM a WHERE o_custkey = c_custkey AND cid = 0)")
def join_anti_unassigned(spark, sf):
    near = assigned(spark, sf, "o_custkey").where("cid = 0")
    return read_table(spark, sf, "customer").select("c_custkey").join(near, F.col("o_custkey") == F.col("c_custkey"), "left_anti")


@query("join_cross_distance_matrix", sql=f"WITH {A}, m AS (SELECT cid, sum(x0)::BIGINT::DOUBLE / count(*) AS c0, sum(x1)::BIGINT::DOUBLE / count(*) AS c1 FROM a GROUP BY cid) "
       "SELECT a.cid::INTEGER AS a, b.cid::INTEGER AS b, sqrt((a.c0 - b.c0) * (a.c0 - b.c0) + (a.c1 - b.c1) * (a.c1 - b.c1)) AS dist FROM m a, m b")  # fmt: skip
def join_cross_distance_matrix(spark, sf):
    """Distances between the means of the orders' clusters."""
    c = centroids_of(update_combine(assigned(spark, sf)))
    both = c.select(F.col("cid").alias("a"), F.col("c0").alias("p0"), F.col("c1").alias("p1")).crossJoin(F.broadcast(c.select(F.col("cid").alias("b"), "c0", "c1")))  # k rows
    return both.select("a", "b", euclid(["p0", "p1"], [F.col("c0"), F.col("c1")]).alias("dist"))


RADIUS = 20


@query("join_range_radius", sql=f"WITH {P2} SELECT a.id AS a, b.id AS b FROM p a JOIN p b ON a.id < b.id AND a.x0 // {RADIUS} BETWEEN b.x0 // {RADIUS} - 1 AND b.x0 // {RADIUS} + 1 AND (a.x0 - b.x0) * (a.x0 - b.x0) + (a.x1 - b.x1) * (a.x1 - b.x1) <= {RADIUS * RADIUS // 16}")
def join_range_radius(spark, sf):
    """Pairs within a radius: cells of that size, each point looked up in its own cell and its neighbours."""
    p = orders2d(spark, sf)
    r = RADIUS // 4
    cell = lambda x: F.floor(F.col(x) / r).cast("bigint")
    left = p.select(F.col("id").alias("a"), F.col("x0").alias("p0"), F.col("x1").alias("p1"), F.explode(F.sequence(cell("x0") - 1, cell("x0") + 1)).alias("u"), cell("x1").alias("w"))
    left = left.withColumn("v", F.explode(F.sequence(F.col("w") - 1, F.col("w") + 1)))
    right = p.select(F.col("id").alias("b"), F.col("x0").alias("q0"), F.col("x1").alias("q1"), cell("x0").alias("u"), cell("x1").alias("v"))
    d0, d1 = F.col("p0") - F.col("q0"), F.col("p1") - F.col("q1")
    return left.join(right, ["u", "v"]).where((F.col("a") < F.col("b")) & (d0 * d0 + d1 * d1 <= r * r)).select("a", "b")


BANDS = ((0, 50000), (50000, 150000), (150000, 300000), (300000, 500000))


@query("join_range_bands", sql="SELECT lo, count(*) AS n FROM orders JOIN (VALUES " + ", ".join(f"({a}::BIGINT, {b}::BIGINT)" for a, b in BANDS) + ") t(lo, hi) ON o_totalprice >= lo AND o_totalprice < hi GROUP BY lo")
def join_range_bands(spark, sf):
    bands = spark.createDataFrame(list(BANDS), "lo bigint, hi bigint")
    o = read_table(spark, sf, "orders").select("o_totalprice")
    return o.join(F.broadcast(bands), (F.col("o_totalprice") >= F.col("lo")) & (F.col("o_totalprice") < F.col("hi"))).groupBy("lo").agg(F.count(F.lit(1)).alias("n"))  # four bands


@query("join_asof_events", sql="WITH b AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase'), s AS (SELECT user_id, ts, max(event_id) AS seen FROM events WHERE event_type = 'click' GROUP BY ALL) "
       "SELECT b.event_id, s.seen AS last_click FROM b ASOF LEFT JOIN s ON b.user_id = s.user_id AND b.ts > s.ts")  # fmt: skip
def join_asof_events(spark, sf):
    """The latest earlier click of the user of each purchase: one ordered window over both kinds of event, no range join."""
    e = read_table(spark, sf, "events").where(F.col("event_type").isin("purchase", "click")).select("event_id", "user_id", "ts", "event_type")
    # among events of one time, purchases stand first: a click at the same time is not earlier
    order = W.partitionBy("user_id").orderBy("ts", (F.col("event_type") == "click").cast("int"), "event_id")
    last = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(order.rowsBetween(W.unboundedPreceding, -1))
    return e.withColumn("last_click", last).where("event_type = 'purchase'").select("event_id", "last_click")


@query("join_self_pairs", sql=f"WITH {A} SELECT l.id AS a, r.id AS b, l.cid FROM a l JOIN a r ON l.cid = r.cid AND l.x0 = r.x0 AND l.x1 = r.x1 AND l.id < r.id")
def join_self_pairs(spark, sf):
    """Pairs of one cluster on the same lattice point."""
    near = assigned(spark, sf)
    right = near.select(F.col("id").alias("b"), "cid", "x0", "x1")
    return near.withColumnRenamed("id", "a").join(right, ["cid", "x0", "x1"]).where("a < b").select("a", "b", "cid")


# --- aggregations -------------------------------------------------------------------------------------------------
GROUPED = "SELECT cid, o_orderstatus, o_orderpriority, {gid} AS gid, count(*) AS n FROM a GROUP BY {by}"
GID = "grouping_id(cid, o_orderstatus, o_orderpriority)::BIGINT"
KEYS = ("cid", "o_orderstatus", "o_orderpriority")


def _grouped(how):
    return how.agg(F.grouping_id().cast("bigint").alias("gid"), F.count(F.lit(1)).alias("n"))


@query("agg_rollup_cluster_type", sql=f"WITH {A} {GROUPED.format(gid=GID, by='ROLLUP (cid, o_orderstatus, o_orderpriority)')}")
def agg_rollup_cluster_type(spark, sf):
    return _grouped(assigned(spark, sf, *KEYS[1:]).rollup(*KEYS))


@query("agg_cube_cluster_type", sql=f"WITH {A} {GROUPED.format(gid=GID, by='CUBE (cid, o_orderstatus, o_orderpriority)')}")
def agg_cube_cluster_type(spark, sf):
    return _grouped(assigned(spark, sf, *KEYS[1:]).cube(*KEYS))


SETS = "GROUPING SETS ((cid, o_orderstatus), (o_orderpriority), ())"


@query("agg_grouping_sets_cluster_type", sql=f"WITH {A} {GROUPED.format(gid=GID, by=SETS)}")
def agg_grouping_sets_cluster_type(spark, sf):
    return spark.sql(
        f"SELECT cid, o_orderstatus, o_orderpriority, CAST(grouping_id(cid, o_orderstatus, o_orderpriority) AS BIGINT) AS gid, count(*) AS n FROM {{near}} GROUP BY {SETS}",
        near=assigned(spark, sf, *KEYS[1:]))


@query("agg_global_bbox", sql=f"WITH {P2} SELECT min(x0) AS lo0, max(x0) AS hi0, min(x1) AS lo1, max(x1) AS hi1, count(*) AS n FROM p")
def agg_global_bbox(spark, sf):
    return orders2d(spark, sf).agg(F.min("x0").alias("lo0"), F.max("x0").alias("hi0"), F.min("x1").alias("lo1"), F.max("x1").alias("hi1"), F.count(F.lit(1)).alias("n"))


@query("agg_distinct_cells", sql=f"WITH {A} SELECT cid, count(DISTINCT x0 // 100) AS columns, count(DISTINCT (x0 // 100, x1 // 100)) AS cells FROM a GROUP BY cid")
def agg_distinct_cells(spark, sf):
    cell = lambda x: F.floor(F.col(x) / 100)
    return assigned(spark, sf).groupBy("cid").agg(F.countDistinct(cell("x0")).alias("columns"), F.countDistinct(cell("x0"), cell("x1")).alias("cells"))


@query("agg_approx_distinct")
def agg_approx_distinct(spark, sf):
    return assigned(spark, sf).groupBy("cid").agg(F.approx_count_distinct("x0", 0.02).alias("values"))


@query("agg_filter_clause", sql=f"WITH {A} SELECT cid, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (dist2 > 90000) AS far, coalesce(sum(x0) FILTER (x1 > 1000), 0)::BIGINT AS late FROM a GROUP BY cid")
def agg_filter_clause(spark, sf):
    return assigned(spark, sf, "o_orderstatus").groupBy("cid").agg(
        F.count_if(F.col("o_orderstatus") == "F").alias("f"), F.count_if(F.col("dist2") > 90000).alias("far"),
        F.coalesce(F.sum(F.when(F.col("x1") > 1000, F.col("x0"))), F.lit(0)).alias("late"))


@query("agg_moments", sql=f"WITH {A} SELECT cid, round(var_pop(x0), 4) AS var0, round(stddev_samp(x1), 4) AS dev1, round(corr(x0, x1), 8) AS corr01, round(covar_pop(x0, x1), 2) AS cov01 FROM a GROUP BY cid")
def agg_moments(spark, sf):
    return assigned(spark, sf).groupBy("cid").agg(
        F.round(F.var_pop("x0"), 4).alias("var0"), F.round(F.stddev_samp("x1"), 4).alias("dev1"), F.round(F.corr("x0", "x1"), 8).alias("corr01"), F.round(F.covar_pop("x0", "x1"), 2).alias("cov01"))


@query("agg_percentiles", sql=f"WITH {A} SELECT cid, quantile_cont(dist2, 0.5) AS median2, quantile_cont(x0, 0.25) AS q0 FROM a GROUP BY cid")
def agg_percentiles(spark, sf):
    return assigned(spark, sf).groupBy("cid").agg(F.percentile("dist2", 0.5).alias("median2"), F.percentile("x0", 0.25).alias("q0"))


@query("agg_approx_percentiles")
def agg_approx_percentiles(spark, sf):
    return assigned(spark, sf).groupBy("cid").agg(F.percentile_approx("dist2", 0.5).alias("median2"))


@query("agg_min_by", sql=f"WITH {A} SELECT cid, min(struct_pack(d := dist2, i := id)).i AS medoid, min(dist2) AS dist2 FROM a GROUP BY cid")
def agg_min_by(spark, sf):
    best = F.min(F.struct("dist2", "id"))
    return assigned(spark, sf).groupBy("cid").agg(best.alias("b")).select("cid", F.col("b")["id"].alias("medoid"), F.col("b")["dist2"].alias("dist2"))


@query("agg_collect_members", sql=f"WITH {A} SELECT x0 // 250 AS strip, cid, list(id ORDER BY id) AS members FROM a WHERE dist2 <= 2500 GROUP BY ALL")
def agg_collect_members(spark, sf):
    """Members close to their centroid, as sorted lists by strip: small groups."""
    near = assigned(spark, sf).where("dist2 <= 2500")
    return near.groupBy(F.floor(F.col("x0") / 250).alias("strip"), "cid").agg(F.sort_array(F.collect_list("id")).alias("members"))


@query("agg_sort_based", sql=f"WITH {A} SELECT cid, max(o_orderpriority) AS last_priority, min(o_orderstatus) AS first_status FROM a GROUP BY cid")
def agg_sort_based(spark, sf):
    return assigned(spark, sf, "o_orderpriority", "o_orderstatus").groupBy("cid").agg(F.max("o_orderpriority").alias("last_priority"), F.min("o_orderstatus").alias("first_status"))


@query("agg_udaf_centroid", sql=f"WITH {A} SELECT cid, sum(x0)::BIGINT::DOUBLE / count(*) AS c0 FROM a GROUP BY cid")
def agg_udaf_centroid(spark, sf):
    return assigned(spark, sf).groupBy("cid").agg(sqlapi.centroid_udaf()("x0").alias("c0"))


# --- windows ------------------------------------------------------------------------------------------------------
@query("win_rank_in_cluster", sql=f"WITH {A} SELECT id, cid, row_number() OVER (PARTITION BY cid ORDER BY dist2, id)::INTEGER AS rn, rank() OVER (PARTITION BY cid ORDER BY dist2)::INTEGER AS rk, dense_rank() OVER (PARTITION BY cid ORDER BY dist2)::INTEGER AS drk FROM a")
def win_rank_in_cluster(spark, sf):
    w = W.partitionBy("cid").orderBy("dist2")
    return assigned(spark, sf).select("id", "cid", F.row_number().over(W.partitionBy("cid").orderBy("dist2", "id")).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("drk"))


SLAB = (f"{P2}, b AS (SELECT min(x0) AS l0, max(x0) AS h0, min(x1) AS l1, max(x1) AS h1 FROM p), "
        "j AS (SELECT id, (x0 - l0) * 10000 // (h0 - l0 + 1) + (x1 - l1) * 10000 // (h1 - l1 + 1) AS proj FROM p, b)")  # fmt: skip


@query("win_ntile_slabs", sql=f"WITH {SLAB} SELECT id, ntile(4) OVER (ORDER BY proj, id)::INTEGER AS slab FROM j")
def win_ntile_slabs(spark, sf):
    return init.slab_projection(orders2d(spark, sf)).select("id", F.ntile(4).over(W.orderBy("proj", "id")).alias("slab"))


HISTORY = f"WITH {A}, h AS (SELECT cid AS step, count(*) AS n, sum(x0)::BIGINT AS s FROM a GROUP BY cid)"


def _history(spark, sf):
    return assigned(spark, sf).groupBy(F.col("cid").alias("step")).agg(F.count(F.lit(1)).alias("n"), F.sum("x0").alias("s"))


@query("win_lag_shift", sql=f"{HISTORY} SELECT step, s - lag(s) OVER (ORDER BY step) AS back, lead(n, 1, 0) OVER (ORDER BY step) AS ahead FROM h")
def win_lag_shift(spark, sf):
    w = W.orderBy("step")  # k rows
    return _history(spark, sf).select("step", (F.col("s") - F.lag("s").over(w)).alias("back"), F.lead("n", 1, 0).over(w).alias("ahead"))


@query("win_running_sse", sql=f"{HISTORY} SELECT step, sum(s) OVER (ORDER BY step ROWS UNBOUNDED PRECEDING)::BIGINT AS running FROM h")
def win_running_sse(spark, sf):
    return _history(spark, sf).select("step", F.sum("s").over(W.orderBy("step").rowsBetween(W.unboundedPreceding, 0)).alias("running"))


E2 = f"e AS ({EVENTS2D})"


@query("win_moving_avg_events", sql=f"WITH {E2} SELECT id, (sum(x0) OVER w)::BIGINT::DOUBLE / count(*) OVER w AS moving FROM e WINDOW w AS (PARTITION BY user_id ORDER BY x1, id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW)")
def win_moving_avg_events(spark, sf):
    w = W.partitionBy("user_id").orderBy("x1", "id").rowsBetween(-3, 0)
    return events2d(spark, sf, "user_id").select("id", (F.sum("x0").over(w).cast("double") / F.count(F.lit(1)).over(w)).alias("moving"))


@query("win_range_frame", sql=f"WITH {E2} SELECT id, count(*) OVER (PARTITION BY user_id ORDER BY x1 // 1440 RANGE BETWEEN 2 PRECEDING AND CURRENT ROW) AS recent FROM e")
def win_range_frame(spark, sf):
    day = F.floor(F.col("x1") / 1440).cast("bigint")
    e = events2d(spark, sf, "user_id").withColumn("day", day)
    return e.select("id", F.count(F.lit(1)).over(W.partitionBy("user_id").orderBy("day").rangeBetween(-2, 0)).alias("recent"))


@query("win_share_of_cluster", sql=f"WITH {A} SELECT id, x0::DOUBLE / (sum(x0) OVER (PARTITION BY cid))::BIGINT AS share FROM a")
def win_share_of_cluster(spark, sf):
    """Totals of k rows joined back, so that no cluster has to stand in one task."""
    near = assigned(spark, sf)
    total = near.groupBy("cid").agg(F.sum("x0").alias("t"))
    return near.join(total, "cid").select("id", (F.col("x0").cast("double") / F.col("t")).alias("share"))


@query("win_first_last_nth", sql=f"WITH {E2} SELECT id, first_value(id) OVER w AS first_id, last_value(id) OVER w AS last_id, nth_value(id, 2) OVER w AS second_id FROM e WINDOW w AS (PARTITION BY user_id ORDER BY x1, id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_first_last_nth(spark, sf):
    w = W.partitionBy("user_id").orderBy("x1", "id").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return events2d(spark, sf, "user_id").select("id", F.first("id").over(w).alias("first_id"), F.last("id").over(w).alias("last_id"), F.nth_value("id", 2).over(w).alias("second_id"))


@query("win_percent_rank_cume_dist", sql=f"WITH {E2} SELECT id, percent_rank() OVER w AS pr, cume_dist() OVER w AS cd FROM e WINDOW w AS (PARTITION BY user_id ORDER BY x0)")
def win_percent_rank_cume_dist(spark, sf):
    w = W.partitionBy("user_id").orderBy("x0")
    return events2d(spark, sf, "user_id").select("id", F.percent_rank().over(w).alias("pr"), F.cume_dist().over(w).alias("cd"))


# --- order, limits, sets ------------------------------------------------------------------------------------------
@query("sort_multi_key", sql=f"WITH {A} SELECT id, cid, dist2 FROM a ORDER BY cid, dist2 DESC, id")
def sort_multi_key(spark, sf):
    return assigned(spark, sf).select("id", "cid", "dist2").orderBy("cid", F.desc("dist2"), "id")


@query("topk_farthest", sql=f"WITH {A} SELECT id, cid, dist2 FROM a ORDER BY dist2 DESC, id LIMIT 20")
def topk_farthest(spark, sf):
    return assigned(spark, sf).select("id", "cid", "dist2").orderBy(F.desc("dist2"), "id").limit(20)


@query("topk_per_cluster", sql=f"WITH {A} SELECT id, cid, dist2 FROM a QUALIFY row_number() OVER (PARTITION BY cid ORDER BY dist2 DESC, id) <= 5")
def topk_per_cluster(spark, sf):
    rank = F.row_number().over(W.partitionBy("cid").orderBy(F.desc("dist2"), "id"))
    return assigned(spark, sf).select("id", "cid", "dist2", rank.alias("r")).where("r <= 5").drop("r")


@query("limit_offset", sql=f"WITH {A} SELECT id, cid, dist2 FROM a ORDER BY dist2, id LIMIT 10 OFFSET 15")
def limit_offset(spark, sf):
    return assigned(spark, sf).select("id", "cid", "dist2").orderBy("dist2", "id").offset(15).limit(10)


@query("sort_nulls_last", sql=f"WITH {E2} SELECT id, CASE WHEN event_type = 'click' THEN NULL ELSE x0 END AS v FROM e ORDER BY v DESC NULLS LAST, id LIMIT 25")
def sort_nulls_last(spark, sf):
    v = F.when(F.col("event_type") != "click", F.col("x0"))
    return events2d(spark, sf, "event_type").select("id", v.alias("v")).orderBy(F.desc_nulls_last("v"), "id").limit(25)


@query("init_random_topk", sql=f"WITH {P2} SELECT id, x0, x1, (id * 48271 + {42 * 69621}) % 2147483647 AS mix FROM p ORDER BY mix, id LIMIT 10")
def init_random_topk(spark, sf):
    return init.random_order(orders2d(spark, sf), 10)


NEXT = f"{A}, {passes_sql('f', 'p', values_sql(C4), 'id, x0, x1', 2, 1)}, b AS ({nearest_sql('p', 'f_1', 'id, x0, x1', 2)})"


def _two(spark, sf):
    """Members under C4 and after one pass."""
    pts = orders2d(spark, sf)
    new = resolve_empty(C4, one_pass(pts, C4))[0]
    return assigned(spark, sf).select("id", "cid"), assign(pts, new).select("id", "cid")


SETOPS = {
    "set_union_distinct": ("UNION", lambda a, b: a.union(b).distinct()), "set_union_all_variants": ("UNION ALL", lambda a, b: a.unionAll(b)),
    "set_intersect_members": ("INTERSECT", lambda a, b: a.intersect(b)), "set_except_changed": ("EXCEPT", lambda a, b: a.exceptAll(b).distinct()),
}


def _setop(name: str, word: str, op):
    @query(name, sql=f"WITH {NEXT} SELECT id, cid FROM a {word} SELECT id, cid FROM b")
    def run(spark, sf):
        return op(*_two(spark, sf))


for _name, (_word, _op) in SETOPS.items():
    _setop(_name, _word, _op)


@query("set_except_all_identity", sql=f"WITH {A} SELECT id, cid FROM a WHERE false")
def set_except_all_identity(spark, sf):
    """Members by which two kernels differ: none."""
    return assigned(spark, sf).select("id", "cid").exceptAll(assign(orders2d(spark, sf), C4, "array").select("id", "cid"))


@query("union_by_name", sql=f"WITH {P2} SELECT id, x0, x1, NULL::BIGINT AS w FROM p UNION ALL SELECT id, x0, x1, 1 FROM ({CUSTOMER2D})")
def union_by_name(spark, sf):
    return orders2d(spark, sf).unionByName(customer2d(spark, sf).withColumn("w", F.lit(1).cast("bigint")).select("w", "x1", "x0", "id"), allowMissingColumns=True)


# --- functions ----------------------------------------------------------------------------------------------------
@query("fn_math_distance", sql=f"WITH {P2} SELECT id, sqrt((x0 - 900.0::DOUBLE) * (x0 - 900.0::DOUBLE) + (x1 - 1800.0::DOUBLE) * (x1 - 1800.0::DOUBLE)) AS l2, abs(x0 - 900.0::DOUBLE) + abs(x1 - 1800.0::DOUBLE) AS l1, "
       "CASE WHEN x0 * x0 + x1 * x1 > 0 THEN round(1 - (x0 * 900.0::DOUBLE + x1 * 1800.0::DOUBLE) / (sqrt(x0 * x0 + x1 * x1) * sqrt(900.0::DOUBLE * 900.0::DOUBLE + 1800.0::DOUBLE * 1800.0::DOUBLE)), 9) END AS cosine FROM p")  # fmt: skip
def fn_math_distance(spark, sf):
    c = (900.0, 1800.0)
    return orders2d(spark, sf).select("id", euclid(["x0", "x1"], c).alias("l2"), manhattan(["x0", "x1"], c).alias("l1"), F.round(cosine(["x0", "x1"], c), 9).alias("cosine"))


@query("fn_math_misc", sql=f"WITH {P2} SELECT id, floor(x0 / 7.0::DOUBLE)::BIGINT AS fl, ceil(x0 / 7.0::DOUBLE)::BIGINT AS ce, ((x0 - 1000) % 7 + 7) % 7 AS pm, greatest(x0, x1) AS hi, least(x0, x1) AS lo, round(x0 / 8.0::DOUBLE)::BIGINT AS ro, x0 // 9 AS dv, round(ln(x0 + 1), 9) AS lg, round(exp(x1 / -1000.0::DOUBLE), 9) AS ex, round(sqrt((x0 * x0 + x1 * x1)::DOUBLE), 6) AS hy FROM p")
def fn_math_misc(spark, sf):
    x = F.col("x0")
    return orders2d(spark, sf).select(
        "id", F.floor(x / 7).alias("fl"), F.ceil(x / 7).alias("ce"), F.pmod(x - 1000, F.lit(7).cast("bigint")).alias("pm"), F.greatest("x0", "x1").alias("hi"), F.least("x0", "x1").alias("lo"),
        F.round(x / 8).cast("bigint").alias("ro"), F.expr("x0 div 9").alias("dv"),
        F.round(F.ln(x + 1), 9).alias("lg"), F.round(F.exp(F.col("x1") / -1000.0), 9).alias("ex"), F.round(F.hypot("x0", "x1"), 6).alias("hy"))


@query("fn_string_features", sql="SELECT p_partkey AS id, length(p_name)::BIGINT AS chars, len(string_split(p_name, ' '))::BIGINT AS words, regexp_replace(p_type, '[AEIOU]', '', 'g') AS bare, substring(p_brand, 1, 5) AS brand, upper(p_name) AS loud, concat_ws('/', lower(p_type), trim(p_brand)) AS path, instr(p_name, 'a')::BIGINT AS at FROM part")
def fn_string_features(spark, sf):
    return read_table(spark, sf, "part").select(
        F.col("p_partkey").alias("id"), F.length("p_name").cast("bigint").alias("chars"), F.size(F.split("p_name", " ")).cast("bigint").alias("words"), F.regexp_replace("p_type", "[AEIOU]", "").alias("bare"),
        F.substring("p_brand", 1, 5).alias("brand"), F.upper("p_name").alias("loud"), F.concat_ws("/", F.lower("p_type"), F.trim("p_brand")).alias("path"), F.instr("p_name", "a").cast("bigint").alias("at"))


@query("fn_date_coords", sql="SELECT event_id AS id, datediff('day', DATE '2024-01-01', ts::DATE)::BIGINT AS day, hour(ts)::BIGINT AS h, (dayofweek(ts) + 1)::BIGINT AS dow, month(ts)::BIGINT AS mon, datediff('day', date_trunc('month', ts)::DATE, ts::DATE)::BIGINT AS into_month, datediff('day', DATE '2024-01-01', ts::DATE + 10)::BIGINT AS later FROM events")
def fn_date_coords(spark, sf):
    ts = F.col("ts")
    return read_table(spark, sf, "events").select(
        F.col("event_id").alias("id"), days_since(ts, "2024-01-01").alias("day"), F.hour(ts).cast("bigint").alias("h"), F.dayofweek(ts).cast("bigint").alias("dow"), F.month(ts).cast("bigint").alias("mon"),
        F.datediff(ts, F.trunc(ts, "month")).cast("bigint").alias("into_month"), days_since(F.date_add(ts, 10), "2024-01-01").alias("later"))


VEC = "SELECT vec_id AS id, list_transform(embedding, lambda x: floor(x::DOUBLE * 1048576)::BIGINT) AS v FROM embeddings"


@query("fn_array_vector", sql=f"SELECT id, len(v)::BIGINT AS d, v[3] AS third, list_sum(v[1:4])::BIGINT AS head, len(list_filter(v, lambda x: x > 0))::BIGINT AS positive, list_min(v) AS lo, list_max(v) AS hi, list_position(v, list_max(v))::BIGINT AS at FROM ({VEC})")
def fn_array_vector(spark, sf):
    from centroid_engine.sources.tables import embeddings64

    v = F.col("v")
    return embeddings64(spark, sf).select(
        "id", F.size(v).cast("bigint").alias("d"), F.element_at(v, 3).alias("third"), F.aggregate(F.slice(v, 1, 4), F.lit(0).cast("bigint"), lambda a, x: a + x).alias("head"),
        F.size(F.filter(v, lambda x: x > 0)).cast("bigint").alias("positive"), F.array_min(v).alias("lo"), F.array_max(v).alias("hi"), F.array_position(v, F.array_max(v)).alias("at"))


@query("fn_map_centroids", sql=f"WITH {A} SELECT id, c4.c0 AS centre0, (SELECT count(*) FROM c4 z WHERE z.c0 > a.x0) AS above FROM a JOIN c4 ON a.cid = c4.cid")
def fn_map_centroids(spark, sf):
    """The centroid list as a map from cid to coordinates."""
    table = F.map_from_entries(F.array(*[F.struct(F.lit(j).alias("k"), F.array(*map(F.lit, c)).alias("v")) for j, c in enumerate(C4)]))
    near = assigned(spark, sf).withColumn("m", table)
    return near.select("id", F.element_at("m", F.col("cid"))[0].alias("centre0"), F.size(F.map_keys(F.map_filter("m", lambda k, v: v[0] > F.col("x0")))).cast("bigint").alias("above"))


@query("fn_json_props", sql="SELECT event_id AS id, (props->>'$.k')::BIGINT AS k, (props->>'$.k')::BIGINT + 1 AS parsed, props->>'$.none' AS missing FROM events")
def fn_json_props(spark, sf):
    e = read_table(spark, sf, "events")
    k = F.get_json_object("props", "$.k").cast("bigint")
    again = F.from_json(F.to_json(F.struct((k + 1).alias("k"))), "k bigint")["k"]
    return e.select(F.col("event_id").alias("id"), k.alias("k"), again.alias("parsed"), F.get_json_object("props", "$.none").alias("missing"))


@query("fn_conditional", sql=f"WITH {E2} SELECT id, coalesce(nullif(event_type, 'click'), 'none') AS kind, CASE WHEN x0 > 10000 THEN x0 END AS big, coalesce(CASE WHEN x0 > 10000 THEN x0 END, -1) AS filled FROM e")
def fn_conditional(spark, sf):
    big = F.when(F.col("x0") > 10000, F.col("x0"))
    return events2d(spark, sf, "event_type").select("id", F.coalesce(F.nullif("event_type", F.lit("click")), F.lit("none")).alias("kind"), big.alias("big"), F.nvl(big, F.lit(-1).cast("bigint")).alias("filled"))


# --- subqueries and the SQL surface -------------------------------------------------------------------------------
@query("sub_scalar_bbox", sql=f"WITH {A} SELECT id, cid FROM a WHERE x0 > (SELECT (min(x0) + max(x0)) // 2 FROM a)")
def sub_scalar_bbox(spark, sf):
    near = assigned(spark, sf)
    return spark.sql("SELECT id, cid FROM {near} WHERE x0 > (SELECT (min(x0) + max(x0)) div 2 FROM {near})", near=near)


@query("sub_exists_far", sql=f"WITH {A} SELECT c_custkey AS id, 0::INTEGER AS cid FROM customer WHERE EXISTS (SELECT 1 FROM a WHERE o_custkey = c_custkey AND dist2 > 300000) AND c_custkey NOT IN (SELECT o_custkey FROM a WHERE cid = 3)")
def sub_exists_far(spark, sf):
    return spark.sql(
        "SELECT c_custkey AS id, 0 AS cid FROM {c} WHERE EXISTS (SELECT 1 FROM {near} WHERE o_custkey = c_custkey AND dist2 > 300000) AND NOT EXISTS (SELECT 1 FROM {near} WHERE cid = 3 AND o_custkey = c_custkey)",
        c=read_table(spark, sf, "customer"), near=assigned(spark, sf, "o_custkey"))


@query("sub_in_dense_days", sql=f"WITH {A} SELECT id, cid FROM a WHERE x1 IN (SELECT x1 FROM a GROUP BY x1 HAVING count(*) >= 10)")
def sub_in_dense_days(spark, sf):
    return spark.sql("SELECT id, cid FROM {near} WHERE x1 IN (SELECT x1 FROM {near} GROUP BY x1 HAVING count(*) >= 10)", near=assigned(spark, sf))


@query("sub_correlated_above_mean", sql=f"WITH {A}, m AS (SELECT cid, sum(x0)::BIGINT AS s, count(*) AS n FROM a GROUP BY cid) SELECT a.id, a.cid FROM a JOIN m USING (cid) WHERE a.x0 * m.n > m.s")
def sub_correlated_above_mean(spark, sf):
    near = assigned(spark, sf)
    return spark.sql("SELECT id, cid FROM {near} a WHERE x0 > (SELECT sum(b.x0) / count(*) FROM {near} b WHERE b.cid = a.cid)", near=near)


@query("sqlfn_nearest", sql=f"WITH {A} SELECT id, cid FROM a")
def sqlfn_nearest(spark, sf):
    sqlapi.register_nearest(spark, C4)
    return spark.sql("SELECT id, nearest_cid(array(CAST(x0 AS DOUBLE), CAST(x1 AS DOUBLE))) AS cid FROM {p}", p=orders2d(spark, sf))


@query("udf_distance", sql=f"WITH {P2} SELECT id, (x0 - 900.0::DOUBLE) * (x0 - 900.0::DOUBLE) + (x1 - 1800.0::DOUBLE) * (x1 - 1800.0::DOUBLE) AS dist2 FROM p")
def udf_distance(spark, sf):
    v = F.array(F.col("x0").cast("double"), F.col("x1").cast("double"))
    return orders2d(spark, sf).select("id", sqlapi.distance_udf()(v, F.array(F.lit(900.0), F.lit(1800.0))).alias("dist2"))


@query("udtf_local_centroids", sql=f"WITH {A} SELECT cid, count(*) AS n, sum(x0)::BIGINT AS s0, sum(x1)::BIGINT AS s1 FROM a GROUP BY cid")
def udtf_local_centroids(spark, sf):
    sqlapi.register_local_centroids(spark, 2)
    near = assigned(spark, sf).withColumn("mapper_id", F.pmod("id", F.lit(4)).cast("int")).select("mapper_id", "cid", "x0", "x1")
    near.createOrReplaceTempView("udtf_points")
    return spark.sql("SELECT cid, sum(n) AS n, sum(s0) AS s0, sum(s1) AS s1 FROM local_centroids(TABLE(udtf_points) PARTITION BY mapper_id) GROUP BY cid")


@query("kmeans_sql_script", sql=f"WITH p AS MATERIALIZED ({ORDERS2D}), {passes_sql('f', 'p', values_sql(C4), 'id, x0, x1', 2, 3)} SELECT * FROM f_3")
def kmeans_sql_script(spark, sf):
    return sqlapi.script_fit(spark, orders2d(spark, sf), C4, 3)


@query("kmeans_library")
def kmeans_library(spark, sf):
    """The library's k-means beside ours, by training cost."""
    from centroid_engine.operators import baseline, metrics

    pts = orders2d(spark, sf)
    ours = fixed_passes(pts, init.init_density(pts, 4), 8)
    _, cost = baseline.kmeans_library(pts, 4, max_iter=8)
    return spark.createDataFrame([("engine", metrics.sse(assign(pts, ours.centroids))), ("library", cost)], "method string, cost double")


@query("bbox_measures", sql=f"WITH {P2} SELECT min(x0)::DOUBLE AS lo0, max(x1)::DOUBLE AS hi1, max((x0 - 900.0::DOUBLE) * (x0 - 900.0::DOUBLE) + (x1 - 1800.0::DOUBLE) * (x1 - 1800.0::DOUBLE)) AS far2 FROM p")
def bbox_measures(spark, sf):
    pts = orders2d(spark, sf)
    lo, hi = bounding_box(pts)
    return pts.agg(F.lit(float(lo[0])).alias("lo0"), F.lit(float(hi[1])).alias("hi1"), F.max(euclid2(["x0", "x1"], (900.0, 1800.0))).alias("far2"))
