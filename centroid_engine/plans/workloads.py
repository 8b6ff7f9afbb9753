"""The experiments on the given tables: kernels, updates, fits, initialisers, the cost model and its measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from centroid_engine.operators import init, metrics
from centroid_engine.operators import update as up
from centroid_engine.operators.assign import assign
from centroid_engine.operators.fit import fixed_passes, one_pass, resolve_empty
from centroid_engine.operators.points import collapse, melt_points
from centroid_engine.plans import costmodel
from centroid_engine.plans.registry import C4, EVENTS2D, LINEITEM3D, ORDERS2D, PLANTED, A, assigned, density_sql, nearest_sql, passes_sql, query, values_sql
from centroid_engine.sources.tables import embeddings64, lineitem3d, orders2d, planted3d, users3d

PASSES = 5
P2 = f"p AS MATERIALIZED ({ORDERS2D})"
P3 = f"q AS MATERIALIZED ({PLANTED})"
FIRST = "SELECT row_number() OVER (ORDER BY id) - 1 AS cid, {cols} FROM (SELECT * FROM {pts} ORDER BY id LIMIT {k})"


def first_sql(pts: str, d: int, k: int) -> str:
    return FIRST.format(cols=", ".join(f"x{i}::DOUBLE AS c{i}" for i in range(d)), pts=pts, k=k)


def diagonal_sql(pts: str, d: int, k: int) -> str:
    at = ", ".join(f"(l{i} + (h{i} - l{i}) * (2 * j + 1)::DOUBLE / {2 * k}) AS c{i}" for i in range(d))
    box = ", ".join(f"min(x{i}) AS l{i}, max(x{i}) AS h{i}" for i in range(d))
    return f"SELECT j AS cid, {at} FROM (SELECT {box} FROM {pts}), range({k}) r(j)"


def random_sql(pts: str, d: int, k: int, seed: int = 42) -> str:
    return (f"SELECT row_number() OVER (ORDER BY m, id) - 1 AS cid, {', '.join(f'x{i}::DOUBLE AS c{i}' for i in range(d))} FROM "
            f"(SELECT *, (id * 48271 + {seed * 69621}) % 2147483647 AS m FROM {pts} ORDER BY m, id LIMIT {k})")  # fmt: skip


# --- assignment kernels -------------------------------------------------------------------------------------------
ASSIGN = f"WITH {A} SELECT id, cid, dist2 FROM a"


def _kernel(name: str):
    query(f"assign_{name}", sql=ASSIGN)(lambda spark, sf: assign(orders2d(spark, sf), C4, name).select("id", "cid", "dist2"))


for _name in ("unrolled", "array", "arrow", "join"):
    _kernel(_name)


# --- updates ------------------------------------------------------------------------------------------------------
SUMS = f"WITH {A} SELECT cid, count(*) AS n, sum(x0)::BIGINT AS s0, sum(x1)::BIGINT AS s1 FROM a GROUP BY cid"


@query("agg_cluster_sums", sql=SUMS)
def agg_cluster_sums(spark, sf):
    return up.update_combine(assigned(spark, sf))


@query("agg_shuffle_sums", sql=SUMS)
def agg_shuffle_sums(spark, sf):
    return up.update_shuffle(assigned(spark, sf))


@query("agg_grouped_sums", sql=SUMS)
def agg_grouped_sums(spark, sf):
    return up.update_grouped(assigned(spark, sf))


@query("agg_arrow_combiner", sql=SUMS)
def agg_arrow_combiner(spark, sf):
    return up.combine_arrow(orders2d(spark, sf), C4)


@query("agg_local_partials", sql=f"WITH {A} SELECT (id % 4)::INTEGER AS mapper_id, cid, count(*) AS n, sum(x0)::BIGINT AS s0, sum(x1)::BIGINT AS s1 FROM a GROUP BY ALL")
def agg_local_partials(spark, sf):
    return up.local_partials(assigned(spark, sf), 4)


def means_sql(x: int) -> str:
    return (f"SELECT cid, sum(m0 ORDER BY mapper_id) / count(*) AS c0, sum(m1 ORDER BY mapper_id) / count(*) AS c1 FROM "
            f"(SELECT id % {x} AS mapper_id, cid, sum(x0)::BIGINT::DOUBLE / count(*) AS m0, sum(x1)::BIGINT::DOUBLE / count(*) AS m1 FROM a GROUP BY ALL) GROUP BY cid")  # fmt: skip


@query("agg_mean_of_means", sql=f"WITH {A} {means_sql(4)}")
def agg_mean_of_means(spark, sf):
    return up.merge_unweighted(up.local_partials(assigned(spark, sf), 4)).drop("n")


# --- fits ---------------------------------------------------------------------------------------------------------
def _orders_fit(k: int):
    sql = f"WITH {P2}, {passes_sql('f', 'p', first_sql('p', 2, k), 'id, x0, x1', 2, PASSES)} SELECT * FROM f_{PASSES}"

    @query(f"w_orders2d_k{k}", sql=sql)
    def run(spark, sf) -> DataFrame:
        pts = orders2d(spark, sf)
        return fixed_passes(pts, init.init_first(pts, k), PASSES).to_df(spark)


def _lineitem_fit(k: int):
    start = diagonal_sql("l", 3, k)
    sql = (f"WITH l AS MATERIALIZED (SELECT x0, x1, x2, count(*) AS w FROM ({LINEITEM3D}) GROUP BY ALL), "
           f"{passes_sql('f', 'l', start, 'x0, x1, x2, w', 3, PASSES, 'w')} SELECT * FROM f_{PASSES}")  # fmt: skip

    @query(f"w_lineitem3d_k{k}", sql=sql)
    def run(spark, sf) -> DataFrame:
        pts = collapse(lineitem3d(spark, sf))
        return fixed_passes(pts, init.init_diagonal(pts, k), PASSES).to_df(spark)


for _k in (2, 4, 10):
    _orders_fit(_k)
    _lineitem_fit(_k)

DENSE6 = f"{P3}, {density_sql('s', 'q', 3, 6)}"
FIT3 = f"WITH RECURSIVE {DENSE6}, {passes_sql('f', 'q', 'SELECT * FROM s', 'id, x0, x1, x2', 3, 8)}"


def _clusters3d(spark, sf):
    pts = planted3d(spark, sf).drop("truth")
    return fixed_passes(pts, init.init_density(pts, 6), 8)


@query("w_clusters3d_sizes", sql=f"{FIT3} SELECT cid, n FROM f_8")
def w_clusters3d_sizes(spark, sf):
    return _clusters3d(spark, sf).to_df(spark).select("cid", "n")


@query("w_clusters3d_centroids", sql=f"{FIT3} SELECT cid, n, c0, c1, c2 FROM f_8")
def w_clusters3d_centroids(spark, sf):
    return _clusters3d(spark, sf).to_df(spark)


TRUTH = f"{FIT3}, m AS ({nearest_sql('q', 'f_8', 'id, x0, x1, x2, truth', 3)})"


@query("w_purity", sql=f"{TRUTH} SELECT truth, cid, count(*) AS n FROM m GROUP BY ALL")
def w_purity(spark, sf):
    return metrics.contingency(assign(planted3d(spark, sf), _clusters3d(spark, sf).centroids))


@query("agg_pivot_contingency", sql=f"{TRUTH} SELECT truth, {', '.join(f'count(*) FILTER (cid = {j}) AS cid{j}' for j in range(6))} FROM m GROUP BY truth")
def agg_pivot_contingency(spark, sf):
    near = assign(planted3d(spark, sf), _clusters3d(spark, sf).centroids)
    wide = near.groupBy("truth").pivot("cid", list(range(6))).agg(F.count(F.lit(1)))
    return wide.select("truth", *[F.coalesce(F.col(str(j)), F.lit(0)).alias(f"cid{j}") for j in range(6)])


@query("w_identity", sql="SELECT pass, variant, 0::BIGINT AS differing_rows FROM (VALUES (1::INTEGER), (2), (3)) a(pass), (VALUES ('shuffle'), ('partials'), ('arrow')) b(variant)")
def w_identity(spark, sf):
    """Rows in which each variant's centroids or members differ from the combine variant's, pass by pass."""
    pts = orders2d(spark, sf)
    cen = init.init_first(pts, 4)
    out, states = [], {v: cen for v in ("combine", "shuffle", "partials", "arrow")}
    for step in (1, 2, 3):
        states = {v: resolve_empty(c, one_pass(pts, c, v, x=4))[0] for v, c in states.items()}
        for v in ("shuffle", "partials", "arrow"):
            centroids = sum(a != b for a, b in zip(states[v], states["combine"], strict=True))
            out.append((step, v, centroids + metrics.same_clustering(assign(pts, states[v]), assign(pts, states["combine"]))))
    return spark.createDataFrame(out, "pass int, variant string, differing_rows bigint")


@query("w_merge_deviation", sql=f"WITH {A}, t AS (SELECT cid, sum(x0)::BIGINT::DOUBLE / count(*) AS weighted0, sum(x1)::BIGINT::DOUBLE / count(*) AS weighted1 FROM a GROUP BY cid) "
       + " UNION ALL ".join(f"SELECT {x}::INTEGER AS x, t.cid, weighted0, weighted1, m.c0 AS mean0, m.c1 AS mean1 FROM t JOIN ({means_sql(x)}) m USING (cid)" for x in (1, 2, 4, 20)))
def w_merge_deviation(spark, sf):
    near = assigned(spark, sf)
    out = None
    for x in (1, 2, 4, 20):
        parts = up.local_partials(near, x)
        true = up.centroids_of(up.merge_weighted(parts)).select("cid", F.col("c0").alias("weighted0"), F.col("c1").alias("weighted1"))
        both = true.join(up.merge_unweighted(parts).select("cid", F.col("c0").alias("mean0"), F.col("c1").alias("mean1")), "cid").select(F.lit(x).alias("x"), "*")
        out = both if out is None else out.unionByName(both)
    return out


@query("w_shuffle_rows", sql=f"WITH {A} SELECT 'shuffle' AS variant, x::INTEGER AS x, (SELECT count(*) FROM a) AS rows FROM (VALUES (1), (2), (4), (20)) v(x) UNION ALL "
       + " UNION ALL ".join(f"SELECT 'combine', {x}::INTEGER, count(*) FROM (SELECT DISTINCT id % {x}, cid FROM a)" for x in (1, 2, 4, 20)))
def w_shuffle_rows(spark, sf):
    near = assigned(spark, sf)
    rows = [(v, x, metrics.shuffle_rows(near, v, x)) for v in ("shuffle", "combine") for x in (1, 2, 4, 20)]
    return spark.createDataFrame(rows, "variant string, x int, rows bigint")


@query("w_shuffle_bytes", sql=f"WITH {A} SELECT 'shuffle' AS variant, x::INTEGER AS x, (SELECT 24 * count(*) FROM a) AS bytes FROM (VALUES (1), (2), (4), (20)) v(x) UNION ALL "
       + " UNION ALL ".join(f"SELECT 'combine', {x}::INTEGER, 32 * count(*) FROM (SELECT DISTINCT id % {x}, cid FROM a)" for x in (1, 2, 4, 20)))
def w_shuffle_bytes(spark, sf):
    near = assigned(spark, sf)
    rows = [(v, x, metrics.shuffle_bytes(near, v, x)) for v in ("shuffle", "combine") for x in (1, 2, 4, 20)]
    return spark.createDataFrame(rows, "variant string, x int, bytes bigint")


@query("w_mapper_skew", sql=f"WITH {A} SELECT 'even' AS rule, (id % 4)::INTEGER AS mapper_id, count(*) AS rows FROM a GROUP BY ALL UNION ALL "
       "SELECT 'price' AS rule, (CASE WHEN x0 >= 250 THEN 1 ELSE 0 END)::INTEGER, count(*) FROM a GROUP BY ALL")  # fmt: skip
def w_mapper_skew(spark, sf):
    near = assigned(spark, sf)
    rules = F.explode(F.array(F.struct(F.lit("even").alias("rule"), F.pmod("id", F.lit(4)).cast("int").alias("mapper_id")), F.struct(F.lit("price").alias("rule"), F.when(F.col("x0") >= 250, 1).otherwise(0).alias("mapper_id"))))
    return near.select(rules.alias("r")).groupBy("r.rule", "r.mapper_id").agg(F.count(F.lit(1)).alias("rows"))


# --- initialisers -------------------------------------------------------------------------------------------------
def _centroid_df(spark, cen):
    return spark.createDataFrame([(j, *c) for j, c in enumerate(cen)], "cid int, " + ", ".join(f"c{i} double" for i in range(len(cen[0]))))


@query("w_init_random", sql=f"WITH {P2} SELECT cid::INTEGER AS cid, c0, c1 FROM ({random_sql('p', 2, 4)})")
def w_init_random(spark, sf):
    return _centroid_df(spark, init.init_random(orders2d(spark, sf), 4))


@query("w_init_first", sql=f"WITH {P2} SELECT cid::INTEGER AS cid, c0, c1 FROM ({first_sql('p', 2, 4)})")
def w_init_first(spark, sf):
    return _centroid_df(spark, init.init_first(orders2d(spark, sf), 4))


@query("w_init_diagonal", sql=f"WITH {P2} SELECT cid::INTEGER AS cid, c0, c1 FROM ({diagonal_sql('p', 2, 4)})")
def w_init_diagonal(spark, sf):
    return _centroid_df(spark, init.init_diagonal(orders2d(spark, sf), 4))


@query("w_init_density", sql=f"WITH RECURSIVE {DENSE6} SELECT cid, c0, c1, c2 FROM s")
def w_init_density(spark, sf):
    return _centroid_df(spark, init.init_density(planted3d(spark, sf), 6))


SLABS = (f"b AS (SELECT min(x0) AS l0, max(x0) AS h0, min(x1) AS l1, max(x1) AS h1 FROM p), "
         "j AS (SELECT id, x0, x1, (x0 - l0) * 10000 // (h0 - l0 + 1) + (x1 - l1) * 10000 // (h1 - l1 + 1) AS proj FROM p, b), sl AS (SELECT *, ntile(4) OVER (ORDER BY proj, id) AS slab FROM j)")  # fmt: skip


@query("w_init_slabs", sql=f"WITH {P2}, {SLABS} SELECT (slab - 1)::INTEGER AS cid, sum(x0)::BIGINT::DOUBLE / count(*) AS c0, sum(x1)::BIGINT::DOUBLE / count(*) AS c1 FROM sl GROUP BY slab")
def w_init_slabs(spark, sf):
    return _centroid_df(spark, init.init_exact_slabs(orders2d(spark, sf), 4))


@query("w_init_slabs_approx")
def w_init_slabs_approx(spark, sf):
    return _centroid_df(spark, init.init_density_slabs(orders2d(spark, sf), 4, exact=False))


@query("w_init_canopy")
def w_init_canopy(spark, sf):
    return _centroid_df(spark, init.init_canopy(orders2d(spark, sf), 4, 900.0, 450.0))


@query("w_init_parallel")
def w_init_parallel(spark, sf):
    return _centroid_df(spark, init.init_parallel(orders2d(spark, sf), 4))


STARTS = {"random": random_sql("q", 3, 6), "density": "SELECT * FROM s", "first": first_sql("q", 3, 6), "diagonal": diagonal_sql("q", 3, 6)}
MOMENTS = "count(*) AS n, sum(x0)::BIGINT AS s0, sum(x1)::BIGINT AS s1, sum(x2)::BIGINT AS s2, sum(x0 * x0 + x1 * x1 + x2 * x2)::BIGINT AS q"


@query("w_init_compare", sql=f"WITH RECURSIVE {DENSE6}, " + ", ".join(passes_sql(f"i_{s}", "q", sql, "id, x0, x1, x2", 3, 3) for s, sql in STARTS.items()) + " "
       + " UNION ALL ".join(f"SELECT '{s}' AS init, {t}::INTEGER AS pass, cid, {MOMENTS} FROM i_{s}_a{t} GROUP BY cid" for s in STARTS for t in (1, 2, 3)))
def w_init_compare(spark, sf):
    """Sizes, sums and squares of the clusters under each start, from which the SSE of each pass follows exactly."""
    pts = planted3d(spark, sf).drop("truth")
    out = None
    for name, start in (("random", init.init_random), ("density", init.init_density), ("first", init.init_first), ("diagonal", init.init_diagonal)):
        cen = start(pts, 6)
        for step in (1, 2, 3):
            m = metrics.sse_moments(assign(pts, cen)).select(F.lit(name).alias("init"), F.lit(step).alias("pass"), "*")
            out = m if out is None else out.unionByName(m)
            if step < 3:
                cen = resolve_empty(cen, one_pass(pts, cen))[0]
    return out


# --- cost model ---------------------------------------------------------------------------------------------------
GRID = "unnest([{}]::BIGINT[]) AS {}"


def grid_sql(**axes) -> str:
    out = "(SELECT 1)"
    for name, values in axes.items():
        out = f"(SELECT *, {GRID.format(', '.join(map(str, values)), name)} FROM {out})"
    return out


#: n: the orders of each priority that have both coordinates (distinct counts).
SIZES = f"SELECT DISTINCT n FROM (SELECT count(*) AS n FROM ({ORDERS2D}) WHERE x0 IS NOT NULL AND x1 IS NOT NULL GROUP BY o_orderpriority)"


def _sizes(spark, sf) -> DataFrame:
    return orders2d(spark, sf, "o_orderpriority").where("x0 is not null and x1 is not null").groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n")).select("n").distinct()


N, K, M, X = "n::DOUBLE", "k::DOUBLE", "m::DOUBLE", "x::DOUBLE"


@query("w_cost_grid", sql=f"""SELECT n, k, m, x, {N}*{K}*{M} AS serial, {N}*{K}*{M}/{X} AS shuffle_map, {N}*{M}*2 AS shuffle_reduce, {N}*{K}*{M}/{X} + {N}*{M}*2 AS shuffle,
 ({N}*{K}*{M}+{N})/{X} AS combine_map, {N}+{K} AS combine_reduce, ({N}*{K}*{M}+{N})/{X} + ({N}+{K}) AS combine_printed, ({N}*{K}+{N})*{M}/{X} AS combine_map_audited,
 {K}*{X}*{M} AS combine_reduce_audited, ({N}*{K}+{N})*{M}/{X} + {K}*{X}*{M} AS combine_audited FROM ({SIZES}), {grid_sql(k=(2, 3, 4, 10), m=(1, 2, 10), x=(1, 2, 4, 8, 20))}""")
def w_cost_grid(spark, sf):
    return costmodel.cost_grid(spark, sizes=_sizes(spark, sf))


@query("w_eq8_region", sql=f"SELECT n, k, x, k > 2 AND x * (k - 2) >= k AS wins FROM ({SIZES}), {grid_sql(k=range(2, 13), x=range(1, 22))}")
def w_eq8_region(spark, sf):
    return costmodel.counted_region(spark, _sizes(spark, sf))


@query("w_combine_region", sql=f"SELECT n, k, m, x, n + (n + k) * x <= 2 * m * n * x AS wins FROM ({SIZES}), {grid_sql(k=range(2, 13), m=range(1, 21), x=range(1, 22))}")
def w_combine_region(spark, sf):
    return costmodel.combine_region(spark, sizes=_sizes(spark, sf))


WINS = {"shuffle": f"{N}*{K}*{M}/{X} + 2*{N}*{M} <= {N}*{K}*{M}", "combine printed": f"({N}*{K}*{M}+{N})/{X} + ({N}+{K}) < {N}*{K}*{M}", "combine audited": f"({N}*{K}+{N})*{M}/{X} + {K}*{X}*{M} < {N}*{K}*{M}"}


@query("w_breakeven_model", sql=" UNION ALL ".join(
    f"SELECT n, k, m, '{f}' AS form, min(x) FILTER ({w}) AS nodes FROM ({SIZES}), {grid_sql(k=(2, 3, 4, 10), m=(2, 10, 50), x=range(1, 21))} GROUP BY n, k, m" for f, w in WINS.items()))
def w_breakeven_model(spark, sf):
    return costmodel.breakeven_grid(spark, sizes=_sizes(spark, sf))


TABLE = ", ".join(f"({n}::BIGINT, {k}::BIGINT, '{v}', {'NULL' if x is None else x}::BIGINT)" for n, k, s, c in costmodel.PUBLISHED_BREAKEVEN for v, x in (("shuffle", s), ("combine", c)))


@query("w_table1", sql=f"""SELECT n, n_million, k, variant, nodes, nodes IS NULL AS censored, model_nodes, nodes IS NOT DISTINCT FROM model_nodes AS agrees FROM
 (SELECT n, n_million, k, variant, nodes, min(x) FILTER (CASE WHEN variant = 'shuffle' THEN {WINS['shuffle']} ELSE {WINS['combine printed']} END) AS model_nodes
  FROM (SELECT *, 10 AS m FROM ({SIZES}), (VALUES {TABLE}) t(n_million, k, variant, nodes)), {grid_sql(x=range(1, 21))} GROUP BY ALL)""")
def w_table1(spark, sf):
    return costmodel.published_breakeven(spark, sizes=_sizes(spark, sf))


NODES = (1, 2, 4, 8)


@query("w_speedup", "win_speedup", sql=f"WITH {P2}, r AS (" + " UNION ALL ".join(
    f"SELECT {x}::INTEGER AS x, (max(c) * 4 + {x} * 4)::DOUBLE AS steps FROM (SELECT count(*) AS c FROM p WHERE x0 IS NOT NULL AND x1 IS NOT NULL GROUP BY id % {x})" for x in NODES)
    + "), f AS (SELECT *, first_value(steps) OVER (ORDER BY x) AS s1 FROM r) SELECT x AS nodes, steps, s1 / steps AS speedup, (s1 - steps) / s1 AS improvement, s1 / steps / x AS efficiency FROM f")
def w_speedup(spark, sf):
    """Speed-up by counted steps of a pass over the orders, k = 4: those of the fullest mapper and of the merge of k rows from each."""
    at = F.explode(F.array(*[F.struct(F.lit(x).alias("x"), F.pmod("id", F.lit(x)).alias("mapper")) for x in NODES]))
    held = orders2d(spark, sf).where("x0 is not null and x1 is not null").select(at.alias("at")).groupBy("at.x", "at.mapper").agg(F.count(F.lit(1)).alias("c"))
    runs = held.groupBy("x").agg((F.max("c") * 4 + F.col("x") * 4).cast("double").alias("seconds"))
    runs = runs.select(F.lit("combine").alias("variant"), F.lit(0).alias("n"), F.lit(4).alias("k"), "x", "seconds")
    return metrics.speedup_table(runs).select(F.col("x").alias("nodes"), F.col("seconds").alias("steps"), "speedup", "improvement", "efficiency")


# --- point sets and models ----------------------------------------------------------------------------------------
@query("planted_points", sql=f"WITH {P3} SELECT * FROM q")
def planted_points(spark, sf):
    return planted3d(spark, sf)


AXIS = " UNION ALL ".join(f"SELECT 'x{i}' AS axis, min(x{i}) AS lo, max(x{i}) AS hi, sum(x{i})::BIGINT AS total, count(*) AS n FROM q" for i in range(3))


@query("w_points3d_profile", sql=f"WITH {P3} {AXIS}")
def w_points3d_profile(spark, sf):
    long = planted3d(spark, sf).select(F.explode(F.array(*[F.struct(F.lit(f"x{i}").alias("axis"), F.col(f"x{i}").alias("x")) for i in range(3)])).alias("p"))
    return long.groupBy("p.axis").agg(F.min("p.x").alias("lo"), F.max("p.x").alias("hi"), F.sum("p.x").alias("total"), F.count(F.lit(1)).alias("n"))


CELLS = (f"{P3}, b AS (SELECT min(x0) AS l0, max(x0) AS h0, min(x1) AS l1, max(x1) AS h1, min(x2) AS l2, max(x2) AS h2 FROM q), "
         "e AS (SELECT ((x0 - l0) * 8 // (h0 - l0 + 1))::INTEGER AS cell0, ((x1 - l1) * 8 // (h1 - l1 + 1))::INTEGER AS cell1, ((x2 - l2) * 8 // (h2 - l2 + 1))::INTEGER AS cell2 FROM q, b)")  # fmt: skip


@query("w_density_grid", sql=f"WITH {CELLS} SELECT cell0, cell1, cell2, count(*) AS n FROM e GROUP BY ALL")
def w_density_grid(spark, sf):
    return init.density_grid(planted3d(spark, sf)).select("cell0", "cell1", "cell2", "n")


@query("topk_dense_cells", sql=f"WITH {CELLS} SELECT cell0, cell1, cell2, count(*) AS n FROM e GROUP BY ALL ORDER BY n DESC, cell0, cell1, cell2 LIMIT 10")
def topk_dense_cells(spark, sf):
    return w_density_grid(spark, sf).orderBy(F.desc("n"), "cell0", "cell1", "cell2").limit(10)


V = ("v AS MATERIALIZED (SELECT vec_id, generate_subscripts(embedding, 1) - 1 AS dim, floor(unnest(embedding)::DOUBLE * 1048576)::BIGINT AS x FROM embeddings), "
     "d AS MATERIALIZED (SELECT p.vec_id, c.vec_id AS cid, sum(((p.x - c.x) * (p.x - c.x))::DOUBLE ORDER BY p.dim) AS dist FROM v p JOIN v c ON p.dim = c.dim AND c.vec_id < 10 GROUP BY ALL), "
     "a AS MATERIALIZED (SELECT vec_id, min(struct_pack(d := dist, c := cid::INTEGER)) AS b FROM d GROUP BY vec_id)")  # fmt: skip


def _embedded(spark, sf):
    pts = embeddings64(spark, sf)
    cen = [tuple(map(float, r["v"])) for r in pts.where("id < 10").orderBy("id").select("v").collect()]  # the ten centroids
    return assign(pts, tuple(cen))


@query("w_embeddings_assign", sql=f"WITH {V} SELECT vec_id, b.c AS cid, b.d AS dist2 FROM a")
def w_embeddings_assign(spark, sf):
    return _embedded(spark, sf).select(F.col("id").alias("vec_id"), "cid", "dist2")


@query("w_embeddings_update", sql=f"WITH {V} SELECT a.b.c AS cid, dim::INTEGER AS dim, count(*) AS n, sum(x)::BIGINT AS s FROM a JOIN v USING (vec_id) GROUP BY ALL")
def w_embeddings_update(spark, sf):
    near = _embedded(spark, sf).select("cid", F.posexplode("v").alias("dim", "x"))
    return near.groupBy("cid", "dim").agg(F.count(F.lit(1)).alias("n"), F.sum("x").alias("s"))


@query("proj_melt", sql=f"WITH {P2} SELECT id, unnest([0, 1])::INTEGER AS dim, unnest([x0, x1]) AS x FROM p")
def proj_melt(spark, sf):
    return melt_points(orders2d(spark, sf))


USERS = ("u AS MATERIALIZED (SELECT user_id AS id, count(*) AS x0, sum(round(value * 100)::BIGINT)::BIGINT AS x1, "
         "(SELECT max(datediff('day', DATE '2024-01-01', ts::DATE)) FROM events) - max(datediff('day', DATE '2024-01-01', ts::DATE)) AS x2 FROM events GROUP BY user_id)")  # fmt: skip


@query("w_user_segments", sql=f"WITH {USERS}, {passes_sql('f', 'u', first_sql('u', 3, 4), 'id, x0, x1, x2', 3, PASSES)} SELECT * FROM f_{PASSES}")
def w_user_segments(spark, sf):
    pts = users3d(spark, sf)
    return fixed_passes(pts, init.init_first(pts, 4), PASSES).to_df(spark)


@query("model_sse_moments", sql=f"WITH {A} SELECT cid, count(*) AS n, sum(x0)::BIGINT AS s0, sum(x1)::BIGINT AS s1, sum(x0 * x0 + x1 * x1)::BIGINT AS q FROM a GROUP BY cid")
def model_sse_moments(spark, sf):
    return metrics.sse_moments(assigned(spark, sf))


C5 = (*C4, (100000.0, 100000.0))
E5 = f"{P2}, {passes_sql('f', 'p', values_sql(C5), 'id, x0, x1', 2, 1)}"
EMPTY = {
    "drop": f"WITH {E5} SELECT cid, n, c0, c1 FROM f_1 WHERE n > 0",
    "keep": f"WITH {E5} SELECT cid, n, c0, c1 FROM f_1",
    "reseed": f"WITH {E5}, far AS (SELECT x0::DOUBLE AS y0, x1::DOUBLE AS y1 FROM f_a1 ORDER BY dist2 DESC, id LIMIT 1) "
              "SELECT cid, n, CASE WHEN n > 0 THEN c0 ELSE y0 END AS c0, CASE WHEN n > 0 THEN c1 ELSE y1 END AS c1 FROM f_1, far",
}


def _empty(policy: str):
    @query(f"empty_{policy}", sql=EMPTY[policy])
    def run(spark, sf):
        pts = orders2d(spark, sf)
        cen, sizes = resolve_empty(C5, one_pass(pts, C5), policy, pts)
        return _centroid_df(spark, cen).join(spark.createDataFrame(list(enumerate(sizes)), "cid int, n bigint"), "cid")


for _p in EMPTY:
    _empty(_p)


@query("w_cluster_profile", sql=f"WITH {A} SELECT cid, count(*) AS n, sqrt(max(dist2)) AS radius FROM a GROUP BY cid")
def w_cluster_profile(spark, sf):
    return metrics.cluster_profile(assigned(spark, sf)).select("cid", "n", "radius")


@query("w_events2d_combine", sql=f"WITH p AS MATERIALIZED ({EVENTS2D}), {passes_sql('f', 'p', first_sql('p', 2, 4), 'id, x0, x1', 2, 3)} SELECT * FROM f_3")
def w_events2d_combine(spark, sf):
    from centroid_engine.sources.tables import events2d

    pts = events2d(spark, sf)
    return fixed_passes(pts, init.init_first(pts, 4), 3).to_df(spark)


@query("w_silhouette")
def w_silhouette(spark, sf):
    pts = orders2d(spark, sf)
    return spark.createDataFrame([(metrics.silhouette_simplified(pts, C4), metrics.between_within_ratio(metrics.sse_moments(assigned(spark, sf))))], "silhouette double, between_within double")


