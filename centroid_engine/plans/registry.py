"""The registered queries and their DuckDB twins, and the SQL pieces that many twins share."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from centroid_engine.operators.assign import assign
from centroid_engine.sources.tables import orders2d

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}

#: Fixed centroids on the orders, for queries about one assignment.
C4 = ((250.0, 300.0), (900.0, 1800.0), (1600.0, 700.0), (2200.0, 2000.0))


def query(*names: str, sql: str | None = None):
    """Register a query under each name, with one SQL twin for all."""

    def keep(f):
        for name in names:
            QUERIES[name] = f
            if sql:
                SQL[name] = sql
        return f

    return keep


def assigned(spark: SparkSession, sf_dir: str, *extra: str) -> DataFrame:
    return assign(orders2d(spark, sf_dir, *extra), C4, mode="literal")


def values_sql(cen) -> str:
    """A centroid table as SQL."""
    d = len(cen[0])
    rows = ", ".join(f"({j}, " + ", ".join(f"{float(x)!r}::DOUBLE" for x in c) + ")" for j, c in enumerate(cen))
    return f"SELECT * FROM (VALUES {rows}) t(cid, {', '.join(f'c{i}' for i in range(d))})"


def nearest_sql(pts: str, cen: str, cols: str, d: int) -> str:
    """Assignment: the least (distance, cid) of each distinct row of ``cols``."""
    dist = " + ".join(f"(x{i} - c{i}) * (x{i} - c{i})" for i in range(d))
    return f"SELECT {cols}, b.c AS cid, b.d AS dist2 FROM (SELECT {cols}, min(struct_pack(d := {dist}, c := cid::INTEGER)) AS b FROM {pts}, {cen} GROUP BY {cols})"


def passes_sql(name: str, pts: str, start: str, cols: str, d: int, m: int, weight: str = "1") -> str:
    """CTEs name_0 .. name_m: the centroids (cid, n, c0..) after each pass from ``start``; empty clusters keep theirs."""
    out = [f"{name}_0 AS MATERIALIZED (SELECT cid::INTEGER AS cid, 0::BIGINT AS n, {', '.join(f'c{i}' for i in range(d))} FROM ({start}))"]
    for t in range(1, m + 1):
        out.append(f"{name}_a{t} AS MATERIALIZED ({nearest_sql(pts, f'{name}_{t - 1}', cols, d)})")
        sums = ", ".join(f"sum(x{i} * {weight})::BIGINT::DOUBLE / sum({weight})::BIGINT AS m{i}" for i in range(d))
        out.append(
            f"{name}_{t} AS MATERIALIZED (SELECT o.cid, coalesce(u.n, 0) AS n, {', '.join(f'coalesce(u.m{i}, o.c{i}) AS c{i}' for i in range(d))} FROM {name}_{t - 1} o "
            f"LEFT JOIN (SELECT cid, sum({weight})::BIGINT AS n, {sums} FROM {name}_a{t} GROUP BY cid) u USING (cid))")  # fmt: skip
    return ", ".join(out)


ORDERS2D = "SELECT o_orderkey AS id, round(o_totalprice * 100)::BIGINT // 20000 AS x0, datediff('day', DATE '1995-01-01', o_orderdate::DATE) AS x1, o_orderstatus, o_orderpriority, o_custkey, o_totalprice, o_orderdate FROM orders"
EVENTS2D = "SELECT event_id AS id, round(value * 100)::BIGINT AS x0, datediff('day', DATE '2024-01-01', ts::DATE) * 1440 + hour(ts) * 60 + minute(ts) AS x1, user_id, event_type, ts FROM events"
LINEITEM3D = "SELECT round(l_quantity)::BIGINT AS x0, round(l_discount * 100)::BIGINT AS x1, round(l_tax * 100)::BIGINT AS x2 FROM lineitem"
ALL_ORDER_COLS = "id, x0, x1, o_orderstatus, o_orderpriority, o_custkey, o_totalprice, o_orderdate"
#: p: the orders as points; c4; a: p with cid and dist2.
A = f"p AS MATERIALIZED ({ORDERS2D}), c4 AS ({values_sql(C4)}), a AS MATERIALIZED ({nearest_sql('p', 'c4', ALL_ORDER_COLS, 2)})"


def mix_sql(i: str, s: int) -> str:
    a = f"(({i}) * 48271 + {s * 69621 + 1}) % 2147483647"
    b = f"(({a}) * ({a}) + {s}) % 2147483647"
    return f"((({b}) * 16807 + {s}) % 2147483647)"


def _u(s: int, r: int) -> str:
    return f"({mix_sql('event_id', s)} % {r})"


def _g(s: int, r: int) -> str:
    return "(" + " + ".join(_u(10 * s + j, r) for j in range(4)) + f" - {2 * r})"


def planted_sql() -> str:
    """planted3d on the ids of ``events``."""
    t, side = f"({_u(111, 3000)} - 1500)", f"(1 - 2 * ({_u(112, 1000)} % 2))"
    strip = (f"5000 + {_u(101, 5000)} - 2500", f"8000 + {_g(2, 200)}", f"5000 + {_g(3, 200)}")
    ring = (f"8000 + {t}", f"8000 + {side} * (1500 - abs({t}))", f"8000 + {_g(3, 100)}")
    blobs = {0: ((2000, 2000, 2000), 300), 6: ((2000, 2000, 2000), 300), 1: ((8000, 2000, 3000), 900), 4: ((2000, 7000, 8000), 500), 5: ((5000, 3000, 8000), 500)}
    axes = []
    for a in range(3):
        cases = " ".join(f"WHEN {c} THEN {centre[a]} + {_g(a + 1, spread)}" for c, (centre, spread) in blobs.items())
        axes.append(f"(CASE event_id % 8 WHEN 2 THEN {strip[a]} WHEN 3 THEN {ring[a]} {cases} ELSE {_u(121 + a, 10000)} END)::BIGINT AS x{a}")
    truth = "(CASE event_id % 8 WHEN 7 THEN -1 WHEN 6 THEN 0 ELSE event_id % 8 END)::INTEGER AS truth"
    return f"SELECT event_id AS id, {', '.join(axes)}, {truth} FROM events"


def density_sql(name: str, pts: str, d: int, k: int, g: int = 8) -> str:
    """CTEs ending in ``name`` (cid, c0..): means of the k fullest cells, apart from one another where there are enough."""
    lo = ", ".join(f"min(x{i}) AS l{i}, max(x{i}) AS h{i}" for i in range(d))
    cells = ", ".join(f"((x{i} - l{i}) * {g} // (h{i} - l{i} + 1))::INTEGER AS e{i}" for i in range(d))
    es = ", ".join(f"e{i}" for i in range(d))
    touch = f"greatest({', '.join(f'abs(z.e{i} - r.e{i})' for i in range(d))}, 0)" if d > 1 else "abs(z.e0 - r.e0)"
    return (
        f"{name}_b AS (SELECT {lo} FROM {pts}), {name}_r AS MATERIALIZED (SELECT row_number() OVER (ORDER BY n DESC, {es}) AS rk, * FROM "
        f"(SELECT {es}, count(*) AS n, {', '.join(f'sum(x{i})::BIGINT AS s{i}' for i in range(d))} FROM (SELECT x0{''.join(f', x{i}' for i in range(1, d))}, {cells} FROM {pts}, {name}_b) GROUP BY {es})), "
        f"{name}_w(i, acc) AS (SELECT 0::BIGINT, list_filter([struct_pack(rk := 0::BIGINT, {', '.join(f'e{i} := 0' for i in range(d))})], lambda z: false) "
        f"UNION ALL SELECT i + 1, CASE WHEN len(acc) < {k} AND len(list_filter(acc, lambda z: {touch} <= 1)) = 0 THEN list_append(acc, struct_pack(rk := r.rk, {', '.join(f'e{i} := r.e{i}' for i in range(d))})) ELSE acc END "
        f"FROM {name}_w JOIN {name}_r r ON r.rk = i + 1), "
        f"{name}_f AS (SELECT acc FROM {name}_w ORDER BY i DESC LIMIT 1), {name}_t AS (SELECT unnest(acc).rk AS rk FROM {name}_f), "
        f"{name}_o AS (SELECT r.*, row_number() OVER (ORDER BY (t.rk IS NULL), r.rk) AS o FROM {name}_r r LEFT JOIN {name}_t t ON t.rk = r.rk), "
        f"{name} AS MATERIALIZED (SELECT (o - 1)::INTEGER AS cid, {', '.join(f's{i}::DOUBLE / n AS c{i}' for i in range(d))} FROM {name}_o WHERE o <= {k})")  # fmt: skip


PLANTED = planted_sql()
