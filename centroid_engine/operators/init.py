"""Starting centroids: given, first, random, density grid, density slabs, box diagonal, canopies, oversampled seeding.

All return k tuples on the driver; what is collected has a bound of its own (k rows, the cells of the grid, the
local canopies of a sample).
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from centroid_engine.functions.shipping import by_value
from centroid_engine.functions.mixing import P, mix, order_key
from centroid_engine.operators.points import Centroids, bounding_box, coord_names

by_value(__name__)


def _tuples(rows) -> Centroids:
    return tuple(tuple(float(v) for v in r) for r in rows)


def init_given(cen: Sequence[Sequence[float]]) -> Centroids:
    return _tuples(cen)


def init_first(pts: DataFrame, k: int) -> Centroids:
    """The k objects of least id."""
    return _enough(_tuples(pts.orderBy("id").limit(k).select(*coord_names(pts)).collect()), k)


def random_order(pts: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """The k objects that come first in a portable random order of the ids."""
    return pts.withColumn("mix", order_key(F.col("id"), seed)).orderBy("mix", "id").limit(k)


def init_random(pts: DataFrame, k: int, seed: int = 42) -> Centroids:
    rows = random_order(pts, k, seed).collect()  # k rows
    rows.sort(key=lambda r: (r["mix"], r["id"]))
    return _enough(_tuples([[r[x] for x in coord_names(pts)] for r in rows]), k)


def _enough(cen: Centroids, k: int) -> Centroids:
    if len(cen) < k:
        raise ValueError(f"{len(cen)} objects cannot start {k} clusters")
    return cen


def init_diagonal(pts: DataFrame, k: int) -> Centroids:
    """Points (2j + 1) / 2k of the way along the diagonal of the bounding box."""
    lo, hi = bounding_box(pts)
    return tuple(tuple(float(a + (b - a) * (2 * j + 1) / (2 * k)) for a, b in zip(lo, hi, strict=True)) for j in range(k))


def cell_columns(pts: DataFrame, lo: Sequence, hi: Sequence, g: int) -> list[Column]:
    """The cell of a point along each axis, 0 .. g-1, by integer division."""
    out = []
    for i, x in enumerate(coord_names(pts)):
        at = (F.col(x) - F.lit(lo[i])) * g
        size = hi[i] - lo[i] + 1
        out.append(((at - at % size) / size).cast("int").alias(f"cell{i}"))
    return out


def density_grid(pts: DataFrame, g: int = 8) -> DataFrame:
    """cell0.., n, s0.. of the cells that hold objects: at most g^d rows."""
    xs = coord_names(pts)
    lo, hi = bounding_box(pts)
    cells = cell_columns(pts, lo, hi, g)
    weight = F.col("w") if "w" in pts.columns else F.lit(1)
    return pts.select(*cells, *xs, weight.alias("__w")).groupBy(*[f"cell{i}" for i in range(len(xs))]).agg(
        F.sum("__w").cast("bigint").alias("n"), *[F.sum(F.col(x) * F.col("__w")).alias(f"s{i}") for i, x in enumerate(xs)])


def spread_cells(rows: list[tuple], d: int, k: int) -> list[tuple]:
    """The first k of the ranked cells that do not touch one already taken; touching ones only to fill up."""
    taken: list[tuple] = []
    for r in rows:
        if len(taken) == k:
            return taken
        if all(max(abs(a - b) for a, b in zip(r[:d], t[:d], strict=True)) > 1 for t in taken):
            taken.append(r)
    return (taken + [r for r in rows if r not in taken])[:k]


def init_density(pts: DataFrame, k: int, g: int = 8) -> Centroids:
    """Means of the k fullest cells of a grid over the bounding box, apart from one another where there are enough."""
    d = len(coord_names(pts))
    if g**d > 1_000_000:
        raise ValueError(f"a grid of {g}^{d} cells is too fine; use init_density_slabs")
    rows = sorted((tuple(r) for r in density_grid(pts, g).collect()), key=lambda r: (-r[d], r[:d]))  # at most g^d
    return _enough(tuple(tuple(float(r[d + 1 + i]) / r[d] for i in range(d)) for r in spread_cells(rows, d, k)), k)


#: Objects that the exact slabs rank in one task, at most.
EXACT_ROWS = 5_000_000


def init_density_slabs(pts: DataFrame, k: int, exact: bool = False, steps: int = 10000) -> Centroids:
    """Means of k slabs of equal count along the sum of the range-scaled coordinates.

    Slab bounds are approximate percentiles, two passes at any size. ``exact`` ranks all objects in one global order
    and refuses more than EXACT_ROWS of them.
    """
    xs = coord_names(pts)
    p = slab_projection(pts, steps)
    if exact:
        if (n := pts.count()) > EXACT_ROWS:
            raise ValueError(f"exact slabs would rank {n} objects in one task; leave exact out")
        slabs = p.withColumn("slab", F.ntile(k).over(W.orderBy("proj", "id")))
    else:
        cuts = p.agg(F.percentile_approx("proj", [j / k for j in range(1, k)], 10000)).first()[0] if k > 1 else []
        slabs = p.withColumn("slab", sum(((F.col("proj") > c).cast("int") for c in cuts), F.lit(1)))
    rows = slabs.groupBy("slab").agg(F.count(F.lit(1)).alias("n"), *[F.sum(x).alias(x) for x in xs]).collect()  # k rows
    return _enough(tuple(tuple(float(r[x]) / r["n"] for x in xs) for r in sorted(rows, key=lambda r: r["slab"])), k)


def init_exact_slabs(pts: DataFrame, k: int, steps: int = 10000, buckets: int = 4096) -> Centroids:
    """The means of ``init_density_slabs(exact=True)`` at any size: where slabs end is found by counts, so no task ranks all objects.

    Ids should be unique. What is collected: a count for each step of the projection, ``buckets`` counts of ids for each
    of the k - 1 ends and round, k rows of sums.
    """
    xs = coord_names(pts)
    p = slab_projection(pts, steps).select("id", *xs, F.coalesce("proj", F.lit(1 << 62)).alias("proj"))
    steps_of = sorted((r["proj"], r["count"]) for r in p.groupBy("proj").count().collect())
    n = sum(c for _, c in steps_of)
    if n < k:
        return _enough(((),) * n, k)
    # [proj, objects of that proj up to the end, least id, greatest id] of the last object of each slab but the last
    ends: list[list[int]] = []
    before, at = 0, 0
    for j in range(1, k):
        rank = j * (n // k) + min(j, n % k)
        while before + steps_of[at][1] < rank:
            before, at = before + steps_of[at][1], at + 1
        ends.append([steps_of[at][0], rank - before, 0, 0])
    held = p.where(F.col("proj").isin(sorted({e[0] for e in ends})))
    span = {r["proj"]: (r["lo"], r["hi"]) for r in held.groupBy("proj").agg(F.min("id").alias("lo"), F.max("id").alias("hi")).collect()}  # at most k - 1 rows
    for e in ends:
        e[2:] = span[e[0]]
    while any(lo < hi for _, _, lo, hi in ends):
        widths = [-(-(hi - lo + 1) // buckets) for _, _, lo, hi in ends]
        in_range = [F.when((F.col("proj") == v) & F.col("id").between(lo, hi), F.struct(F.lit(i).alias("i"), F.expr(f"(id - {lo}) div {w}").alias("b"))) for i, ((v, _, lo, hi), w) in enumerate(zip(ends, widths, strict=True))]
        found = held.select(F.explode(F.array(*in_range)).alias("e")).where("e is not null").groupBy("e.i", "e.b").count().collect()
        for i, e in enumerate(ends):
            for b, c in sorted((r["b"], r["count"]) for r in found if r["i"] == i):
                if c >= e[1]:
                    e[2:] = e[2] + b * widths[i], min(e[3], e[2] + (b + 1) * widths[i] - 1)
                    break
                e[1] -= c
    past = [F.when((F.col("proj") > v) | ((F.col("proj") == v) & (F.col("id") > i)), 1).otherwise(0) for v, _, i, _ in ends]
    total = lambda df: df.agg(F.count(F.lit(1)), *[F.sum(x) for x in xs]).first()
    rows = {r[0]: r[1:] for r in p.groupBy(sum(past, F.lit(0)).alias("slab")).agg(F.count(F.lit(1)), *[F.sum(x) for x in xs]).collect()}  # k rows
    upto, out = [0] * (1 + len(xs)), [[0] * (1 + len(xs))]
    for j in range(k):
        upto = [a + (b or 0) for a, b in zip(upto, rows.get(j, [0] * len(upto)), strict=True)]
        out.append(upto)
    for j, (v, r, i, _) in enumerate(ends):
        # rows that share the last id: the first by their coordinates
        same = held.where((F.col("proj") == v) & (F.col("id") == i))
        whole = total(same)
        if whole[0] > r:
            part = total(same.orderBy(*xs).limit(r))
            out[j + 1] = [a - (b or 0) + (c or 0) for a, b, c in zip(out[j + 1], whole, part, strict=True)]
    sums = [[b - a for a, b in zip(x, y, strict=True)] for x, y in zip(out, out[1:], strict=False)]
    return tuple(tuple(float(v) / s[0] for v in s[1:]) for s in sums)


def slab_projection(pts: DataFrame, steps: int = 10000) -> DataFrame:
    """``pts`` with proj: the sum of the coordinates as whole steps of their range."""
    lo, hi = bounding_box(pts)
    proj = F.lit(0).cast("bigint")
    for x, a, b in zip(coord_names(pts), lo, hi, strict=True):
        at = (F.col(x) - a) * steps
        proj = proj + ((at - at % (b - a + 1)) / (b - a + 1)).cast("bigint")
    return pts.withColumn("proj", proj)


def canopies(rows, t1: float, t2: float):
    """[centre, members]: take the first object left as a centre; those within t1 are members, those within t2 leave."""
    import numpy as np

    left = np.asarray(rows, float)
    everything, out = left, []
    while len(left):
        c = left[0]
        out.append((c, int((((everything - c) ** 2).sum(1) <= t1 * t1).sum())))
        left = left[((left - c) ** 2).sum(1) > t2 * t2]
    return out


def init_canopy(pts: DataFrame, k: int, t1: float, t2: float, per_mille: int = 1000, mappers: int = 8) -> Centroids:
    """Local canopies by mapper, canopies over their centres, the k with most members of all objects.

    t1 > t2. ``per_mille`` below 1000 looks for centres only among the objects whose mixed id falls under so many thousandths. Fewer than k canopies
    are filled up from the density slabs.
    """
    if not t1 > t2 > 0:
        raise ValueError("t1 must be above t2, and t2 above 0")
    from centroid_engine.operators.assign import assign

    xs = coord_names(pts)
    sample = (pts if per_mille >= 1000 else pts.where(mix(F.col("id"), 7) % 1000 < per_mille)).withColumn("m", F.pmod("id", F.lit(mappers)))
    sample = sample.select("m", "id", *xs).repartition(mappers, "m").sortWithinPartitions("m", "id")

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pyarrow as pa

        parts = [np.stack([b.column(i).to_numpy(zero_copy_only=False) for i in (0, *range(2, 2 + len(xs)))], axis=1) for b in batches if len(b)]
        if not parts:
            return
        all_rows = np.concatenate(parts).astype(float)
        for m in np.unique(all_rows[:, 0]):
            found = canopies(all_rows[all_rows[:, 0] == m, 1:], t1, t2)
            yield pa.RecordBatch.from_arrays([pa.array([float(m)] * len(found)), *[pa.array([float(c[i]) for c, _ in found]) for i in range(len(xs))]], names=["m", *xs])

    local = sample.mapInArrow(run, "m double, " + ", ".join(f"{x} double" for x in xs)).collect()  # canopies of the sample
    centres = [c for c, _ in canopies(sorted([r[x] for x in xs] for r in local), t1, t2)] if local else []
    if not centres:
        return init_density_slabs(pts, k)
    counts = {r["cid"]: r["count"] for r in assign(pts, _tuples(centres)).groupBy("cid").count().collect()}
    best = sorted(range(len(centres)), key=lambda j: (-counts.get(j, 0), j))[:k]
    cen = _tuples([centres[j] for j in sorted(best)])
    return _enough(cen + tuple(c for c in (init_density_slabs(pts, k) if len(cen) < k else ()) if c not in cen)[: k - len(cen)], k)


def init_parallel(pts: DataFrame, k: int, rounds: int = 4, factor: int = 2, seed: int = 42) -> Centroids:
    """Oversampled seeding: each round picks objects with a chance in proportion to their squared distance, by hash.

    About rounds * factor * k candidates, weighted by the objects nearest to them, are reduced on the driver.
    """
    import numpy as np

    from centroid_engine.operators.assign import assign

    xs = coord_names(pts)
    cen = init_random(pts, 1, seed)
    for r in range(rounds):
        near = assign(pts, cen)
        total = near.agg(F.sum("dist2")).first()[0] or 0.0
        if total == 0.0:
            break
        chance = F.col("dist2") * (factor * k / total)
        rows = near.where(mix(F.col("id"), seed + r + 1) < chance * P).select(*xs).distinct().collect()  # about factor * k rows
        cen = cen + tuple(sorted(set(_tuples(rows)) - set(cen)))
    sizes = {r["cid"]: r["count"] for r in assign(pts, cen).groupBy("cid").count().collect()}
    x, w = np.array(cen), np.array([sizes.get(j, 0) for j in range(len(cen))], float)
    chosen = [int(np.argmax(w))]
    while len(chosen) < min(k, len(cen)):
        far = np.min(((x[:, None] - x[chosen][None]) ** 2).sum(2), axis=1) * w
        chosen.append(int(np.argmax(far)))
    return _enough(_tuples(x[chosen]), k)
