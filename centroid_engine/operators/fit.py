"""Iteration: assign, update, feed the new centroids back, until they stand still."""

from __future__ import annotations

import json
import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from centroid_engine.operators import init as inits
from centroid_engine.operators import update as up
from centroid_engine.operators.assign import assign
from centroid_engine.operators.points import Centroids, as_wide, coord_names

INITS = {"first": inits.init_first, "random": inits.init_random, "density": inits.init_density, "slabs": inits.init_density_slabs, "diagonal": inits.init_diagonal, "parallel": inits.init_parallel}


@dataclass
class KMeansResult:
    centroids: Centroids
    sizes: tuple[int, ...]
    history: list[dict] = field(default_factory=list)
    iterations: int = 0
    converged: bool = False

    def to_df(self, spark: SparkSession) -> DataFrame:
        """cid, n, c0, c1, ..."""
        return spark.createDataFrame(
            [(j, int(n), *map(float, c)) for j, (c, n) in enumerate(zip(self.centroids, self.sizes, strict=True))],
            "cid int, n bigint, " + ", ".join(f"c{i} double" for i in range(len(self.centroids[0]))))


def shift(old: Centroids, new: Centroids) -> float:
    """The largest distance that a centroid has moved; infinite if their number has changed."""
    if len(old) != len(new):
        return float("inf")
    return max(sum((a - b) ** 2 for a, b in zip(x, y, strict=True)) ** 0.5 for x, y in zip(old, new, strict=True))


def has_converged(old: Centroids, new: Centroids, stop: str = "exact", tol: float = 0.0, moved: int | None = None) -> bool:
    """"exact": no centroid changed; "tolerance": none moved further than ``tol``; "members": no object changed its cluster."""
    if stop == "exact":
        return old == new
    if stop == "tolerance":
        return shift(old, new) <= tol
    if stop == "members":
        return moved == 0
    raise ValueError(stop)


def resolve_empty(old: Centroids, rows: dict[int, tuple], policy: str = "keep", pts: DataFrame | None = None) -> tuple[Centroids, tuple[int, ...]]:
    """New centroids and sizes from {cid: (n, c0, ...)}; clusters without a row attracted no object.

    "keep" the old centroid, "drop" the cluster, or "reseed" it at the objects farthest from their centroids (least id on ties).
    """
    empty = [j for j in range(len(old)) if j not in rows]
    far: list = []
    if empty and policy == "reseed":
        near = assign(pts, old)
        top = near.orderBy(F.desc("dist2"), *(["id"] if "id" in pts.columns else coord_names(pts))).limit(len(empty)).collect()
        far = [tuple(float(r[x]) for x in coord_names(pts)) for r in top]
    cen, sizes = [], []
    for j, c in enumerate(old):
        if j in rows:
            cen.append(tuple(rows[j][1:]))
            sizes.append(int(rows[j][0]))
        elif policy != "drop":
            cen.append(far.pop(0) if far else c)
            sizes.append(0)
    return tuple(cen), tuple(sizes)


def one_pass(pts: DataFrame, cen: Centroids, variant: str = "combine", merge: str = "weighted", x: int | None = None, kernel: str = "auto", wide: bool = False) -> dict[int, tuple]:
    """{cid: (n, c0, ...)} after one assignment and update; k rows come to the driver."""
    if variant == "arrow":
        table = up.centroids_of(up.combine_arrow(pts, cen))
    else:
        near = assign(pts, cen, kernel)
        if variant == "shuffle":
            table = up.centroids_of(up.update_shuffle(near, wide=wide))
        elif variant == "grouped":
            table = up.centroids_of(up.update_grouped(near))
        elif variant == "partials" or merge == "unweighted":
            parts = up.local_partials(near, x)
            table = up.merge_unweighted(parts) if merge == "unweighted" else up.centroids_of(up.merge_weighted(parts))
        elif variant == "combine":
            table = up.centroids_of(up.update_combine(near, wide))
        else:
            raise ValueError(variant)
    return {r[0]: tuple(r)[1:] for r in table.collect()}


def needs_wide_sums(pts: DataFrame) -> bool:
    """Whether a BIGINT sum of a coordinate could overflow; one pass."""
    xs = coord_names(pts)
    weight = F.sum("w") if "w" in pts.columns else F.count(F.lit(1))
    row = pts.agg(weight, *[F.max(F.abs(x)) for x in xs]).first()
    return any((row[0] or 0) * int(v or 0) >= 1 << 63 for v in row[1:])


def kmeans_fit(pts: DataFrame, k: int, variant: str = "combine", merge: str = "weighted", init="density", stop: str = "exact", tol: float = 0.0, max_iter: int = 100,
               x: int | None = None, on_empty: str = "keep", seed: int = 42, kernel: str = "auto", with_sse: bool = False, checkpoint: str | None = None, wide: bool = False) -> KMeansResult:
    """Cluster ``pts`` (id, x0, x1, ...) into k.

    ``init``: a name of INITS or given centroids. ``x``: logical mappers of the explicit partials and the unweighted merge.
    iterations counts all passes, the one that confirms that nothing changed too. Each pass reads the points again from
    ``pts``: persist them first where they fit. ``checkpoint``: a folder that each pass saves its model to; a fit that
    finds models there goes on after the last whole one. Packed points (id, v) are clustered by their elements.
    """
    pts = as_wide(pts)
    saved = last_saved(pts.sparkSession, checkpoint) if checkpoint else None
    if saved:
        init, done_before, model = saved[1].centroids, saved[0], saved[1]
        if model.converged or done_before >= max_iter:
            return model
    cen = inits.init_given(init) if not isinstance(init, str) else INITS[init](pts, k, **({"seed": seed} if init in ("random", "parallel") else {}))
    result = KMeansResult(cen, (0,) * len(cen))
    before = None
    for step in range(1 + (saved[0] if saved else 0), max_iter + 1):
        began = time.perf_counter()
        rows = one_pass(pts, cen, variant, merge, x, kernel, wide)
        new, sizes = resolve_empty(cen, rows, on_empty, pts)
        moved = None
        if stop == "members":
            now = assign(pts, cen, kernel).select("id", "cid")
            moved = -1 if before is None else now.join(before.withColumnRenamed("cid", "was"), "id").where("cid <> was").count()
            before = now
        sse = assign(pts, cen, kernel).agg(F.sum("dist2")).first()[0] if with_sse else None
        sent = sum(r[0] for r in rows.values()) if variant in ("shuffle", "grouped") else None
        result.history.append({"iter": step, "sse": sse, "shift": shift(cen, new), "moved": moved, "seconds": time.perf_counter() - began, "shuffle_rows": sent})
        done = has_converged(cen, new, stop, tol, moved)
        cen, result.centroids, result.sizes, result.iterations = new, new, sizes, step
        result.converged = done
        if checkpoint:
            save_model(pts.sparkSession, result, f"{checkpoint}/pass={step}")
        if done:
            break
    return result


def last_saved(spark: SparkSession, folder: str) -> tuple[int, KMeansResult] | None:
    """The number and the model of the last pass whose files are whole, or None."""
    jvm = spark.sparkContext._jvm
    root = jvm.org.apache.hadoop.fs.Path(folder)
    fs = root.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    if not fs.exists(root):
        return None
    names = [s.getPath().getName() for s in fs.listStatus(root)]
    passes = sorted((int(n[5:]) for n in names if n.startswith("pass=") and n[5:].isdigit()), reverse=True)
    for step in passes:
        if fs.exists(jvm.org.apache.hadoop.fs.Path(f"{folder}/pass={step}/_SUCCESS")):
            return step, load_model(spark, f"{folder}/pass={step}")[0]
    return None


def fixed_passes(pts: DataFrame, cen: Centroids, passes: int, **how) -> KMeansResult:
    """Exactly ``passes`` passes from given centroids."""
    sizes: tuple[int, ...] = (0,) * len(cen)
    for _ in range(passes):
        cen, sizes = resolve_empty(cen, one_pass(pts, cen, **how), "keep", pts)
    return KMeansResult(cen, sizes, iterations=passes)


def save_model(spark: SparkSession, result: KMeansResult, path: str, **params) -> None:
    """The centroids as parquet, k rows, each with the parameters as JSON."""
    result.to_df(spark).withColumn("params", F.lit(json.dumps(params | {"iterations": result.iterations, "converged": result.converged}, sort_keys=True))).coalesce(1).write.mode("overwrite").parquet(path)


def load_model(spark: SparkSession, path: str) -> tuple[KMeansResult, dict]:
    rows = spark.read.parquet(path).orderBy("cid").collect()  # k rows
    d = sum(1 for c in rows[0].asDict() if c[:1] == "c" and c[1:].isdigit())
    params = json.loads(rows[0]["params"])
    return KMeansResult(tuple(tuple(r[f"c{i}"] for i in range(d)) for r in rows), tuple(r["n"] for r in rows), [], params["iterations"], params["converged"]), params
