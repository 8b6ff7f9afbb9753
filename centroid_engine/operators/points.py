"""Points from any table: column specs, null policy, scaling, collapsing, packing and replication."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from centroid_engine.functions.mixing import uniform

Centroids = tuple[tuple[float, ...], ...]


@dataclass(frozen=True)
class PointSpec:
    """Which columns are coordinates, and how many lattice units a coordinate's 1 has (None: plain doubles)."""

    id_col: str | None
    coord_cols: tuple[str, ...]
    units: tuple[int, ...] | None = None
    nulls: str = "drop"


def coord_names(df: DataFrame) -> list[str]:
    """x0, x1, ... in order."""
    names = sorted((c for c in df.columns if c[:1] == "x" and c[1:].isdigit()), key=lambda c: int(c[1:]))
    if not names:
        raise ValueError("no coordinate columns x0, x1, ...")
    return names


def _number(df: DataFrame, name: str) -> Column:
    """A column of any simple type as a number: booleans 0/1, dates as days, timestamps as minutes."""
    kind, c = df.schema[name].dataType, F.col(name)
    if isinstance(kind, T.BooleanType):
        return c.cast("int")
    if isinstance(kind, T.DateType):
        return F.datediff(c, F.lit("1970-01-01").cast("date"))
    if isinstance(kind, T.TimestampType | T.TimestampNTZType):
        return F.datediff(c, F.lit("1970-01-01").cast("date")) * 1440 + F.hour(c) * 60 + F.minute(c)
    if not isinstance(kind, T.NumericType):
        raise TypeError(f"{name}: {kind.simpleString()} is no coordinate; flatten, one-hot or parse it first")
    return c


def as_points(df: DataFrame, spec: PointSpec) -> DataFrame:
    """id, x0, x1, ... of ``df``. Rows with a null or NaN coordinate are dropped, or fail the job under nulls="error"."""
    cols = []
    bad = F.lit(False)
    for i, name in enumerate(spec.coord_cols):
        c = _number(df, name)
        bad = bad | c.isNull() | (F.isnan(c) if isinstance(df.schema[name].dataType, T.FractionalType) and not isinstance(df.schema[name].dataType, T.DecimalType) else F.lit(False))
        c = F.round(c * spec.units[i]).cast("bigint") if spec.units else c.cast("double")
        cols.append(c.alias(f"x{i}"))
    if spec.nulls == "error":
        df = df.where(F.when(bad, F.raise_error(F.lit("null or NaN coordinate"))).otherwise(F.lit(True)))
    else:
        df = df.where(~bad)
    return df.select(*([F.col(spec.id_col).alias("id")] if spec.id_col else []), *cols)


def null_counts(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    """kept, dropped: rows without and with a null or NaN among ``cols``."""
    bad = F.lit(False)
    for c in cols:
        bad = bad | F.col(c).isNull() | F.isnan(F.col(c).cast("double"))
    return df.agg(F.count_if(~bad).alias("kept"), F.count_if(bad).alias("dropped"))


def bounding_box(pts: DataFrame) -> tuple[list, list]:
    xs = coord_names(pts)
    row = pts.agg(*[F.min(x) for x in xs], *[F.max(x) for x in xs]).first()
    return list(row[: len(xs)]), list(row[len(xs) :])


def scale_points(pts: DataFrame, how: str = "minmax", steps: int = 1000) -> DataFrame:
    """Coordinates scaled to 0..1 ("minmax"), to mean 0 and deviation 1 ("zscore"), or to lattice steps 0..steps ("range").

    A coordinate without spread becomes 0.
    """
    xs = coord_names(pts)
    if how == "zscore":
        stats = pts.agg(*[f(x) for x in xs for f in (F.avg, F.stddev_pop)]).first()
        new = [((F.col(x) - stats[2 * i]) / stats[2 * i + 1] if stats[2 * i + 1] else F.lit(0.0)).alias(x) for i, x in enumerate(xs)]
    else:
        lo, hi = bounding_box(pts)
        new = []
        for x, a, b in zip(xs, lo, hi, strict=True):
            if how == "minmax":
                c = (F.col(x) - a).cast("double") / float(b - a) if b > a else F.lit(0.0)
            elif how == "range":
                c = F.floor((F.col(x) - a) * steps / (b - a)).cast("bigint") if b > a else F.lit(0).cast("bigint")
            else:
                raise ValueError(how)
            new.append(c.alias(x))
    return pts.select(*[c for c in pts.columns if c not in xs], *new)


def collapse(pts: DataFrame) -> DataFrame:
    """Equal points as one with weight w: exact, and small where the lattice is."""
    xs = coord_names(pts)
    weight = F.sum("w") if "w" in pts.columns else F.count(F.lit(1))
    return pts.groupBy(*xs).agg(weight.alias("w"))


def pack(pts: DataFrame) -> DataFrame:
    xs = coord_names(pts)
    return pts.select(*[c for c in pts.columns if c not in xs], F.array(*xs).alias("v"))


def unpack(pts: DataFrame, d: int) -> DataFrame:
    return pts.select(*[c for c in pts.columns if c != "v"], *[F.get("v", F.lit(i)).alias(f"x{i}") for i in range(d)])


def as_wide(pts: DataFrame) -> DataFrame:
    """Packed points with a column for each coordinate; others as they are. The width is that of the first vector (one row is read)."""
    if "v" not in pts.columns:
        return pts
    first = pts.select(F.size("v").alias("d")).limit(1).collect()
    return unpack(pts, first[0]["d"] if first else 0)


def melt_points(pts: DataFrame) -> DataFrame:
    """id, dim, x: one row for each coordinate of a packed or wide point set."""
    packed = pts if "v" in pts.columns else pack(pts)
    return packed.select("id", F.posexplode("v").alias("dim", "x"))


def widen_points(long: DataFrame, d: int) -> DataFrame:
    """The inverse of ``melt_points``."""
    return long.groupBy("id").agg(*[F.max(F.when(F.col("dim") == i, F.col("x"))).alias(f"x{i}") for i in range(d)])


def replicate(pts: DataFrame, r: int, jitter: int = 3) -> DataFrame:
    """r copies of each point, ids id*r + copy, each but the first moved by up to ``jitter`` steps; rows are made, not shuffled."""
    xs = coord_names(pts)
    copies = pts.withColumn("__c", F.explode(F.sequence(F.lit(0), F.lit(r - 1))))
    key = (F.col("id") * r + F.col("__c")).cast("bigint")
    move = [F.when(F.col("__c") == 0, F.col(x)).otherwise(F.col(x) + uniform(key, 7 + i, 2 * jitter + 1) - jitter).alias(x) for i, x in enumerate(xs)]
    return copies.select(key.alias("id"), *move, *[c for c in pts.columns if c not in ("id", *xs)])
