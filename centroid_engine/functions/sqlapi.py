"""SQL surface: a nearest-centroid function bound to a model, a local-centroid table function, a fit as a SQL script."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from centroid_engine.functions.shipping import by_value
from centroid_engine.operators.points import Centroids

by_value(__name__)


def register_nearest(spark: SparkSession, cen: Centroids, name: str = "nearest_cid") -> None:
    """``name(v ARRAY<DOUBLE>)`` in SQL: the nearest of the given centroids, inlined by the analyzer."""
    each = []
    for j, c in enumerate(cen):
        dist = " + ".join(f"(v[{i}] - {float(x)!r}D) * (v[{i}] - {float(x)!r}D)" for i, x in enumerate(c))
        each.append(f"named_struct('d', {dist}, 'c', {j})")
    best = f"least({', '.join(each)})" if len(each) > 1 else each[0]
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(v ARRAY<DOUBLE>) RETURNS INT RETURN {best}.c")


def register_local_centroids(spark: SparkSession, d: int, name: str = "local_centroids") -> None:
    """``name(TABLE t PARTITION BY mapper_id)`` in SQL: cid, n and sums of each partition, sent when it ends."""
    from pyspark.sql.functions import udtf

    class LocalCentroids:
        def __init__(self):
            self.held = {}

        def eval(self, row):
            slot = self.held.setdefault(row["cid"], [0] * (d + 1))
            slot[0] += 1
            for i in range(d):
                slot[i + 1] += row[f"x{i}"]

        def terminate(self):
            for cid, slot in sorted(self.held.items()):
                yield (cid, *slot)

    schema = "cid int, n bigint, " + ", ".join(f"s{i} bigint" for i in range(d))
    spark.udtf.register(name, udtf(LocalCentroids, returnType=schema))


def distance_udf():
    """A scalar Arrow function: squared distance of two packed vectors; for where no expression fits."""
    @F.pandas_udf("double")
    def squared(a: pd.Series, b: pd.Series) -> pd.Series:
        import numpy as np

        return pd.Series([float(((np.asarray(x, float) - np.asarray(y, float)) ** 2).sum()) for x, y in zip(a, b, strict=True)])

    return squared


def centroid_udaf():
    """A grouped Arrow aggregate: the mean of a group's coordinate. It has no partial step, so it ships all rows, as the shuffle variant does."""
    @F.pandas_udf("double")
    def centroid(x: pd.Series) -> float:
        return float(x.sum()) / len(x)

    return centroid


def script_fit(spark: SparkSession, pts: DataFrame, cen: Centroids, passes: int) -> DataFrame:
    """``passes`` passes as one SQL script: cid, n, c0, c1, ... (empty clusters drop out). The points become a temporary view."""
    d = len(cen[0])
    pts.createOrReplaceTempView("script_points")
    spark.createDataFrame([(j, 0, *map(float, c)) for j, c in enumerate(cen)], "cid int, n bigint, " + ", ".join(f"c{i} double" for i in range(d))).createOrReplaceTempView("script_start")
    cs = ", ".join(f"c{i}" for i in range(d))
    dist = " + ".join(f"(p.x{i} - z[{i}]) * (p.x{i} - z[{i}])" for i in range(d))
    step = (f"SELECT b.c AS cid, count(*) AS n, {', '.join(f'CAST(sum(x{i}) AS DOUBLE) / count(*) AS c{i}' for i in range(d))} FROM (SELECT p.*, "
            f"array_min(transform(m.l, l -> named_struct('d', {dist.replace('z[', 'l.z[')}, 'c', l.c))) AS b FROM script_points p CROSS JOIN (SELECT model AS l) m) GROUP BY b.c")  # fmt: skip
    pack = f"SELECT collect_list(named_struct('c', cid, 'z', array({cs}))) FROM"
    kind = "ARRAY<STRUCT<c: INT, z: ARRAY<DOUBLE>>>"
    return spark.sql(f"""
        BEGIN
          DECLARE step INT DEFAULT 1;
          DECLARE model {kind} DEFAULT CAST(NULL AS {kind});
          SET model = ({pack} script_start);
          WHILE step < {passes} DO
            SET model = ({pack} ({step}));
            SET step = step + 1;
          END WHILE;
          {step};
        END""")
