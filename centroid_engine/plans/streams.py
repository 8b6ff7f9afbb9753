"""Batch twins of the streaming windows, registered so that SQL can check the expressions that streams run."""

from __future__ import annotations

from centroid_engine.plans.registry import EVENTS2D, nearest_sql, query, values_sql
from centroid_engine.sources.tables import read_table
from centroid_engine.streaming import clusters

#: Fixed model of the scored events: cents, minutes of January 2024.
E4 = ((5000.0, 8000.0), (12000.0, 30000.0), (25000.0, 15000.0), (40000.0, 36000.0))
SCORED = f"e AS MATERIALIZED ({EVENTS2D}), c4 AS ({values_sql(E4)}), a AS MATERIALIZED ({nearest_sql('e', 'c4', 'id, x0, x1, user_id, ts', 2)})"
SECONDS = "(floor(epoch(ts))::BIGINT - 1704067200)"


def scored(spark, sf):
    return clusters.score(read_table(spark, sf, "events"), E4)


@query("stream_score_batch", sql=f"WITH {SCORED} SELECT id, cid, dist2 FROM a")
def stream_score_batch(spark, sf):
    return scored(spark, sf).select("id", "cid", "dist2")


@query("stream_tumbling_batch", sql=f"WITH {SCORED} SELECT {SECONDS} // 86400 * 1440 AS start_minute, cid, count(*) AS n FROM a GROUP BY ALL")
def stream_tumbling_batch(spark, sf):
    return clusters.window_minutes(clusters.tumbling(scored(spark, sf)), "window")


@query("stream_sliding_batch", sql=f"WITH {SCORED} SELECT ({SECONDS} // 21600 - k) * 360 AS start_minute, cid, count(*) AS n FROM a, range(4) r(k) GROUP BY ALL")
def stream_sliding_batch(spark, sf):
    return clusters.window_minutes(clusters.sliding(scored(spark, sf)), "window")


@query("stream_session_batch", sql=f"WITH {SCORED}, g AS (SELECT cid, ts, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS fresh FROM a WINDOW w AS (PARTITION BY cid ORDER BY ts)), "
       f"s AS (SELECT cid, ts, sum(fresh) OVER (PARTITION BY cid ORDER BY ts ROWS UNBOUNDED PRECEDING) AS part FROM g), "
       f"h AS (SELECT cid, part, min(ts) AS ts, count(*) AS n FROM s GROUP BY ALL) SELECT {SECONDS} // 60 AS start_minute, cid, n FROM h")  # fmt: skip
def stream_session_batch(spark, sf):
    return clusters.window_minutes(clusters.sessions(scored(spark, sf)), "session_window")
