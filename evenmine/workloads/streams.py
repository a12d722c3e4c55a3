"""Structured Streaming queries; each is drained once and held against the batch answer."""

from __future__ import annotations

from pyspark.sql import functions as F

from evenmine.streaming import controller, windows
from evenmine.workloads.mining import BASE, HALF
from evenmine.workloads.registry import all_large, mined, query

_HOUR = "epoch_us(date_trunc('hour', ts)) // 1000000"


@query("s01_tumbling", f"SELECT {_HOUR} AS hour_s, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def s01_tumbling(spark, sf_dir):
    """Item support per hour."""
    return windows.tumbling(windows.events(spark, sf_dir), spark)


@query("s02_sliding", "WITH e AS (SELECT epoch_us(date_trunc('hour', ts)) // 1000000 AS h, event_type FROM events) SELECT h - 3600 * k.k AS start_s, event_type, count(*) AS n FROM e, (VALUES (0), (1), (2), (3), (4), (5)) k(k) GROUP BY 1, 2")
def s02_sliding(spark, sf_dir):
    return windows.sliding(windows.events(spark, sf_dir), spark)


@query("s03_session", "WITH o AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events), "
       "g AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM o) SELECT user_id, epoch_us(min(ts)) AS start_us, count(*) AS n FROM g GROUP BY user_id, s")
def s03_session(spark, sf_dir):
    """Baskets as sessions of a user, closed by a gap of two hours."""
    return windows.sessions(windows.events(spark, sf_dir), spark)


@query("s04_watermark_late")
def s04_watermark_late(spark, sf_dir):
    """A first file on time, a second with rows older than the watermark: what is counted and what is dropped."""
    return windows.late(spark, sf_dir)


@query("s05_dedup", "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY 1")
def s05_dedup(spark, sf_dir):
    """Every event sent twice, counted once."""
    return windows.deduplicated(spark, sf_dir)


@query("s06_stream_static", "WITH k AS (SELECT event_type, count(*) AS n FROM events GROUP BY 1), l AS (SELECT event_type FROM k ORDER BY n DESC, event_type LIMIT 3) SELECT user_id, count(*) AS n FROM events JOIN l USING (event_type) GROUP BY 1")
def s06_stream_static(spark, sf_dir):
    """The stream joined with the largest items of the stored table."""
    return windows.enriched(spark, sf_dir)


@query("s07_stream_stream", "SELECT count(*) AS n, sum(c.event_id)::BIGINT AS clicks, sum(p.event_id)::BIGINT AS purchases FROM events c JOIN events p ON c.user_id = p.user_id AND c.event_type = 'click' AND p.event_type = 'purchase' AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR")
def s07_stream_stream(spark, sf_dir):
    """Clicks followed by a purchase of the same user within an hour."""
    return windows.interval_join(spark, sf_dir)


@query("s08_stateful", "SELECT (user_id % 4 + 1)::INTEGER AS lane, count(*) AS n, count(*) // 1000 AS version FROM events GROUP BY 1")
def s08_stateful(spark, sf_dir):
    """A counter per lane that also carries the version of its map."""
    return windows.stateful(spark, sf_dir)


@query("s09_foreach_batch", f"{mined(BASE, HALF, 2)} SELECT k, label, support FROM ({all_large(2)}) WHERE k = 2")
def s09_foreach_batch(spark, sf_dir):
    """The controller's loop: chunks of baskets arrive as files, each batch is counted under the map then in force."""
    return controller.large_pairs(spark, sf_dir)


@query("s10_restart", f"{mined(BASE, HALF, 2)} SELECT k, label, support FROM ({all_large(2)}) WHERE k = 2")
def s10_restart(spark, sf_dir):
    """Stopped after some chunks and resumed from the checkpoint: nothing is counted twice."""
    return controller.large_pairs(spark, sf_dir, stop_after=2)
