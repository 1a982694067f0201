"""Streaming queries; batch SQL of the same rows is the oracle where there is one."""

from __future__ import annotations

from pyspark.sql import functions as F

from hopfold.sources.tables import table as t
from hopfold.streaming import live

QUERIES: dict = {}
ORACLES: dict = {}


def _add(name, fn, sql=None):
    QUERIES[name] = fn
    if sql:
        ORACLES[name] = sql


def _stream(s, d):
    return live.event_stream(s, f"{d}/event[s].parquet")  # a pattern: streams take folders or patterns, not files


def _batch(s, d):
    return t(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))


_add("src_stream_files", lambda s, d: live.drain(_stream(s, d).select("event_id", "user_id"), "append"), "SELECT event_id, user_id FROM events")
_add("snk_stream", lambda s, d: live.drain(_stream(s, d).where("value > 50").select("event_id"), "append"), "SELECT event_id FROM events WHERE value > 50")
_add("st_tumbling_degree", lambda s, d: live.tumbling_degree(_stream(s, d)), "SELECT date_trunc('hour', ts) AS start, user_id, count(*) AS n FROM events GROUP BY 1, 2")
_add("st_sliding_activity", lambda s, d: live.sliding_activity(_stream(s, d)), "SELECT time_bucket(INTERVAL 30 MINUTE, ts) - k * INTERVAL 30 MINUTE AS start, event_type, count(*) AS n FROM events, range(4) z(k) GROUP BY 1, 2")
_add(
    "st_session_activity", lambda s, d: live.session_activity(_stream(s, d)),
    """SELECT min(ts) AS start, user_id, count(*) AS n FROM (SELECT user_id, ts, sum(brk) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM
(SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS brk FROM events)) GROUP BY user_id, g""",
)
_add("st_pair_edges", lambda s, d: live.pair_edges(_stream(s, d), _stream(s, d)), "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.event_type = y.event_type AND y.ts > x.ts AND y.ts <= x.ts + INTERVAL 10 MINUTE AND x.user_id <> y.user_id")
_add("st_dedup", lambda s, d: live.first_pairs(_stream(s, d)), "SELECT DISTINCT user_id, event_type FROM events")
_add("st_stateful_degree", lambda s, d: live.neighbour_sets(_stream(s, d)), "SELECT user_id, count(DISTINCT event_type) AS n_types, count(*) AS n_events FROM events GROUP BY 1")
_add("st_late", lambda s, d: live.late_rows(s, _batch(s, d)), "SELECT count(*) AS window_rows, CAST(count(*) FILTER (ts > (SELECT max(ts) FROM events) - INTERVAL 1 DAY) AS BIGINT) AS kept FROM events")


def _fold(edges):
    """One convolution-sum step of the source numbers."""
    return edges.groupBy(F.col("dst").alias("vid")).agg(F.array(F.sum("src").cast("double"), F.count("*").cast("double")).alias("x"))


def _incremental(s, d):
    from hopfold.staging import new_path

    path = new_path(s, "chunks")
    _batch(s, d).withColumn("ts", F.col("ts").cast("timestamp_ntz")).repartition(3).write.parquet(path)
    a = live.incremental_layer(s, path, _fold, 1)
    b = live.full_layer(_batch(s, d), _fold)
    return a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count("*").alias("different"))


_add("st_foreach_layer", _incremental, "SELECT CAST(0 AS BIGINT) AS different")


def _modes(s, d):
    """Rows that each output mode gives for counts by type."""
    counts = lambda: _stream(s, d).groupBy("event_type").agg(F.count("*").alias("n"))
    a = live.drain(_stream(s, d).select("event_type"), "append").agg(F.count("*").alias("n_rows")).select(F.lit("append").alias("mode"), "n_rows")
    u = live.drain(counts(), "update").agg(F.count("*").alias("n_rows")).select(F.lit("update").alias("mode"), "n_rows")
    c = live.drain(counts(), "complete", True).agg(F.count("*").alias("n_rows")).select(F.lit("complete").alias("mode"), "n_rows")
    return a.unionByName(u).unionByName(c)


_add("st_output_modes", _modes, "SELECT 'append' AS mode, count(*) AS n_rows FROM events UNION ALL SELECT 'update', count(DISTINCT event_type) FROM events UNION ALL SELECT 'complete', count(DISTINCT event_type) FROM events")
