"""Queries of streams, each held against a batch over the same rows."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import fixtures as fx
from ..functions.hashing import P, mix
from ..streaming import streams as st


def _events(s, d):
    return fx.read(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def _stream(s, d, parts=2):
    e = _events(s, d)
    return st.stream_of(s, st.as_files(e, parts), e.schema)


def _tumbling(s, d):
    w = _stream(s, d).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return st.finished(w, "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def _sliding(s, d):
    w = _stream(s, d).groupBy(F.window("ts", "2 days", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    return st.finished(w, "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n")


def _session(s, d):
    w = _stream(s, d).withWatermark("ts", "1 day").groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return st.finished(w, "complete").groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("n"))


def _late(s, d):
    """Two files; the second holds one row long before the watermark, which is dropped."""
    e = _events(s, d).select("event_id", "ts", "value")
    path = st.as_files(e, 2)
    old = e.agg(F.min("ts").alias("t")).select(F.lit(-1).cast("long").alias("event_id"), (F.col("t") - F.expr("INTERVAL 30 DAYS")).alias("ts"), F.lit(0.0).alias("value"))
    old.coalesce(1).write.mode("append").parquet(path)
    w = st.stream_of(s, path, e.schema).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    return st.finished(w, "update").groupBy("window").agg(F.max("n").alias("n")).select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n")


def _dedup(s, d):
    e = _events(s, d)
    path = st.as_files(e, 2)
    e.where("event_id % 7 = 0").coalesce(1).write.mode("append").parquet(path)
    return st.finished(st.stream_of(s, path, e.schema).withWatermark("ts", "3650 days").dropDuplicatesWithinWatermark(["event_id"])).select("event_id")


def _customers(s, d):
    return fx.read(s, d, "customer").where("c_nationkey < 5").select(F.col("c_custkey").alias("user_id"), "c_nationkey")


def _static(s, d):
    out = st.filtered_probe(_stream(s, d).select("event_id", "user_id"), _customers(s, d), ["user_id"], 4096)
    return st.finished(out).select("event_id", "user_id", "c_nationkey")


def _two(s, d, how):
    e = _events(s, d)
    path = st.as_files(e, 1)
    a = st.stream_of(s, path, e.schema).where("event_id % 2 = 0").select("event_id", "user_id", "ts").withWatermark("ts", "1 day")
    b = st.stream_of(s, path, e.schema).where("event_id % 2 = 1").select(F.col("event_id").alias("other"), F.col("user_id").alias("user2"), F.col("ts").alias("ts2")).withWatermark("ts2", "1 day")
    near = (F.col("user_id") == F.col("user2")) & (F.col("ts2") >= F.col("ts")) & (F.col("ts2") <= F.col("ts") + F.expr("INTERVAL 12 HOURS"))
    out = st.finished(a.join(b, near, how).select("event_id", "other", "ts"))
    if how == "left":  # rows without a partner come out once the watermark has passed them: all of these are three days old
        out = out.where(F.col("ts") <= F.lit(e.agg(F.max("ts") - F.expr("INTERVAL 3 DAYS")).collect()[0][0]))
    return out.select("event_id", "other")


def _stateful(s, d):
    out = st.finished(st.running_totals(_stream(s, d).select("user_id", "ts", "value")), "update")
    return out.groupBy("user_id").agg(F.max("n").alias("n"))


def _foreach(s, d):
    return st.joined_batches(_stream(s, d).select("event_id", "user_id"), _customers(s, d), ["user_id"], "user_id long, event_id long, c_nationkey int")


def _spill(s, d):
    return st.spilling_batches(_stream(s, d).select("event_id", "user_id"), _customers(s, d), ["user_id"], lambda df: mix("user_id", 7) < P // 2, "user_id long, event_id long, c_nationkey int")


_DAY = "strftime(date_trunc('day', ts), '%Y-%m-%d')"
_JOIN = "SELECT event_id, user_id, c_nationkey FROM events JOIN customer ON user_id = c_custkey WHERE c_nationkey < 5"
_PAIRS = "SELECT a.event_id, b.event_id AS other FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 12 HOUR WHERE a.event_id % 2 = 0 AND b.event_id % 2 = 1"
_LEFT_PAIRS = "SELECT a.event_id, b.event_id AS other FROM events a LEFT JOIN (SELECT * FROM events WHERE event_id % 2 = 1) b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 12 HOUR WHERE a.event_id % 2 = 0 AND a.ts <= (SELECT max(ts) FROM events) - INTERVAL 3 DAY"
QUERIES = {
    "q_st_tumbling": (_tumbling, f"SELECT {_DAY} AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2"),
    "q_st_sliding": (_sliding, "SELECT strftime(day, '%Y-%m-%d') AS day, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS day FROM events) GROUP BY 1"),
    "q_st_session": (_session, "SELECT user_id, sum(fresh)::BIGINT AS sessions, count(*) AS n FROM (SELECT user_id, CASE WHEN lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w >= INTERVAL 6 HOUR THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)) GROUP BY 1"),
    "q_st_watermark_late": (_late, f"SELECT {_DAY} AS day, count(*) AS n FROM events GROUP BY 1"),
    "q_st_dedup": (_dedup, "SELECT event_id FROM events"),
    "q_st_static_join": (_static, _JOIN),
    "q_st_stream_join": (lambda s, d: _two(s, d, "inner"), _PAIRS),
    "q_st_stream_join_left": (lambda s, d: _two(s, d, "left"), _LEFT_PAIRS),
    "q_st_stateful": (_stateful, "SELECT user_id, count(*) AS n FROM events GROUP BY 1"),
    "q_st_foreach_batch": (_foreach, _JOIN),
    "q_st_looping_spill": (_spill, _JOIN),
}
