"""Queries of the streaming operators. Windows in complete mode equal the batch; appended ones are compared below the watermark."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.tables import read_table, shared_folder
from ..streaming import months as st
from .exploration import index
from .registry import add, rounded
from .sql import KM, sql

_DAY = "date_trunc('day', ts)"


def day(c: str = "start"):
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss").alias(c)




def _ev(spark: SparkSession, sf_dir: str) -> DataFrame:
    return st.event_stream(spark, sf_dir)


add(
    "stream_tumbling",
    lambda s, d: st.run(st.tumbling(_ev(s, d))).select(day(), "event_type", "n", rounded("total").alias("total")),
    f"SELECT strftime({_DAY}, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2",
)
add(
    "stream_sliding",
    lambda s, d: st.run(st.sliding(_ev(s, d))).select(day(), rounded("mean").alias("mean"), "n"),
    f"SELECT strftime({_DAY} - to_days(k::INT), '%Y-%m-%d %H:%M:%S') AS start, round(avg(value), 4) AS mean, count(*) AS n FROM events CROSS JOIN (SELECT unnest(range(0, 7)) AS k) GROUP BY 1",
)
add(
    "stream_session",
    lambda s, d: st.run(st.sessions(_ev(s, d))).select("user_id", day(), day("end"), "n"),
    """SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, strftime(max(ts) + INTERVAL 12 HOUR, '%Y-%m-%d %H:%M:%S') AS "end", count(*) AS n FROM (
  SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nth FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 12 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, nth""",
)
add(
    "stream_append",
    lambda s, d: st.run(st.tumbling(_ev(s, d)), "append").select(day(), "event_type", "n"),
    f"SELECT strftime({_DAY}, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY {_DAY}, event_type HAVING {_DAY} + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)",
)
add("stream_dedup", lambda s, d: st.run(st.deduplicated((ev := _ev(s, d).select("event_id", "ts", "event_type")).union(ev)), "append").groupBy("event_type").agg(F.count(F.lit(1)).alias("n")), "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY 1")
add(
    "stream_state",
    lambda s, d: st.run(st.running_state(_ev(s, d)), "update").select("user_id", "n", rounded("total").alias("total"), "longest_run"),
    """SELECT user_id, count(*) AS n, round(sum(value), 4) AS total, max(run) AS longest_run FROM (
  SELECT user_id, value, CASE WHEN below THEN row_number() OVER (PARTITION BY user_id, above, below ORDER BY ts, event_id) ELSE 0 END AS run FROM (
    SELECT *, sum(CASE WHEN below THEN 0 ELSE 1 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS above FROM (
      SELECT *, coalesce(value < avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), false) AS below FROM events))) GROUP BY 1""",
)


def _late(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Three batches out of order: each tenth event comes last, most of them later than the watermark allows. What is late is judged by
    the watermark that the batch before the last one began with."""
    folder = f"{shared_folder(spark)}/late-{uuid.uuid4().hex}"
    rows = read_table(spark, sf_dir, "events")
    for part, where in (("events-1", "event_id % 10 > 1"), ("events-2", "event_id % 10 = 1"), ("events-3", "event_id % 10 = 0")):
        rows.where(where).coalesce(1).write.mode("append").option("compression", "snappy").parquet(f"{folder}/{part}")
    return st.run(st.tumbling(st.event_stream(spark, f"{folder}/events-*", glob=False)), "append").select(day(), "event_type", "n")


add(
    "stream_late",
    _late,
    f"""WITH marks AS (SELECT max(ts) FILTER (WHERE event_id % 10 > 1) - INTERVAL 1 HOUR AS first, max(ts) - INTERVAL 1 HOUR AS last FROM events)
SELECT strftime(d, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM (SELECT *, {_DAY} AS d FROM events) CROSS JOIN marks
WHERE (event_id % 10 <> 0 OR d + INTERVAL 1 DAY > first) AND d + INTERVAL 1 DAY <= last GROUP BY 1, 2""",
)


def _static(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of locations that an index has picked for its top boxes."""
    picked = index(spark, sf_dir).where("level = 3").select(F.col("loc").alias("user_id"), "box_id").distinct()
    return st.run(st.with_static(_ev(spark, sf_dir), picked).groupBy("box_id").agg(F.count(F.lit(1)).alias("n")))


add("stream_static_join", _static, sql(f"{KM} kmd pick_farthest", "SELECT box_id, count(*) AS n FROM events JOIN (SELECT DISTINCT loc, box_id FROM pick_farthest WHERE level = 3) ON loc = user_id GROUP BY 1"))


def _pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    ev = _ev(spark, sf_dir)
    return st.run(st.pairs_within(ev.where("event_type = 'view'"), ev.where("event_type = 'click'")), "append").select(F.col("k").alias("user_id"), "left_id", "right_id")


add(
    "stream_stream_join",
    _pairs,
    "SELECT a.user_id, a.event_id AS left_id, b.event_id AS right_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 60 MINUTE WHERE a.event_type = 'view' AND b.event_type = 'click'",
)
