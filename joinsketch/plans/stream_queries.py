"""Streaming over events: windows, watermarks, joins, running sketches and grids."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from joinsketch.operators import bottomk, pairgrid
from joinsketch.sources.tables import table
from joinsketch.streaming.streams import RunningGrid, RunningSketch, each_batch, events_stream, hashes_by_window, to_table

from . import oracle as O
from .registry import query


def day():
    return F.date_format("start", "yyyy-MM-dd HH:mm").alias("start")


def counts(window, name, sql):
    def run(s, d):
        w = events_stream(s, d).groupBy(window().alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
        return to_table(w.select(F.col("w.start").alias("start"), "event_type", "n"), "complete").select(day(), "event_type", "n")

    query(name, sql)(run)


_FMT = "strftime(start, '%Y-%m-%d %H:%M') AS start"

counts(lambda: F.window("ts", "1 day"), "stream_tumbling", f"SELECT {_FMT}, event_type, n FROM (SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2)")
counts(
    lambda: F.window("ts", "2 days", "1 day"), "stream_sliding",
    f"SELECT {_FMT}, event_type, n FROM (SELECT start, event_type, count(*) AS n FROM (SELECT event_type, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS start FROM events) GROUP BY 1, 2)",
)


@query("stream_session", f"""SELECT {_FMT}, user_id, n FROM (SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(CASE WHEN gap THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g
FROM (SELECT *, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) >= INTERVAL 30 MINUTE, true) AS gap FROM events)) GROUP BY user_id, g)""")  # fmt: skip
def stream_session(s, d):
    w = events_stream(s, d).groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return to_table(w.select(F.col("w.start").alias("start"), "user_id", "n"), "complete").select(day(), "user_id", "n")


@query("stream_watermark")
def stream_watermark(s, d):
    """Append mode: a window leaves once the watermark has passed its end, late rows are dropped."""
    w = events_stream(s, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return to_table(w.select(F.col("w.start").alias("start"), "n"), "append").select(day(), "n")


@query("stream_sketch_by_day", f"""SELECT {_FMT}, h, mult FROM (SELECT *, row_number() OVER (PARTITION BY start ORDER BY h) AS r FROM
(SELECT date_trunc('day', ts) AS start, {O.hashed('user_id')} AS h, count(*) AS mult FROM events GROUP BY 1, 2)) WHERE r <= 20""")  # fmt: skip
def stream_sketch_by_day(s, d):
    rows = to_table(hashes_by_window(events_stream(s, d), "user_id", "1 day", "40 days"), "update")
    last = rows.groupBy("start", "h").agg(F.max("mult").alias("mult"))
    r = F.row_number().over(Window.partitionBy("start").orderBy("h"))
    return last.withColumn("r", r).filter("r <= 20").select(day(), "h", "mult")


@query("stream_running_sketch", f"SELECT * FROM {O.sketch('events', 'user_id', 50)}")
def stream_running_sketch(s, d):
    running = RunningSketch(s, "user_id", 50)
    each_batch(events_stream(s, d), running)
    return running.sketch.rows


@query("stream_grid", f"""WITH a AS (SELECT max(h) AS la FROM {O.sketch('events', 'user_id', 50, 'u|')}), b AS (SELECT max(h) AS lb FROM {O.sketch('events', 'event_type', 50, 't|')})
SELECT {O.hashed('user_id', 'u|')} AS ha, {O.hashed('event_type', 't|')} AS hb, count(*) AS cnt FROM events, a, b WHERE {O.hashed('user_id', 'u|')} <= la AND {O.hashed('event_type', 't|')} <= lb GROUP BY 1, 2""")  # fmt: skip
def stream_grid(s, d):
    e = table(s, d, "events")
    limits = pairgrid.limits(bottomk.build(e, "user_id", 50, salt="u|"), bottomk.build(e, "event_type", 50, salt="t|"))
    running = RunningGrid(s, "user_id", "event_type", *limits, "u|", "t|")
    each_batch(events_stream(s, d), running)
    return running.grid.rows


@query("stream_static_join", "SELECT c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1")
def stream_static_join(s, d):
    joined = events_stream(s, d).join(table(s, d, "customer"), F.col("user_id") == F.col("c_custkey"))
    return to_table(joined.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")), "complete")


@query("stream_stream_join", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def stream_stream_join(s, d):
    side = lambda p: events_stream(s, d).withWatermark("ts", "40 days").select(F.col("event_id").alias(f"{p}_id"), F.col("user_id").alias(f"{p}_user"), F.col("ts").alias(f"{p}_ts"))
    near = F.expr("b_user = a_user AND b_ts > a_ts AND b_ts <= a_ts + INTERVAL 1 HOUR")
    return to_table(side("a").join(side("b"), near).select(F.col("a_id").alias("a"), F.col("b_id").alias("b")), "append")


@query("stream_dedup", "SELECT count(*) AS n FROM (SELECT DISTINCT user_id, event_type FROM events)")
def stream_dedup(s, d):
    unique = events_stream(s, d).withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["user_id", "event_type"])
    return to_table(unique.select("user_id", "event_type"), "append").agg(F.count(F.lit(1)).alias("n"))
