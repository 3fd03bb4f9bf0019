"""Streaming queries, with the oracle of their batch twins."""

from __future__ import annotations

from pyspark.sql import functions as F

from quadindex.plans import oracle as o
from quadindex.plans.query_workloads import _HITS_SQL
from quadindex.plans.workloads import _TREE, TREE_DEPTH, Given, register
from quadindex.sources import model
from quadindex.streaming import points as s

_CELL = " + ".join(f"(((x // 2) // {1 << b}) % 2) * {4**b} + (((y // 2) // {1 << b}) % 2) * {2 * 4**b}" for b in range(16))
_LOCATED = f"{_TREE}, {o.points_cte()}, loc as (select point_id, ts, user_id, n.lev, n.z from (select *, {_CELL} as c from points) p join nodes n on n.z = p.c // (4 ** (16 - n.lev))::bigint where n_ids > 0)"


@register("stream_point_hits", f"with {_LOCATED} select point_id as event_id, user_id, lev, z from loc")
def stream_point_hits(spark, sf_dir):
    tree = Given(spark, sf_dir).tree()
    return s.run_available(s.located(s.event_stream(spark, sf_dir), tree, TREE_DEPTH)).select("event_id", "user_id", "lev", "z")


@register("batch_hits_by_window", f"with {_LOCATED} select time_bucket(interval '7 days', ts, timestamp '1970-01-01')::timestamp as start, lev, count(*)::bigint as n from loc group by 1, 2")
def batch_hits_by_window(spark, sf_dir):
    out = s.hits_by_window(s.event_table(spark, sf_dir), Given(spark, sf_dir).tree(), TREE_DEPTH)
    return out.select(F.col("start").cast("timestamp_ntz").alias("start"), "lev", "n")


_TUMBLING = f"with {_LOCATED} select time_bucket(interval '7 days', ts, timestamp '1970-01-01')::timestamp as start, lev, count(*)::bigint as n from loc group by 1, 2"


@register("stream_tumbling", _TUMBLING)
def stream_tumbling(spark, sf_dir):
    """Hits by tumbling event-time window, from the stream."""
    rows = s.hits_by_window(s.event_stream(spark, sf_dir), Given(spark, sf_dir).tree(), TREE_DEPTH)
    return s.run_updates(rows, ["start", "lev"]).withColumn("start", F.col("start").cast("timestamp_ntz"))


@register("stream_sliding", f"with {_LOCATED} select time_bucket(interval '1 day', ts, timestamp '1970-01-01')::timestamp - to_days(d::int) as start, lev, count(*)::bigint as n from loc, generate_series(0, 6) s(d) group by 1, 2")
def stream_sliding(spark, sf_dir):
    """Hits by windows of seven days that begin every day, from the stream."""
    rows = s.hits_by_window(s.event_stream(spark, sf_dir), Given(spark, sf_dir).tree(), TREE_DEPTH, slide="1 day")
    return s.run_updates(rows, ["start", "lev"]).withColumn("start", F.col("start").cast("timestamp_ntz"))


@register("stream_sessions", "with g as (select *, case when ts - lag(ts) over (partition by user_id order by ts) < interval '1 day' then 0 else 1 end as new from events), k as (select *, sum(new) over (partition by user_id order by ts rows unbounded preceding) as no from g) select user_id, min(ts)::timestamp as start, count(*)::bigint as n from k group by user_id, no")
def stream_sessions(spark, sf_dir):
    """Sessions of each user's events, a day apart at least, from the stream."""
    rows = s.sessions(s.event_stream(spark, sf_dir))
    return s.run_updates(rows, ["user_id", "start"], "complete").withColumn("start", F.col("start").cast("timestamp_ntz"))


@register("batch_enter_leave", f"with {o.points_cte()}, t as (select *, x between 1 and 65535 and y between 1 and 65535 as now from points), u as (select *, lag(now, 1, false) over (partition by user_id order by ts, point_id) as before from t) select user_id, point_id as event_id, ts, case when now then 'enter' else 'leave' end as change from u where now <> before")
def batch_enter_leave(spark, sf_dir):
    out = s.enter_leave_batch(s.event_table(spark, sf_dir), 1, 1, 65535, 65535)
    return out.withColumn("ts", F.col("ts").cast("timestamp_ntz"))


@register("stream_enter_leave", f"with {o.points_cte()}, t as (select *, x between 1 and 65535 and y between 1 and 65535 as now from points), u as (select *, lag(now, 1, false) over (partition by user_id order by ts, point_id) as before from t) select user_id, point_id as event_id, ts, case when now then 'enter' else 'leave' end as change from u where now <> before")
def stream_enter_leave(spark, sf_dir):
    out = s.run_available(s.enter_leave(s.event_stream(spark, sf_dir), 1, 1, 65535, 65535))
    return out.withColumn("ts", F.col("ts").cast("timestamp_ntz"))


@register("stream_dedup", "select event_id, user_id from events")
def stream_dedup(spark, sf_dir):
    """The event stream, sent twice, without repeats."""
    e = s.event_stream(spark, sf_dir)
    return s.run_available(s.once_per_event(e.unionByName(s.event_stream(spark, sf_dir)), "3650 days")).select("event_id", "user_id")


@register("stream_window_queries", _HITS_SQL)
def stream_window_queries(spark, sf_dir):
    """Orders as a stream; each micro-batch of windows is one batched query."""
    schema = spark.read.parquet(f"{sf_dir}/orders.parquet").schema
    orders = spark.readStream.schema(schema).option("recursiveFileLookup", "true").option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/orders.parquet")
    cx, cy = "(o_orderkey * 2654435761 + 777) % 65536", "(o_orderkey * 2246822519 + 999) % 65536"
    hw, hh = "1 + (o_custkey * 40503 + o_orderkey) % 2048", "1 + (o_custkey * 30011 + 3 * o_orderkey) % 2048"
    low = [F.expr(f"greatest(2 * ({c} - ({h})) + 1, 1)").alias(n) for c, h, n in ((cx, hw, "xmin"), (cy, hh, "ymin"))]
    high = [F.expr(f"least(2 * ({c} + ({h})) + 1, {model.UNITS - 1})").alias(n) for c, h, n in ((cx, hw, "xmax"), (cy, hh, "ymax"))]
    windows = orders.select(F.col("o_orderkey").alias("query_id"), *low, *high)
    return s.query_batches(windows, Given(spark, sf_dir).tree())
