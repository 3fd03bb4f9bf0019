"""Streams against the static shared quadtree. Every job has a batch twin that gives the same rows."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from quadindex.functions.codes import morton_encode, shift_right
from quadindex.operators.query import range_query
from quadindex.operators.tree import Tree
from quadindex.session import shared_dir
from quadindex.sources.model import DEPTH

_EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
#: Events may come so much later than the newest one.
LATE = "30 days"


def event_stream(spark: SparkSession, sf_dir: str, name: str = "events.parquet", files_per_batch: int = 1000) -> DataFrame:
    """The events table as a stream of files, in the order they were written; ts as a timestamp for watermarks."""
    reader = spark.readStream.schema(_EVENTS).option("recursiveFileLookup", "true").option("pathGlobFilter", "*.parquet")
    rows = reader.option("maxFilesPerTrigger", str(files_per_batch)).parquet(f"{sf_dir}/{name}")
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def event_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))


def with_points(events: DataFrame) -> DataFrame:
    return events.withColumn("x", F.expr("2 * ((event_id * 2654435761 + user_id * 40503) % 65536) + 1")).withColumn("y", F.expr("2 * ((event_id * 2246822519 + user_id * 30011) % 65536) + 1"))


def run_available(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there into Parquet and reads it; state and output lie in the shared folder."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    q = stream.writeStream.format("parquet").outputMode(mode).option("path", f"{base}/out").option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out")


def run_updates(stream: DataFrame, keys: list[str], mode: str = "update") -> DataFrame:
    """Runs an aggregating stream over what is there; every batch writes the rows that changed (or, in ``complete`` mode,
    all), and the last state of each key counts."""
    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    q = stream.writeStream.foreachBatch(keep).outputMode(mode).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    rows = spark.read.parquet(f"{base}/out")
    others = [c for c in stream.columns if c not in keys]
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*others), "batch").alias("v")).select(*[F.col(c if c in keys else f"v.{c}").alias(c) for c in stream.columns])


def located(events: DataFrame, tree: Tree, depth: int) -> DataFrame:
    """(event_id, ts, user_id, lev, z) of every id-carrying node around an event: stateless stream-static join by code."""
    cell = morton_encode(F.floor(F.col("x") / 2), F.floor(F.col("y") / 2))
    up = with_points(events).select("event_id", "ts", "user_id", cell.alias("c")).withColumn("lev", F.explode(F.sequence(F.lit(0), F.lit(depth)))).withColumn("z", shift_right(F.col("c"), (F.lit(DEPTH) - F.col("lev")) * 2))
    return up.join(tree.nodes.where("n_ids > 0").select("lev", "z"), ["lev", "z"]).select("event_id", "ts", "user_id", "lev", "z")


def hits_by_window(events: DataFrame, tree: Tree, depth: int, size: str = "7 days", slide: str | None = None, late: str = LATE) -> DataFrame:
    """(start, lev, n): hits by event-time window and level, tumbling or sliding."""
    rows = located(events.withWatermark("ts", late), tree, depth)
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return rows.groupBy(w.alias("w"), "lev").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "lev", "n")


def sessions(events: DataFrame, gap: str = "1 day", late: str = LATE) -> DataFrame:
    """(user_id, start, n): sessions of a user's events."""
    w = F.session_window("ts", gap)
    return events.withWatermark("ts", late).groupBy("user_id", w.alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def once_per_event(events: DataFrame, late: str = LATE) -> DataFrame:
    """Events without repeated ids within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def enter_leave(events: DataFrame, xmin: int, ymin: int, xmax: int, ymax: int) -> DataFrame:
    """(user_id, event_id, ts, change) whenever a user's position enters or leaves a region (a box), by keyed state. Rows
    of one micro-batch are taken in time order."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        inside = bool(state.get[0]) if state.exists else False
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        now = ((rows.x >= xmin) & (rows.x <= xmax) & (rows.y >= ymin) & (rows.y <= ymax)).to_numpy()
        before = [inside, *now[:-1]]
        state.update((bool(now[-1]),))
        out = rows[["user_id", "event_id", "ts"]].assign(change=["enter" if n else "leave" for n in now])
        yield out[[a != b for a, b in zip(before, now, strict=True)]]

    rows = with_points(events).select("user_id", "event_id", "ts", "x", "y")
    return rows.groupBy("user_id").applyInPandasWithState(step, "user_id long, event_id long, ts timestamp, change string", "inside boolean", "append", "NoTimeout")


def enter_leave_batch(events: DataFrame, xmin: int, ymin: int, xmax: int, ymax: int) -> DataFrame:
    """The batch twin of enter_leave."""
    rows = with_points(events).withColumn("now", F.expr(f"x between {xmin} and {xmax} and y between {ymin} and {ymax}"))
    before = F.lag("now", 1, False).over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return rows.withColumn("before", before).where("now <> before").select("user_id", "event_id", "ts", F.when(F.col("now"), "enter").otherwise("leave").alias("change"))


def query_batches(windows: DataFrame, tree: Tree, strategy: str = "zjoin") -> DataFrame:
    """A stream of query windows answered batch by batch; gives all hits."""
    spark = windows.sparkSession
    base = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"

    def answer(batch: DataFrame, number: int) -> None:
        range_query(batch, tree, strategy).write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    q = windows.writeStream.foreachBatch(answer).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.parquet(f"{base}/out").drop("batch")
