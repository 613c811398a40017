"""Structured Streaming over ``events``.

Every function takes a streaming (or static) frame of ``id, user_id, ts, x, y`` and gives a plan; state is
bounded by watermarks, and keyed state expires a day after its last event. ``drained`` runs a plan over
what is there and returns the sink's rows.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import geometry as g
from ..session import keep, shared_folder
from ..sources.points import _micros

SESSION_GAP, DELAY = "30 minutes", "10 minutes"


def event_points(spark: SparkSession, sf_dir: str, bounds: DataFrame | None = None, stream: bool = True) -> DataFrame:
    """``events`` as scaled points with their time; the scale is a static row, since a stream has no extremes."""
    table = spark.read.parquet(f"{sf_dir}/events.parquet")
    limits = bounds if bounds is not None else table.agg(F.min(_micros("ts")).alias("u0"), F.max(_micros("ts")).alias("u1"), F.min("value").alias("v0"), F.max("value").alias("v1"))
    rows = table
    if stream:
        # A file source reads folders: the table's own, or the one that its single file lies in.
        reader = spark.readStream.schema(table.schema)
        single = all(f.rstrip("/").endswith("/events.parquet") for f in table.inputFiles())
        rows = reader.option("pathGlobFilter", "events.parquet").parquet(sf_dir) if single else reader.parquet(f"{sf_dir}/events.parquet")
    x, y = 10_000.0 * (_micros("ts") - F.col("u0")) / (F.col("u1") - F.col("u0")), 10_000.0 * (F.col("value") - F.col("v0")) / (F.col("v1") - F.col("v0"))
    return rows.crossJoin(F.broadcast(limits)).select(F.col("event_id").alias("id"), "user_id", F.from_utc_timestamp(F.to_timestamp("ts"), F.current_timezone()).alias("ts"), x.alias("x"), y.alias("y"))


def closing(points: DataFrame, static: DataFrame, days: int = 30) -> DataFrame:
    """A stream with one row more, of id and user -1, so long after the last event that every window closes."""
    spark = points.sparkSession
    folder = f"{shared_folder(spark)}/last-event-{uuid.uuid4().hex}"
    last = static.agg((F.max("ts") + F.expr(f"INTERVAL {days} DAYS")).alias("ts"))
    place = {"id": F.lit(-1), "user_id": F.lit(-1), "ts": F.col("ts"), "x": F.lit(5000.0), "y": F.lit(2000.0)}
    last.select(*(place[f.name].cast(f.dataType).alias(f.name) for f in static.schema)).write.parquet(folder)
    return points.unionByName(spark.readStream.schema(static.schema).parquet(folder))


def drained(plan: DataFrame, mode: str = "append") -> DataFrame:
    """All rows that the plan gives for the input that is there now: written to files in append mode, else (a small aggregate) in memory."""
    spark = plan.sparkSession
    name = f"way_{uuid.uuid4().hex}"
    folder = f"{shared_folder(spark)}/{name}"
    writer = plan.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{folder}/checkpoint")
    if mode == "append":
        running = writer.format("parquet").start(f"{folder}/rows")
    else:
        running = writer.format("memory").queryName(name).start()
    try:
        running.awaitTermination()
    finally:
        running.stop()
    return spark.read.schema(plan.schema).parquet(f"{folder}/rows") if mode == "append" else spark.table(name)


def ellipse_counts(points: DataFrame, ends: tuple[float, float, float, float], length: float, window: str = "1 hour", slide: str | None = None) -> DataFrame:
    """Points inside an ellipse per tumbling (or sliding) window."""
    at = F.window("ts", window, slide) if slide else F.window("ts", window)
    inside = points.where(g.focal_sum("x", "y", *ends) <= length)
    return inside.withWatermark("ts", DELAY).groupBy(at.alias("w")).agg(F.count("*").alias("inside")).select(F.col("w.start").alias("start"), "inside")


def nearest_to_chord(points: DataFrame, ends: tuple[float, float, float, float], window: str = "1 hour", slide: str = "15 minutes") -> DataFrame:
    """The point nearest to a chord per sliding window."""
    keyed = points.withColumn("key", F.struct(g.segment_dist("x", "y", *ends).alias("distance"), "id"))
    return keyed.withWatermark("ts", DELAY).groupBy(F.window("ts", window, slide).alias("w")).agg(F.min("key").alias("m")).select(F.col("w.start").alias("start"), "m.id", "m.distance")


def session_extent(points: DataFrame) -> DataFrame:
    """Sessions per user: how many points, and the straight distance from the first to the last."""
    s = points.withWatermark("ts", DELAY).groupBy("user_id", F.session_window("ts", SESSION_GAP).alias("w"))
    ends = s.agg(F.count("*").alias("n"), F.min(F.struct("ts", "id", "x", "y")).alias("a"), F.max(F.struct("ts", "id", "x", "y")).alias("b"))
    return ends.select("user_id", F.col("w.start").alias("start"), "n", g.dist("a.x", "a.y", "b.x", "b.y").alias("extent"))


def standing_request(points: DataFrame, ends: tuple[float, float, float, float], key: str = "user_id") -> DataFrame:
    """Each user's best candidate for a chord so far; a row whenever it improves within a batch.

    The state is one (distance, id) per user and goes a day of event time after the user's last event.
    """
    rows = points.select(key, "id", "ts", g.segment_dist("x", "y", *ends).alias("distance")).withWatermark("ts", DELAY)

    def update(k: tuple, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        best = state.get if state.exists else None
        before, last = best, 0
        for b in batches:
            r = b.sort_values(["distance", "id"]).iloc[0]
            mine = (float(r["distance"]), int(r["id"]))
            best = mine if best is None or mine < tuple(best) else best
            last = max(last, int(b["ts"].max().timestamp() * 1000))
        state.update(tuple(best))
        state.setTimeoutTimestamp(max(last, state.getCurrentWatermarkMs()) + 86_400_000)
        if best != before:
            yield pd.DataFrame({key: [k[0]], "id": [best[1]], "distance": [best[0]]})

    out = T.StructType([T.StructField(key, points.schema[key].dataType), T.StructField("id", T.LongType()), T.StructField("distance", T.DoubleType())])
    kept = T.StructType([T.StructField("distance", T.DoubleType()), T.StructField("id", T.LongType())])
    return rows.groupBy(key).applyInPandasWithState(update, out, kept, "append", "EventTimeTimeout")


def followed_by(left: DataFrame, right: DataFrame, within: str = "1 hour") -> DataFrame:
    """Interval join of two streams: events of ``right`` by the same user after one of ``left``, at most so much later. Watermarks bound both sides."""
    a = left.select(F.col("user_id").alias("user_a"), F.col("id").alias("first_id"), F.col("ts").alias("ts_a")).withWatermark("ts_a", DELAY)
    b = right.select(F.col("user_id").alias("user_b"), F.col("id").alias("next_id"), F.col("ts").alias("ts_b")).withWatermark("ts_b", DELAY)
    return a.join(b, F.expr(f"user_a = user_b AND ts_b > ts_a AND ts_b <= ts_a + INTERVAL {within}")).select("first_id", "next_id")


def deduplicated(points: DataFrame) -> DataFrame:
    """Each id once, if its copies come within the watermark's delay."""
    return points.withWatermark("ts", DELAY).dropDuplicatesWithinWatermark(["id"])


def answer_requests(requests: DataFrame, answer: Callable[[DataFrame], DataFrame], sink: Callable[[DataFrame, int], None]):
    """Answer each micro-batch of a request stream against a static index; ``sink`` gets (rows, batch number)."""

    def batch(rows: DataFrame, number: int) -> None:
        if not rows.isEmpty():
            sink(answer(keep(rows)), number)

    return requests.writeStream.foreachBatch(batch).trigger(availableNow=True)


def extend_index(points: DataFrame, folder: str, cell: float = 500.0):
    """Append arriving points, tiled, and their batch's directory rows to an index on disk; a batch that is tried again overwrites itself.

    ``read_index`` takes the directory rows of all batches together, tile by tile.
    """
    from ..plans.tiles import build_tiles

    def batch(rows: DataFrame, number: int) -> None:
        index = build_tiles(rows.select("id", "x", "y"), "grid", cell=cell)
        index.points.write.mode("overwrite").parquet(f"{folder}/points/batch={number}")
        index.directory.write.mode("overwrite").parquet(f"{folder}/directory/batch={number}")

    return points.writeStream.foreachBatch(batch).trigger(availableNow=True)
