"""Streams of facts: windows, set semantics, drift, and upkeep of a factor; the same functions serve batches."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.tensor import BinaryTensor


def event_stream(spark: SparkSession, folder: str, schema, files_per_batch: int = 1) -> DataFrame:
    """A stream of event files; the time column is cast, as watermarks need a zoned timestamp."""
    s = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(folder)
    return s.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling(ev: DataFrame, width: str = "6 hours", late: str | None = None, slide: str | None = None) -> DataFrame:
    """(start, event_type, ones): events by window and type; with ``slide`` overlapping windows, with ``late`` a watermark."""
    e = ev.withColumn("ts", F.col("ts").cast("timestamp"))
    e = e.withWatermark("ts", late) if late else e
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return e.groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("ones")).select(F.unix_seconds("w.start").alias("start"), "event_type", "ones")


def whole_seconds(ev: DataFrame) -> DataFrame:
    """The events at the nearest whole second, halves to the even one."""
    s = F.bround(F.unix_micros(F.col("ts").cast("timestamp")) / F.lit(1_000_000.0)).cast("long")
    return ev.withColumn("ts", F.timestamp_seconds(s))


def sessions(ev: DataFrame, gap: str = "2 hours", late: str | None = None) -> DataFrame:
    """(user_id, start, stop, ones): events of each user that follow each other within ``gap``."""
    e = ev.withColumn("ts", F.col("ts").cast("timestamp"))
    e = e.withWatermark("ts", late) if late else e
    return e.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("ones")).select("user_id", F.unix_seconds("w.start").alias("start"), F.unix_seconds("w.end").alias("stop"), "ones")


def distinct_cells(ev: DataFrame, late: str | None = None) -> DataFrame:
    """(user_id, event_type, day): repeated facts count once; on a stream within the watermark only."""
    e = ev.withColumn("ts", F.col("ts").cast("timestamp")).withColumn("day", F.dayofmonth("ts"))
    if late:
        return e.withWatermark("ts", late).dropDuplicatesWithinWatermark(["user_id", "event_type", "day"]).select("user_id", "event_type", "day")
    return e.select("user_id", "event_type", "day").distinct()


def co_activity(ev: DataFrame, minutes: int = 10, late: str | None = None) -> DataFrame:
    """(user_id, other, a, b): events of two users within some minutes; an interval join, on streams bounded by watermarks.

    Time is cut into slots as long as the interval, so what follows an event in time lies in its slot or the next: the join is
    one of equal types and slots, and compares no events that are further apart than two slots.
    """
    e = ev.withColumn("ts", F.col("ts").cast("timestamp"))
    left, right = e.select("user_id", "event_type", F.col("ts").alias("a")), e.select(F.col("user_id").alias("other"), F.col("event_type").alias("kind"), F.col("ts").alias("b"))
    if late:
        left, right = left.withWatermark("a", late), right.withWatermark("b", late)
    width = max(minutes, 1) * 60_000_000
    slot = lambda x: F.expr(f"(unix_micros({x}) - pmod(unix_micros({x}), {width}L)) div {width}L")
    left, right = left.withColumn("slot", F.explode(F.array(slot("a"), slot("a") + 1))), right.withColumn("slot_b", slot("b"))
    near = F.expr(f"event_type = kind AND slot = slot_b AND b >= a AND b <= a + INTERVAL {minutes} MINUTES AND user_id <> other")
    return left.join(right, near).select("user_id", "other", F.unix_seconds("a").alias("a"), F.unix_seconds("b").alias("b"))


def drift(cells: DataFrame, factors) -> DataFrame:
    """(k, ones, hits): of the cells (i, j, k) of each slice, how many the current factors cover; static factors are joined to the stream."""
    c = cells
    for m, f in zip("ijk", factors, strict=True):
        c = c.join(f.select(F.col("idx").alias(m), F.col("mask").alias(f"m{m}")), m)
    hit = (F.col("mi").bitwiseAND(F.col("mj")).bitwiseAND(F.col("mk")) != 0).cast("long")
    return c.groupBy("k").agg(F.count("*").alias("ones"), F.sum(hit).alias("hits"))


def refit_mode(t: BinaryTensor, factors, mode: int, rank: int) -> DataFrame:
    """(idx, mask, err) of one mode against the fixed others: what a micro-batch calls after it has added its cells."""
    from ..plans.factorize import update_factor

    return update_factor(t, mode, factors, rank)
