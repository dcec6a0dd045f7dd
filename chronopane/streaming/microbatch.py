"""Spark's own streaming windows: aligned windows and sessions with a watermark, run in micro-batches."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.micros import micros
from ..sources.sinks import BatchSink

ELEMENTS = "event_id long, user_id long, event_type string, cents long, event_time long, arrival_time long"


def stamped(stream: DataFrame) -> DataFrame:
    """Adds ``ts``, which a watermark needs as a timestamp with time zone."""
    return stream.withColumn("ts", F.timestamp_micros("event_time"))


def aligned(stream: DataFrame, keys: list[str], size: str, aggs: list[Column], delay: str, slide: str | None = None) -> DataFrame:
    """Fixed or sliding windows; ``delay`` is how long state waits for late elements."""
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    out = stamped(stream).withWatermark("ts", delay).groupBy(*keys, w.alias("w")).agg(*aggs)
    rest = [c for c in out.columns if c not in (*keys, "w")]
    return out.select(*keys, F.unix_micros("w.start").alias("win_start"), F.unix_micros("w.end").alias("win_end"), *rest)


def sessions(stream: DataFrame, keys: list[str], gap: str, aggs: list[Column], delay: str) -> DataFrame:
    """Sessions, for append mode (update mode isn't there for them); a gap shorter by a microsecond parts at equality."""
    g = micros(gap) - 1
    w = F.session_window("ts", f"{g // 1000} milliseconds {g % 1000} microseconds")
    out = stamped(stream).withWatermark("ts", delay).groupBy(*keys, w.alias("w")).agg(*aggs)
    rest = [c for c in out.columns if c not in (*keys, "w")]
    return out.select(*keys, F.unix_micros("w.start").alias("win_start"), (F.unix_micros("w.end") + 1).alias("win_end"), *rest)


def run(df: DataFrame, folder: str, mode: str) -> DataFrame:
    """Runs a stream over all that is there, into an idempotent sink, and returns what was emitted.

    A second run with the same folder goes on from its checkpoint.
    """
    spark: SparkSession = df.sparkSession
    sink = BatchSink(f"{folder}/out")
    q = df.writeStream.outputMode(mode).option("checkpointLocation", f"{folder}/checkpoint").foreachBatch(sink).trigger(availableNow=True).start()
    q.awaitTermination()
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema) + ", batch_id long"
    return sink.read(spark, schema)


def upserted(emitted: DataFrame, by: list[str]) -> DataFrame:
    """Update mode's contract: the last batch's row of each group counts."""
    rest = [c for c in emitted.columns if c not in (*by, "batch_id")]
    last = emitted.groupBy(*by).agg(F.max_by(F.struct(*rest), "batch_id").alias("__l"))
    return last.select(*by, *[F.col(f"__l.{c}").alias(c) for c in rest])
