"""Sinks for panes, each with the contract that its refinement mode needs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def partitioned(df: DataFrame, path: str, instant: str = "win_start", mode: str = "overwrite") -> None:
    """By day of the window; a rerun replaces only the days that it holds."""
    day = F.to_date(F.timestamp_micros(F.col(instant)))
    df.withColumn("day", day).write.mode(mode).option("partitionOverwriteMode", "dynamic").partitionBy("day").parquet(path)


def latest(panes: DataFrame, keys: list[str]) -> DataFrame:
    """Overwriting: the last pane of every key and window (accumulating panes)."""
    by = [*keys, "win_start", "win_end"]
    rest = [c for c in panes.columns if c not in by]
    last = panes.groupBy(*by).agg(F.max_by(F.struct(*rest), F.struct("fire_time", "pane_index")).alias("__l"))
    return last.select(*by, *[F.col(f"__l.{c}").alias(c) for c in rest])


def additive(panes: DataFrame, keys: list[str], totals: list[str]) -> DataFrame:
    """Adding up: discarding panes give the final result as their sum."""
    return panes.groupBy(*keys, "win_start", "win_end").agg(*[F.sum(c).alias(c) for c in totals])


def signed(panes: DataFrame, by: list[str], totals: list[str]) -> DataFrame:
    """Signed: retractions take away what was emitted; groups that net to nothing vanish."""
    net = panes.groupBy(*by).agg(F.sum("sign").alias("__net"), *[F.sum(F.col(c) * F.col("sign")).alias(c) for c in totals])
    return net.where("__net <> 0").drop("__net")


class BatchSink:
    """``foreachBatch`` writer that is idempotent by batch id: a repeated batch replaces itself."""

    def __init__(self, path: str):
        self.path = path

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        batch.withColumn("batch_id", F.lit(batch_id).cast("long")).write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch_id").parquet(self.path)

    def read(self, spark: SparkSession, schema: str | None = None) -> DataFrame:
        reader = spark.read
        return (reader.schema(schema) if schema else reader).parquet(self.path)


def dropped_duplicates(df: DataFrame, key: str, order: str) -> DataFrame:
    """Exactly once after at-least-once delivery: the first row of each key in order."""
    return df.withColumn("__r", F.row_number().over(Window.partitionBy(key).orderBy(order))).where("__r = 1").drop("__r")
