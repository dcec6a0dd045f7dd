"""Joins of event-time data that SQL lacks a word for."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.micros import floor_to, micros


def asof(left: DataFrame, right: DataFrame, time: str, right_time: str, values: list[str], by: list[str] | None = None, direction: str = "previous") -> DataFrame:
    """Each left row with the values of the previous (or next) right row at or before (after) its time.

    A union and one window function: no row meets more than its neighbours. Without ``by`` give
    a coarse bucket instead, or all rows are ordered in one place.
    """
    by = by or []
    cols = left.columns
    l = left.select(*cols, F.col(time).alias("__t"), F.lit(1 if direction == "previous" else 0).alias("__side"), *[F.lit(None).cast(right.schema[v].dataType).alias(f"__{v}") for v in values], F.lit(None).cast("long").alias("__rt"))
    r = right.select(*[F.col(c) if c in by else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in cols], F.col(right_time).alias("__t"), F.lit(0 if direction == "previous" else 1).alias("__side"), *[F.col(v).alias(f"__{v}") for v in values], F.col(right_time).alias("__rt"))
    order = Window.partitionBy(*by).orderBy("__t", "__side")
    w = order.rowsBetween(Window.unboundedPreceding, 0) if direction == "previous" else order.rowsBetween(0, Window.unboundedFollowing)
    pick = F.last if direction == "previous" else F.first
    out = l.unionByName(r)
    out = out.withColumns({f"__p_{v}": pick(F.when(F.col("__rt").isNotNull(), F.struct(f"__{v}")), ignorenulls=True).over(w) for v in values})
    return out.where("__rt is null").select(*cols, *[F.col(f"__p_{v}")[f"__{v}"].alias(v) for v in values])


def range_join(points: DataFrame, ranges: DataFrame, at: str, start: str, end: str, bucket: int | str) -> DataFrame:
    """Points in half-open ranges: ranges are dealt to the buckets that they touch, and rows meet by bucket."""
    size = micros(bucket)
    r = ranges.withColumn("__b", F.explode(F.sequence(F.floor(F.col(start) / size), F.floor((F.col(end) - 1) / size))))
    p = points.withColumn("__b", F.floor(F.col(at) / size))
    return p.join(r, "__b").where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("__b")


def interval_join(left: DataFrame, right: DataFrame, on: list[str], left_time: str, right_time: str, within: int | str) -> DataFrame:
    """Right rows at most ``within`` after a left row with equal keys."""
    size = micros(within)
    buckets = lambda df, t: df.withColumn("__b", floor_to(F.col(t), size))
    # a right row lies in the left row's bucket or the next one
    l = left.withColumn("__b", F.explode(F.array(floor_to(F.col(left_time), size), floor_to(F.col(left_time), size) + size)))
    j = l.join(buckets(right, right_time), [*on, "__b"])
    return j.where((F.col(right_time) >= F.col(left_time)) & (F.col(right_time) <= F.col(left_time) + size)).drop("__b")


def window_join(left: DataFrame, right: DataFrame, on: list[str], how: str = "inner") -> DataFrame:
    """Joins elements of equal keys and equal windows."""
    return left.join(right, [*on, "win_start", "win_end"], how)


def stream_join(left: DataFrame, right: DataFrame, condition: Column, left_time: str, right_time: str, delay: str, how: str = "inner") -> DataFrame:
    """Two streams (timestamps), each with its watermark; the condition must bound time, so that state can go.

    An outer join tells that a row has no partner when the watermark rules one out, so its condition must name both times.
    """
    if how not in ("inner", "cross"):
        text = str(condition)
        if left_time not in text or right_time not in text:
            raise ValueError(f"a {how} join without end needs a bound between {left_time} and {right_time}")
    return left.withWatermark(left_time, delay).join(right.withWatermark(right_time, delay), condition, how)


def bucketed_rank(df: DataFrame, keys: list[str], time: str, order: list[str], bucket: int | str, out: str = "rank") -> DataFrame:
    """Rank of each row within its key, in two levels, so that a hot key is sorted by many tasks.

    Rows are counted per key and bucket of time; running sums of these few counts are the offsets
    to which ranks inside buckets are added.
    """
    size = micros(bucket)
    d = df.withColumn("__b", floor_to(F.col(time), size))
    counts = d.groupBy(*keys, "__b").agg(F.count(F.lit(1)).alias("__n"))
    before = Window.partitionBy(*keys).orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.withColumn("__o", F.coalesce(F.sum("__n").over(before), F.lit(0))).drop("__n")
    inside = d.withColumn("__r", F.row_number().over(Window.partitionBy(*keys, "__b").orderBy(time, *order)))
    cond = F.lit(True)
    for k in [*keys, "__b"]:
        offsets = offsets.withColumnRenamed(k, f"__k_{k}")
        cond = cond & F.col(k).eqNullSafe(F.col(f"__k_{k}"))
    joined = inside.join(offsets, cond)
    return joined.withColumn(out, F.col("__r") + F.col("__o")).drop("__b", "__r", "__o", *[f"__k_{k}" for k in [*keys, "__b"]])
