"""Time domains and progress: when the watermark passes an instant of event time.

An estimator gives ``pass_times(elements, ends)``: one row per end (``win_end``, ``pass_time``). A
threshold estimator is a step function of what has arrived. Where all ends lie on a grid (``grid``: the
grain and origin of an aligned strategy) elements are reduced to one row per cell of the grid, by
a partial aggregate, and only cells and ends are scanned in order: no element is shuffled or
sorted. Ends off any grid (sessions) also meet the elements of the bucket that they fall in, a bucket in a task.

Quantiles are found by histograms of ever finer buckets, each inside the one bucket before it that
holds the rank, and are exact in the last.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.micros import ceil_to, floor_to, micros

HOUR = 3_600_000_000


class Watermark:
    """When the watermark reaches an end. Null: never."""

    def pass_times(self, elements: DataFrame, ends: DataFrame, grid: tuple[int, int] | None = None) -> DataFrame:
        raise NotImplementedError


def _ends(ends: DataFrame) -> DataFrame:
    return ends.select("win_end").where("win_end is not null").distinct()


@dataclass(frozen=True)
class Ideal(Watermark):
    """No skew: the watermark is the clock."""

    def pass_times(self, elements, ends, grid=None):
        return _ends(ends).withColumn("pass_time", F.col("win_end"))


def threshold_pass(elements: DataFrame, ends: DataFrame, reach: Column, bucket: int = HOUR, grid: tuple[int, int] | None = None) -> DataFrame:
    """First arrival of an element whose ``reach`` is at or above an end."""
    e = elements.select(reach.alias("x"), F.col("arrival_time").alias("a")).where("x is not null")
    none = F.lit(None).cast("long")
    if grid is not None:
        # an end is the start of a cell, so the cell's elements reach it; one row per cell or end is put in order
        cells = e.groupBy(floor_to(F.col("x"), *grid).alias("x")).agg(F.min("a").alias("a"))
        rows = cells.withColumn("is_end", F.lit(0)).unionByName(_ends(ends).select(F.col("win_end").alias("x"), none.alias("a"), F.lit(1).alias("is_end")))
        down = Window.orderBy(F.col("x").desc()).rangeBetween(Window.unboundedPreceding, 0)
        return rows.withColumn("pass_time", F.min("a").over(down)).where("is_end = 1").select(F.col("x").alias("win_end"), "pass_time")
    marks = _ends(ends).withColumn("b", floor_to(F.col("win_end"), bucket))
    # one row per bucket of event time, also for those in which there are ends only
    own = e.groupBy(floor_to(F.col("x"), bucket).alias("b")).agg(F.min("a").alias("least")).unionByName(marks.select("b", none.alias("least")))
    steps = own.groupBy("b").agg(F.min("least").alias("least"))
    steps = steps.withColumn("later", F.min("least").over(Window.orderBy(F.col("b").desc()).rowsBetween(Window.unboundedPreceding, -1))).select("b", "later")
    near = e.withColumn("b", floor_to(F.col("x"), bucket)).join(marks.select("b").distinct(), "b", "left_semi").select("b", "x", "a", F.lit(0).alias("is_end"))
    rows = near.unionByName(marks.select("b", F.col("win_end").alias("x"), none.alias("a"), F.lit(1).alias("is_end")))
    inside = Window.partitionBy("b").orderBy(F.col("x").desc()).rangeBetween(Window.unboundedPreceding, 0)
    found = rows.withColumn("inside", F.min("a").over(inside)).where("is_end = 1").select("b", F.col("x").alias("win_end"), "inside")
    return found.join(steps, "b").select("win_end", F.least("inside", "later").alias("pass_time"))


@dataclass(frozen=True)
class BoundedDelay(Watermark):
    """Heuristic: the latest event time seen, less a delay."""

    delay: int | str

    def pass_times(self, elements, ends, grid=None):
        return threshold_pass(elements, ends, F.col("event_time") - micros(self.delay), grid=grid)


@dataclass(frozen=True)
class Punctuated(Watermark):
    """Markers in the stream say that all before them is in: the latest event time of a marker."""

    is_marker: Column

    def pass_times(self, elements, ends, grid=None):
        return threshold_pass(elements.where(self.is_marker), ends, F.col("event_time"), grid=grid)


@dataclass(frozen=True)
class Perfect(Watermark):
    """The source knows what is in flight: the last arrival of an element before the end."""

    def pass_times(self, elements, ends, grid=None):
        e = elements.select((-F.col("event_time") - 1).alias("event_time"), (-F.col("arrival_time")).alias("arrival_time"))
        flipped = _ends(ends).select((-F.col("win_end")).alias("win_end"))
        out = threshold_pass(e, flipped, F.col("event_time"), grid=grid and (grid[0], -grid[1]))
        return out.select((-F.col("win_end")).alias("win_end"), (-F.col("pass_time")).alias("pass_time"))


#: Widths of the buckets in which a rank is looked for, one after the other.
FINER = (HOUR, 1_000_000, 1)


def grouped_rank(e: DataFrame, by: list[str], q: float, value: str = "arrival_time") -> DataFrame:
    """The discrete ``q``-quantile of ``value`` for each group, exact: ``by`` and ``value``.

    Each round counts elements by bucket, with partial aggregates, and keeps the bucket that holds the
    rank; the next round looks at that bucket's elements only. Groups without a value are left out.
    """
    e = e.where(F.col(value).isNotNull())
    found = None
    for width in FINER:
        near = e.withColumn("__b", floor_to(F.col(value), width))
        if found is not None:
            near = near.withColumn("__wide", floor_to(F.col(value), wider)).join(found, [*by, "__wide"])
        counts = near.groupBy(*by, "__b", *([] if found is None else ["__need"])).agg(F.count(F.lit(1)).alias("__n"))
        order = Window.partitionBy(*by).orderBy("__b")
        counts = counts.withColumn("__upto", F.sum("__n").over(order))
        if found is None:
            counts = counts.withColumn("__need", F.greatest(F.ceil(F.lit(q) * F.sum("__n").over(Window.partitionBy(*by)) - 1e-9), F.lit(1)))
        hit = counts.where("__upto >= __need and __upto - __n < __need")
        found, wider = hit.select(*by, F.col("__b").alias("__wide"), (F.col("__need") - F.col("__upto") + F.col("__n")).alias("__need")), width
    return found.select(*by, F.col("__wide").alias(value))


def prefix_pass(elements: DataFrame, ends: DataFrame, q: float, bucket: int = HOUR) -> DataFrame:
    """The discrete ``q``-quantile of the arrivals of all elements before an end.

    A histogram over buckets of event time and arrival (its size follows the span of time, not the
    elements) tells the bucket of arrival; only that bucket's elements are looked at one by one.
    """
    e = elements.select("event_time", "arrival_time", floor_to(F.col("event_time"), bucket).alias("b"), floor_to(F.col("arrival_time"), bucket).alias("ab")).where("event_time is not null and arrival_time is not null")
    marks = _ends(ends).withColumn("eb", floor_to(F.col("win_end"), bucket))
    whole = marks.join(e.groupBy("b", "ab").agg(F.count("*").alias("n")), F.col("b") < F.col("eb")).select("win_end", "ab", "n")
    own = marks.join(e, F.col("b") == F.col("eb")).where("event_time < win_end").groupBy("win_end", "ab").agg(F.count("*").alias("n"))
    cells = whole.unionByName(own).groupBy("win_end", "ab").agg(F.sum("n").alias("n"))
    of_end = Window.partitionBy("win_end")
    cells = cells.withColumn("upto", F.sum("n").over(of_end.orderBy("ab"))).withColumn("need", F.greatest(F.ceil(F.lit(q) * F.sum("n").over(of_end) - 1e-9), F.lit(1)))
    at = cells.where("upto >= need and upto - n < need").select("win_end", "ab", (F.col("need") - F.col("upto") + F.col("n")).alias("rank"))
    inside = at.join(e.select("event_time", "arrival_time", "ab"), "ab").where("event_time < win_end")
    found = inside.withColumn("r", F.row_number().over(of_end.orderBy("arrival_time"))).where("r = rank").select("win_end", F.col("arrival_time").alias("pass_time"))
    return _ends(ends).join(found, "win_end", "left")


@dataclass(frozen=True)
class Percentile(Watermark):
    """Enough elements are in: the discrete ``q``-quantile of the arrivals of a window's elements (aligned windows) or, with scope ``prefix``, of all before its end."""

    q: float
    scope: str = "window"

    def pass_times(self, elements, ends, grid=None):
        if self.scope == "prefix":
            return prefix_pass(elements, ends, self.q)
        return grouped_rank(elements.where("win_end is not null").select("win_end", "arrival_time"), ["win_end"], self.q).withColumnRenamed("arrival_time", "pass_time")


@dataclass(frozen=True)
class BatchEnd(Watermark):
    """Held back until the input ends, then past everything."""

    def pass_times(self, elements, ends, grid=None):
        end = elements.agg(F.max("arrival_time").alias("pass_time"))
        return _ends(ends).crossJoin(end)  # one row


@dataclass(frozen=True)
class MicroBatchRounds(Watermark):
    """Restarts with each round and passes everything at its end, so each round re-emits what it changed."""

    period: int | str

    def pass_times(self, elements, ends, grid=None):
        return _ends(ends).withColumn("pass_time", F.lit(None).cast("long"))


@dataclass(frozen=True)
class Trace(Watermark):
    """A given step function: ``proc_time``, ``wm`` (bounded: a trace that was written down)."""

    steps: tuple[tuple[int, int], ...]

    def pass_times(self, elements, ends, grid=None):
        spark = ends.sparkSession
        s = spark.createDataFrame(list(self.steps), "proc_time long, wm long")
        return _ends(ends).join(F.broadcast(s), F.col("wm") >= F.col("win_end"), "left").groupBy("win_end").agg(F.min("proc_time").alias("pass_time"))


def skew_profile(elements: DataFrame, every: int | str) -> DataFrame:
    """Watermark (latest event time so far) and skew at the end of each interval of processing time."""
    size = micros(every)
    seen = elements.groupBy((floor_to(F.col("arrival_time"), size) + size).alias("proc_time")).agg(F.max("event_time").alias("most"), F.count(F.lit(1)).alias("arrived"))
    so_far = Window.orderBy("proc_time").rowsBetween(Window.unboundedPreceding, 0)  # one row per interval
    return seen.withColumn("wm", F.max("most").over(so_far)).select("proc_time", "arrived", "wm", (F.col("proc_time") - F.col("wm")).alias("skew"))


def mark_late(elements: DataFrame, delay: int | str, bucket: int = HOUR) -> DataFrame:
    """Adds ``is_late`` and ``lateness``: event time behind the bounded-delay watermark at arrival.

    The watermark before an element comes from earlier buckets of arrival (one row each) and from
    earlier arrivals in its own bucket.
    """
    e = elements.withColumn("__b", floor_to(F.col("arrival_time"), bucket))
    tops = e.groupBy("__b").agg(F.max("event_time").alias("__top"))
    tops = tops.withColumn("__before", F.max("__top").over(Window.orderBy("__b").rowsBetween(Window.unboundedPreceding, -1))).select("__b", "__before")
    inside = F.max("event_time").over(Window.partitionBy("__b").orderBy("arrival_time").rangeBetween(Window.unboundedPreceding, -1))
    seen = e.withColumn("__in", inside).join(tops, "__b")
    wm = F.greatest("__in", "__before") - micros(delay)
    late = F.greatest(wm - F.col("event_time"), F.lit(0))
    return seen.withColumn("lateness", F.coalesce(late, F.lit(0))).withColumn("is_late", F.col("lateness") > 0).drop("__b", "__in", "__before")


def combined(a: DataFrame, b: DataFrame, policy: str = "min") -> DataFrame:
    """Pass times over two sources: with ``min`` (the slower watermark counts) the later pass, with ``max`` the earlier."""
    j = a.withColumnRenamed("pass_time", "__p").join(b, "win_end")
    pick = F.greatest("__p", "pass_time") if policy == "min" else F.least("__p", "pass_time")
    if policy == "min":  # a source that never passes holds all back
        pick = F.when(F.col("__p").isNull() | F.col("pass_time").isNull(), F.lit(None).cast("long")).otherwise(pick)
    return j.select("win_end", pick.alias("pass_time"))


def propagated(passes: DataFrame, open_results: DataFrame) -> DataFrame:
    """Output watermark of a grouping: at most the input's, and at most the stamps of results still held.

    ``open_results``: ``event_time`` and ``fire_time`` of results; before it fires a result holds the
    output back to its own stamp. The pass of an end is so the latest firing of results stamped before it.
    """
    held = open_results.groupBy(F.col("event_time").alias("x")).agg(F.max("fire_time").alias("f"))
    none = F.lit(None).cast("long")
    rows = held.select("x", "f", none.alias("pass_time"), F.lit(0).alias("is_end")).unionByName(passes.select(F.col("win_end").alias("x"), none.alias("f"), "pass_time", F.lit(1).alias("is_end")))
    # one row per stamp or end; stamps before an end hold it back
    before = Window.orderBy("x").rangeBetween(Window.unboundedPreceding, -1)
    return rows.withColumn("__held", F.max("f").over(before)).where("is_end = 1").select(F.col("x").alias("win_end"), F.greatest("pass_time", "__held").alias("pass_time"))


def next_boundary(a: Column, period: int | str, phase: int = 0) -> Column:
    return ceil_to(a, micros(period), phase)
