"""Window strategies: assignment of windows to elements, and merging of windows of a key.

All are per key in the model; aligned ones (the same windows for all keys) are assigned by plain
arithmetic and need no merging. Window bounds are microseconds, half-open.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.combine import Combiner
from ..functions.micros import floor_to, micros


class Strategy:
    """``assign`` adds ``win_start`` and ``win_end``; ``merged`` coalesces them per key."""

    aligned = True
    merging = False

    def assign(self, df: DataFrame, time: str = "event_time") -> DataFrame:
        raise NotImplementedError

    def merged(self, df: DataFrame, keys: list[str]) -> DataFrame:
        return df

    #: All window ends are multiples of this, counted from ``origin``.
    grain = 1
    origin = 0


@dataclass(frozen=True)
class GlobalWindow(Strategy):
    """One window over all time, with null bounds."""

    def assign(self, df, time="event_time"):
        none = F.lit(None).cast("long")
        return df.withColumns({"win_start": none, "win_end": none})


@dataclass(frozen=True)
class Fixed(Strategy):
    """Windows of one size; ``phase_by_key`` shifts each key's windows so that they don't all close at once."""

    size: int | str
    origin: int = 0
    phase_by_key: str | None = None

    @property
    def aligned(self):
        return self.phase_by_key is None

    @property
    def grain(self):
        return micros(self.size)

    def phase(self) -> Column:
        """A whole second below the size, fixed by an integer key."""
        return F.pmod(F.col(self.phase_by_key) * 7919, F.lit(max(1, self.grain // 1_000_000))) * 1_000_000

    def assign(self, df, time="event_time"):
        start = floor_to(F.col(time), self.grain, self.phase() if self.phase_by_key else self.origin)
        return df.withColumn("win_start", start).withColumn("win_end", F.col("win_start") + self.grain)


@dataclass(frozen=True)
class Sliding(Strategy):
    """Each element is in about size / period windows: overlapping, adjoining, or (period above size) sometimes in none."""

    size: int | str
    period: int | str
    origin: int = 0

    @property
    def grain(self):
        return math.gcd(micros(self.size), micros(self.period))

    def starts(self, t: Column) -> Column:
        size, period = micros(self.size), micros(self.period)
        last = floor_to(t, period, self.origin)
        n = -(-size // period)
        all_ = F.array(*[last - i * period for i in range(n)]) if n <= 16 else F.transform(F.sequence(F.lit(0), F.lit(n - 1)), lambda i: last - i.cast("long") * period)
        return F.filter(all_, lambda s: s + size > t)

    def assign(self, df, time="event_time"):
        return df.withColumn("win_start", F.explode(self.starts(F.col(time)))).withColumn("win_end", F.col("win_start") + micros(self.size))

    def aggregate(self, df: DataFrame, keys: list[str], aggs: list[Combiner], time: str = "event_time") -> DataFrame:
        """Aggregates small panes first and lets those slide, so that fan-out meets a few partials, not all elements."""
        small = Fixed(self.grain, self.origin).assign(df, time).groupBy(*keys, F.col("win_start").alias("__pane")).agg(*[a for c in aggs for a in c.aggregates()])
        wide = self.assign(small, "__pane")
        merged = wide.groupBy(*keys, "win_start", "win_end").agg(*[m.alias(f"{c.name}__{p}") for c in aggs for p, m in c.merged().items()])
        return merged.select(*keys, "win_start", "win_end", *[c.result() for c in aggs])


@dataclass(frozen=True)
class Calendar(Strategy):
    """Days, hours, weeks or months of UTC."""

    unit: str = "day"

    @property
    def grain(self):
        return micros(f"1 {self.unit}") if self.unit in ("hour", "day") else micros("1 day")

    def assign(self, df, time="event_time"):
        start = F.date_trunc(self.unit, F.timestamp_micros(F.col(time)))
        end = F.add_months(start, 1).cast("timestamp") if self.unit == "month" else start + F.expr(f"INTERVAL 1 {self.unit}")
        return df.withColumn("win_start", F.unix_micros(start)).withColumn("win_end", F.unix_micros(end))


@dataclass(frozen=True)
class Sessions(Strategy):
    """Bursts of a key's activity: windows [t, t + gap) that overlap become one. At exactly the gap a new session begins.

    ``gap`` may be a column of microseconds, for a gap of each element's own.
    """

    gap: int | str | Column
    aligned = False
    merging = True

    def gap_column(self) -> Column:
        return self.gap if isinstance(self.gap, Column) else F.lit(micros(self.gap))

    def assign(self, df, time="event_time"):
        return df.withColumn("win_start", F.col(time)).withColumn("win_end", F.col(time) + self.gap_column())

    def islands(self, df: DataFrame, keys: list[str]) -> DataFrame:
        """Adds ``island``, the number of the merged window within the key. Needs assigned windows."""
        before = Window.partitionBy(*keys).orderBy("win_start").rowsBetween(Window.unboundedPreceding, -1)
        upto = Window.partitionBy(*keys).orderBy("win_start").rowsBetween(Window.unboundedPreceding, 0)
        new = F.coalesce((F.col("win_start") >= F.max("win_end").over(before)).cast("long"), F.lit(1))
        return df.withColumn("__new", new).withColumn("island", F.sum("__new").over(upto)).drop("__new")

    def merged(self, df, keys):
        whole = Window.partitionBy(*keys, "island")
        return self.islands(df, keys).withColumns({"__s": F.min("win_start").over(whole), "__e": F.max("win_end").over(whole)}).withColumns({"win_start": F.col("__s"), "win_end": F.col("__e")}).drop("__s", "__e", "island")

    def aggregate(self, df: DataFrame, keys: list[str], aggs: list[Combiner], time: str = "event_time", bucket: int | str = "1 day") -> DataFrame:
        """Sessions with aggregates in two levels: within buckets of time, then across their edges.

        No task sees all elements of a hot key, only those of one bucket, and then its partial sessions.
        """
        assigned = self.assign(df, time).withColumn("__b", floor_to(F.col(time), micros(bucket)))
        local = self.islands(assigned, [*keys, "__b"]).groupBy(*keys, "__b", "island").agg(F.min("win_start").alias("win_start"), F.max("win_end").alias("win_end"), *[a for c in aggs for a in c.aggregates()])
        whole = self.islands(local.drop("__b", "island"), keys).groupBy(*keys, "island").agg(F.min("win_start").alias("win_start"), F.max("win_end").alias("win_end"), *[m.alias(f"{c.name}__{p}") for c in aggs for p, m in c.merged().items()])
        return whole.select(*keys, "win_start", "win_end", *[c.result() for c in aggs])

    def native(self, df: DataFrame, keys: list[str], aggs: list[Column], time: str = "event_time") -> DataFrame:
        """Spark's own session windows, which join at exactly the gap: a gap shorter by a microsecond keeps them apart."""
        gap = micros(self.gap) - 1
        w = F.session_window(F.timestamp_micros(F.col(time)), f"{gap // 1000} milliseconds {gap % 1000} microseconds")
        out = df.groupBy(*keys, w.alias("w")).agg(*aggs)
        rest = [c for c in out.columns if c not in (*keys, "w")]
        return out.select(*keys, F.unix_micros("w.start").alias("win_start"), (F.unix_micros("w.end") + 1).alias("win_end"), *rest)


@dataclass(frozen=True)
class SessionsUntil(Sessions):
    """Data-driven strategy: sessions that also end with an element for which ``ends`` holds."""

    ends: Column | None = None

    def islands(self, df, keys):
        order = Window.partitionBy(*keys).orderBy("win_start")
        before = order.rowsBetween(Window.unboundedPreceding, -1)
        closed = F.coalesce(F.lag(self.ends).over(order), F.lit(False))
        new = F.coalesce(((F.col("win_start") >= F.max("win_end").over(before)) | closed).cast("long"), F.lit(1))
        return df.withColumn("__new", new).withColumn("island", F.sum("__new").over(order.rowsBetween(Window.unboundedPreceding, 0))).drop("__new")


def sliding_tuples(df: DataFrame, keys: list[str], n: int, by: str, aggs: dict[str, Column], step: int = 1) -> DataFrame:
    """Aggregates of the last ``n`` elements at every ``step``-th element of a key."""
    order = Window.partitionBy(*keys).orderBy(by)
    out = df.withColumns({"ordinal": F.row_number().over(order).cast("long"), **{k: a.over(order.rowsBetween(1 - n, 0)) for k, a in aggs.items()}})
    return out.where(F.col("ordinal") % step == 0)


def group_windows(df: DataFrame, keys: list[str], strategy: Strategy, aggs: list[Column], restamp_as: str = "window_end") -> DataFrame:
    """Grouping by key and window: assign, group, coalesce, regroup, and give results a time."""
    merged = strategy.merged(strategy.assign(df), keys)
    out = merged.groupBy(*keys, "win_start", "win_end").agg(*aggs, F.min("event_time").alias("__first"), F.max("event_time").alias("__last"))
    return restamp(out, restamp_as)


def restamp(df: DataFrame, how: str = "window_end") -> DataFrame:
    """Event time of a result: the window's end, or its earliest or latest element; never before its first element."""
    stamp = {"window_end": F.col("win_end"), "earliest": F.col("__first"), "latest": F.col("__last")}[how]
    return df.withColumn("event_time", stamp).drop("__first", "__last")


def prune_to_windows(df: DataFrame, start: int, end: int, size: int | str, time: Column | str = "event_time") -> DataFrame:
    """Elements that can be in windows meeting [start, end): a plain range, which reaches the scan."""
    c = F.col(time) if isinstance(time, str) else time
    return df.where((c >= start - micros(size)) & (c < end + micros(size)))
