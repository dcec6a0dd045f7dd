"""The execution styles that the model is held against, on the same elements."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .functions import combine as c
from .functions.combine import Combiner
from .functions.micros import floor_to, micros
from .operators import refine
from .operators.clock import BatchEnd, BoundedDelay, MicroBatchRounds, Watermark, threshold_pass
from .operators.triggers import AtWatermark, Every, Repeat, default_trigger, early_late
from .operators.windows import Fixed, GlobalWindow, Sessions, Strategy
from .plans.api import windowed_panes


def classic_batch(df: DataFrame, keys: list[str], aggs: list[Combiner]) -> DataFrame:
    """Waits for all input; time plays no part."""
    return df.groupBy(*keys).agg(*[a for x in aggs for a in x.aggregates()]).select(*keys, *[x.result() for x in aggs])


def batch_on_stream(df: DataFrame, keys: list[str], aggs: list[Combiner]) -> DataFrame:
    """The same from the pane engine, whose watermark is held back until the input ends."""
    return windowed_panes(df, keys, GlobalWindow(), AtWatermark(), refine.DISCARDING, aggs, BatchEnd())


def batch_windows(df: DataFrame, keys: list[str], strategy: Strategy, aggs: list[Combiner]) -> DataFrame:
    """Windows of a batch, numbered in the order in which a simulated watermark closes them."""
    out = windowed_panes(df, keys, strategy, default_trigger(), refine.ACCUMULATING, aggs, BatchEnd())
    closes = out.select("win_end").distinct().withColumn("closes", F.row_number().over(Window.orderBy("win_end")).cast("long"))  # one row per window
    return out.join(closes, "win_end")


def micro_batch(df: DataFrame, keys: list[str], strategy: Strategy, period, aggs: list[Combiner]) -> DataFrame:
    """Rounds of processing time; each changed window is emitted anew at the end of a round."""
    return windowed_panes(df, keys, strategy, Repeat(Every(period)), refine.ACCUMULATING, aggs, MicroBatchRounds(period))


def streaming_wm(df: DataFrame, keys: list[str], strategy: Strategy, wm: Watermark, aggs: list[Combiner]) -> DataFrame:
    """A pane when the watermark passes, and one per late element."""
    return windowed_panes(df, keys, strategy, default_trigger(), refine.ACCUMULATING, aggs, wm)


def streaming_partials(df: DataFrame, keys: list[str], strategy: Strategy, period, wm: Watermark, aggs: list[Combiner]) -> DataFrame:
    """Partial panes at boundaries until the watermark passes."""
    return windowed_panes(df, keys, strategy, early_late(period), refine.ACCUMULATING, aggs, wm)


def drop_late(df: DataFrame, keys: list[str], strategy: Strategy, wm: Watermark, aggs: list[Combiner]) -> DataFrame:
    """The watermark taken for completeness: one pane per window, late elements lost."""
    return windowed_panes(df, keys, strategy, AtWatermark(), refine.DISCARDING, aggs, wm)


def lambda_view(speed: DataFrame, batch: DataFrame, keys: list[str], value: str, cutover: int) -> DataFrame:
    """Two pipelines: up to the cutover the batch layer's result replaces the speed layer's."""
    by = [*keys, "win_start"]
    done = batch.where(F.col("win_start") < cutover).select(*by, F.col(value).alias("__batch"))
    return speed.select(*by, F.col(value).alias("__speed")).join(done, by, "full").select(*by, F.coalesce("__batch", "__speed").alias(value), F.when(F.col("__batch").isNotNull(), "batch").otherwise("speed").alias("layer"))


def proc_time_only(df: DataFrame, keys: list[str], size, aggs: list[Combiner]) -> DataFrame:
    """Buckets of arrival, taken for windows of event time."""
    w = Fixed(size).assign(df, "arrival_time")
    return w.groupBy(*keys, "win_start", "win_end").agg(*[a for x in aggs for a in x.aggregates()]).select(*keys, "win_start", "win_end", *[x.result() for x in aggs])


def tuple_only(df: DataFrame, keys: list[str], n: int, aggs: list[Combiner], order: str = "event_id") -> DataFrame:
    """Groups of n by arrival, the last one incomplete."""
    r = df.withColumn("group", F.floor((F.row_number().over(Window.partitionBy(*keys).orderBy("arrival_time", order)) - 1) / n).cast("long"))
    return r.groupBy(*keys, "group").agg(*[a for x in aggs for a in x.aggregates()]).select(*keys, "group", *[x.result() for x in aggs])


def assume_ordered(df: DataFrame, keys: list[str], strategy: Strategy, aggs: list[Combiner]) -> DataFrame:
    """A window closes at the first later timestamp; what is older is lost."""
    return drop_late(df, keys, strategy, BoundedDelay(0), aggs)


def punctuated(df: DataFrame, keys: list[str], every, aggs: list[Combiner]) -> DataFrame:
    """Output at periodic markers only, of what came since the last."""
    return windowed_panes(df, keys, GlobalWindow(), Repeat(Every(every)), refine.DISCARDING, aggs)


def lossy(df: DataFrame, drop_mod: int, dup_mod: int, key: str = "event_id") -> DataFrame:
    """A fast path of weak consistency: some elements lost, some twice."""
    kept = df.where(F.col(key) % drop_mod != 0)
    return kept.unionByName(kept.where(F.col(key) % dup_mod == 0))


def repeated(df: DataFrame, dup_mod: int, key: str = "event_id") -> DataFrame:
    """All elements, some of them twice."""
    return df.unionByName(df.where(F.col(key) % dup_mod == 0))


def fixed_for_sessions(df: DataFrame, keys: list[str], size, gap) -> DataFrame:
    """Aligned windows in place of sessions: how many fixed windows each session is cut into."""
    s = Sessions(gap)
    pieces = s.islands(s.assign(df), keys).withColumn("piece", floor_to(F.col("event_time"), micros(size)))
    return pieces.groupBy(*keys, "island").agg(F.countDistinct("piece").cast("long").alias("pieces"))


def patch_late(df: DataFrame, keys: list[str], strategy: Strategy, wm: Watermark, value: str) -> DataFrame:
    """An ad-hoc patch: late elements are summed apart and added afterwards."""
    on_time = drop_late(df, keys, strategy, wm, [c.sum_(value)]).select(*keys, "win_start", "total")
    e = strategy.assign(df).join(wm.pass_times(df, strategy.assign(df)), "win_end", "left")
    late = e.where("arrival_time > pass_time").groupBy(*keys, "win_start").agg(F.sum(value).alias("total"))
    return on_time.unionByName(late).groupBy(*keys, "win_start").agg(F.sum("total").alias("total"))


def marker_watermark(df: DataFrame, is_marker: Column, ends: DataFrame) -> DataFrame:
    return threshold_pass(df.where(is_marker), ends, F.col("event_time"))
