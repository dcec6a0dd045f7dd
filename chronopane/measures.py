"""Cost and accuracy of emitted panes. Each measure is one aggregation over panes or elements."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .functions.micros import floor_to, micros
from .operators.windows import Strategy


def latency(panes: DataFrame, by: list[str]) -> DataFrame:
    """First and last emission of each window, from its end (before it: negative)."""
    return panes.where("sign = 1").groupBy(*by).agg((F.min("fire_time") - F.first("win_end")).alias("first_latency"), (F.max("fire_time") - F.first("win_end")).alias("final_latency"))


def latency_summary(panes: DataFrame, by: list[str]) -> DataFrame:
    """One row: mean of first and final latency in whole seconds, rounded down, over all windows."""
    per = latency(panes, by)
    mean = lambda c: F.floor(F.sum(F.floor(F.col(c) / 1_000_000)) / F.count(F.lit(1))).cast("long")
    return per.agg(F.count(F.lit(1)).alias("windows"), mean("first_latency").alias("first_seconds"), mean("final_latency").alias("final_seconds"))


def element_latency(fired: DataFrame) -> DataFrame:
    """From arrival to emission, over elements that have ``fire_time``."""
    return fired.agg(F.count("fire_time").alias("emitted"), F.count_if(F.col("fire_time").isNull()).alias("waiting"), F.sum(F.col("fire_time") - F.col("arrival_time")).alias("total_latency"), F.max(F.col("fire_time") - F.col("arrival_time")).alias("most_latency"))


def pane_counts(panes: DataFrame, by: list[str]) -> DataFrame:
    """How many windows have how many emissions, retractions included."""
    return panes.groupBy(*by).agg(F.count(F.lit(1)).alias("panes")).groupBy("panes").agg(F.count(F.lit(1)).alias("windows"))


def completeness(panes: DataFrame, by: list[str], n: str = "n") -> DataFrame:
    """Elements in the first on-time pane against all in the end, in accumulating panes."""
    per = panes.groupBy(*by).agg(F.coalesce(F.max(F.when(F.col("timing") == "ON_TIME", F.col(n))), F.lit(0)).alias("on_time"), F.max(n).alias("final"))
    return per.agg(F.sum("on_time").alias("on_time"), F.sum("final").alias("final"), F.count_if(F.expr("on_time = final")).alias("complete_windows"), F.count(F.lit(1)).alias("windows"))


def error(estimate: DataFrame, truth: DataFrame, by: list[str], value: str) -> DataFrame:
    """Absolute error of an estimate by group; a group that is missing counts as 0."""
    e, t = estimate.select(*by, F.col(value).alias("estimate")), truth.select(*by, F.col(value).alias("truth"))
    j = e.join(t, by, "full")
    j = j.withColumns({"estimate": F.coalesce("estimate", F.lit(0)), "truth": F.coalesce("truth", F.lit(0))})
    return j.withColumn("off", F.abs(F.col("estimate") - F.col("truth")))


def late(marked: DataFrame) -> DataFrame:
    """Number and lateness of late elements (``mark_late``)."""
    return marked.agg(F.count(F.lit(1)).alias("n"), F.count_if("is_late").alias("late"), F.max("lateness").alias("most"), F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY CASE WHEN is_late THEN lateness END)").cast("long").alias("median"))


def state_size(fired: DataFrame, by: list[str], period) -> DataFrame:
    """Buffered elements and accumulators at boundaries of processing time, by mode.

    Discarding buffers what waits for its pane; accumulating all that has arrived; retracting one
    value more per window that has been emitted. With a combiner a window that holds anything
    holds one accumulator. Windows are kept to the end (no garbage collection).
    """
    size = micros(period)
    up = lambda c: floor_to(F.col(c), size) + size
    moves = fired.select(up("arrival_time").alias("t"), F.lit(1).alias("arrived"), F.lit(0).alias("emitted")).unionByName(fired.where("fire_time is not null").select(up("fire_time").alias("t"), F.lit(0).alias("arrived"), F.lit(1).alias("emitted")))
    first = fired.groupBy(*by).agg(F.min("arrival_time").alias("arrival_time"), F.min("fire_time").alias("fire_time"))
    windows = first.select(up("arrival_time").alias("t"), F.lit(1).alias("opened"), F.lit(0).alias("shown")).unionByName(first.where("fire_time is not null").select(up("fire_time").alias("t"), F.lit(0).alias("opened"), F.lit(1).alias("shown")))
    a = moves.groupBy("t").agg(F.sum("arrived").alias("arrived"), F.sum("emitted").alias("emitted"))
    b = windows.groupBy("t").agg(F.sum("opened").alias("opened"), F.sum("shown").alias("shown"))
    j = a.join(b, "t", "full").na.fill(0)
    run = Window.orderBy("t").rowsBetween(Window.unboundedPreceding, 0)  # one row per boundary
    s = {c: F.sum(c).over(run) for c in ("arrived", "emitted", "opened", "shown")}
    out = j.select("t", *[v.alias(k) for k, v in s.items()])
    return out.select("t", (F.col("arrived") - F.col("emitted")).alias("discarding"), F.col("arrived").alias("accumulating"), (F.col("arrived") + F.col("shown")).alias("retracting"), F.col("opened").alias("accumulating_combined"), (F.col("opened") + F.col("shown")).alias("retracting_combined"))


def retractions(panes: DataFrame) -> DataFrame:
    return panes.groupBy("timing").agg(F.count_if(F.expr("sign = 1")).alias("emitted"), F.count_if(F.expr("sign = -1")).alias("retracted"))


def orphans(panes: DataFrame, keys: list[str], finals: DataFrame) -> DataFrame:
    """Emitted windows that no longer exist and were never taken back."""
    by = [*keys, "win_start", "win_end"]
    left = panes.groupBy(*by).agg(F.sum("sign").alias("s")).where("s > 0")
    gone = left.join(finals.select(*by).distinct(), by, "left_anti")
    return gone.agg(F.count(F.lit(1)).alias("orphans"))


def fanout(df: DataFrame, strategy: Strategy) -> DataFrame:
    """Rows before and after window assignment."""
    return df.agg(F.count(F.lit(1)).alias("before")).crossJoin(strategy.assign(df).agg(F.count(F.lit(1)).alias("after")))


def close_load(windows: DataFrame, by: list[str]) -> DataFrame:
    """Most windows that close at one instant, and at how many instants any closes."""
    per = windows.select(*by, "win_end").distinct().groupBy("win_end").agg(F.count(F.lit(1)).alias("closing"))
    return per.agg(F.max("closing").alias("peak"), F.count(F.lit(1)).alias("instants"))


def same_final(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of one result that the other lacks, both ways; none in either if the engines agree."""
    c = sorted(a.columns)
    a, b = a.select(*c), b.select(*c)
    return a.exceptAll(b).agg(F.count(F.lit(1)).alias("only_first")).crossJoin(b.exceptAll(a).agg(F.count(F.lit(1)).alias("only_second")))


def plan_shape(df: DataFrame) -> dict[str, int]:
    """Exchanges, joins and Python nodes of a physical plan."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return {k: len(re.findall(p, text)) for k, p in {"exchanges": r"\bExchange\b", "broadcasts": "BroadcastExchange", "sort_merge_joins": "SortMergeJoin", "python": "Python|MapInArrow|MapInPandas|InPandas", "windows": r"\bWindow\b"}.items()}
