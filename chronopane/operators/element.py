"""Elements and what is done to them one by one or by key."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def as_elements(df: DataFrame, keys: list[str], values: list[str], event_time: Column | str, arrival_time: Column | str | None = None) -> DataFrame:
    """Keys, values, ``event_time`` and (if given) ``arrival_time`` in microseconds, in the global window (no bounds)."""
    col = lambda c: F.col(c) if isinstance(c, str) else c
    times = [col(event_time).cast("long").alias("event_time")]
    if arrival_time is not None:
        times.append(col(arrival_time).cast("long").alias("arrival_time"))
    none = F.lit(None).cast("long")
    return df.select(*keys, *values, *times, none.alias("win_start"), none.alias("win_end"))


def expand_elements(df: DataFrame, out: str, items: Column | None = None, fn: Callable | None = None, schema: str | None = None) -> DataFrame:
    """Each element becomes any number of elements, none included.

    ``items`` is an array expression (stays in the JVM); ``fn`` maps Arrow batches where no
    expression can say it.
    """
    if items is not None:
        return df.withColumn(out, F.explode(items))
    return df.mapInArrow(fn, schema)


def prefixes(key: Column) -> Column:
    """All prefixes of a text, shortest first; none for the empty text or null."""
    return F.when(F.length(key) > 0, F.transform(F.sequence(F.lit(1), F.length(key)), lambda i: F.substring(key, F.lit(1), i))).otherwise(F.array().cast("array<string>"))


def expand_prefixes(df: DataFrame, key: str) -> DataFrame:
    return df.withColumn(key, F.explode(prefixes(F.col(key))))


def group_values(df: DataFrame, keys: list[str], value: str, out: str = "values") -> DataFrame:
    """All values of a key, in a canonical order."""
    return df.groupBy(*keys).agg(F.sort_array(F.collect_list(value)).alias(out))


def keyed_sum(df: DataFrame, keys: list[str], value: str, out: str = "total") -> DataFrame:
    return df.groupBy(*keys).agg(F.sum(value).alias(out))


def with_event_time(df: DataFrame, new: Column, on_late: str = "mark", watermark: str | None = None) -> DataFrame:
    """Moves elements in event time. Behind the ``watermark`` column an element is late: ``mark`` it, ``drop`` it, ``allow`` it, or ``error``."""
    out = df.withColumn("event_time", new)
    if watermark is None or on_late == "allow":
        return out
    late = F.col("event_time") < F.col(watermark)
    if on_late == "mark":
        return out.withColumn("is_late", F.coalesce(late, F.lit(False)))
    if on_late == "drop":
        return out.where(~F.coalesce(late, F.lit(False)))
    return out.withColumn("event_time", F.when(F.coalesce(late, F.lit(False)), F.raise_error(F.lit("an element moved behind the watermark"))).otherwise(F.col("event_time")))


def stamp_arrival(df: DataFrame) -> DataFrame:
    """Arrival becomes event time: the watermark is perfect and nothing is late."""
    return df.withColumn("event_time", F.col("arrival_time"))


def arrival_order(keys: list[str], *more: str) -> list[str]:
    """Total order of arrival within keys."""
    return [*keys, "arrival_time", *more]
