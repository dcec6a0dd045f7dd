"""Instants and durations as whole microseconds, exact and the same in any engine."""

from __future__ import annotations

import re
from datetime import timedelta

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Microseconds by unit.
UNITS = {"microsecond": 1, "millisecond": 1_000, "second": 1_000_000, "minute": 60_000_000, "hour": 3_600_000_000, "day": 86_400_000_000, "week": 604_800_000_000}


def micros(duration: int | str | timedelta) -> int:
    """A duration: a number of microseconds, a timedelta, or text such as ``"1 hour 30 minutes"``."""
    if isinstance(duration, timedelta):
        return duration // timedelta(microseconds=1)
    if isinstance(duration, int):
        return duration
    parts = re.findall(r"(-?\d+)\s*([a-z]+?)s?\b", duration.lower())
    if not parts or any(u not in UNITS for _, u in parts):
        raise ValueError(f"not a duration: {duration!r}")
    return sum(int(n) * UNITS[u] for n, u in parts)


def instant(column: Column | str) -> Column:
    """Microseconds of a timestamp with or without time zone (the latter is read as UTC)."""
    c = F.col(column) if isinstance(column, str) else column
    return F.unix_micros(c.cast("timestamp"))


def floor_to(t: Column, size: int, origin: int | Column = 0) -> Column:
    """The last boundary at or before ``t``; right for instants before 1970 too."""
    return t - F.pmod(t - origin, F.lit(size))


def ceil_to(t: Column, size: int, origin: int | Column = 0) -> Column:
    """The first boundary at or after ``t``."""
    return t + F.pmod(origin - t, F.lit(size))
