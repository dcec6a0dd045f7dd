"""The same pipeline on streaming engines: its text is that of the bounded replay, its input a stream."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..functions.micros import micros
from ..operators.clock import BoundedDelay
from ..operators.refine import ACCUMULATING
from ..operators.triggers import AtWatermark, Every, InSequence, Repeat, RepeatUntil
from ..operators.windows import Fixed, Sessions, Sliding
from ..streaming import microbatch, stateful


class NotOnThisEngine(NotImplementedError):
    """The engine has no form of the pipeline; the message says which part."""


def round_or_watermark(trigger) -> str:
    """Processing time advances in rounds on a stream, so periods are rounds."""
    match trigger:
        case Repeat(part=AtWatermark()):
            return "watermark"
        case Repeat(part=Every()) | InSequence(parts=(RepeatUntil(part=Every(), until=AtWatermark()), Repeat(part=AtWatermark()))):
            return "round"
    raise NotOnThisEngine(f"trigger {trigger!r}")


def on_stream(df: DataFrame, keys, strategy, trigger, mode, aggs, watermark, allowed_lateness, value, engine) -> DataFrame:
    """The stream of panes; ``microbatch`` for update mode, ``stateful`` to be started inside ``with_rocks``."""
    if not df.isStreaming:
        raise ValueError(f"engine {engine!r} takes a stream")
    if not isinstance(watermark, BoundedDelay) or allowed_lateness is None:
        raise NotOnThisEngine("a stream takes a bounded-delay watermark and a lateness up to which state is kept")
    horizon = micros(watermark.delay) + micros(allowed_lateness)
    if engine == "stateful":
        if not {(c.name, c.of) for c in aggs} <= {("n", "count"), ("total", value)}:
            raise NotOnThisEngine("state keeps counts and sums")
        if isinstance(strategy, Fixed) and strategy.origin == 0 and strategy.aligned:
            size, merging = strategy.size, False
        elif type(strategy) is Sessions and isinstance(strategy.gap, (int, str)):
            size, merging = strategy.gap, True
        else:
            raise NotOnThisEngine(f"windows {strategy!r}")
        out = stateful.panes(df, keys, size, round_or_watermark(trigger), mode, watermark.delay, horizon, merging, value)
        return out.drop(*[n for n in ("n", "total") if n not in {c.name for c in aggs}])
    if engine == "microbatch":
        if mode != ACCUMULATING or round_or_watermark(trigger) != "round":
            raise NotOnThisEngine("rounds emit what has changed so far, accumulating")
        if not isinstance(strategy, (Fixed, Sliding)) or strategy.origin or not strategy.aligned:
            raise NotOnThisEngine(f"windows {strategy!r}")
        span = lambda x: f"{micros(x)} microseconds"
        slide = span(strategy.period) if isinstance(strategy, Sliding) else None
        out = microbatch.aligned(df, keys, span(strategy.size), [a for c in aggs for a in c.aggregates()], span(horizon), slide)
        return out.select(*keys, "win_start", "win_end", *[c.result() for c in aggs])
    raise ValueError(f"no such engine: {engine!r}")
