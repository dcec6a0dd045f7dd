"""One entry point: what, where, when and how of a pipeline, run as a relational replay.

The pipeline is a logical plan only; nothing runs, and nothing is collected, until the caller
writes or reads the result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.combine import Combiner
from ..functions.micros import micros
from ..operators import refine
from ..operators.clock import BatchEnd, MicroBatchRounds, Watermark, grouped_rank
from ..operators.machines import Machine, is_column, plain, with_machine
from ..operators.triggers import AfterCount, AllOf, AnyOf, AtWatermark, Automaton, Every, InSequence, Repeat, RepeatUntil, Trigger, with_automaton, with_fire
from ..operators.windows import GlobalWindow, Sessions, Strategy
from .engines import on_stream
from .islands import session_panes


class NeverFires(ValueError):
    """The pipeline would never emit anything on input without end."""


def validate_unbounded(unbounded: bool, strategy: Strategy, trigger: Trigger | Automaton) -> None:
    """Grouping over all time without end needs a trigger other than the watermark's."""
    if unbounded and isinstance(strategy, GlobalWindow) and waits_for_watermark(trigger):
        raise NeverFires("the watermark never passes the end of the global window on unbounded input")


def waits_for_watermark(trigger) -> bool:
    """Whether nothing is emitted before the watermark passes the window's end."""
    match trigger:
        case AtWatermark():
            return True
        case Repeat(part=part):
            return waits_for_watermark(part)
        case RepeatUntil(part=part, until=until):
            return waits_for_watermark(part) and waits_for_watermark(until)
        case AnyOf(parts=parts):
            return all(map(waits_for_watermark, parts))
        case AllOf(parts=parts):
            return any(map(waits_for_watermark, parts))
        case InSequence(parts=parts):
            return waits_for_watermark(parts[0])
    return False


def validate_deterministic(expressions: list[Column]) -> None:
    """A retraction must equal what was emitted, so a replay that recomputes it may not draw random values."""
    for e in expressions:
        text = str(e).lower()
        if any(f in text for f in ("rand(", "randn(", "uuid(", "current_timestamp(", "monotonically_increasing_id(")):
            raise ValueError(f"not deterministic: {e}")


def with_pass(df: DataFrame, elements: DataFrame, strategy: Strategy, watermark: Watermark | None) -> DataFrame:
    """Adds ``pass_time`` of each window; the table of passes has one row per distinct end."""
    none = F.lit(None).cast("long")
    if watermark is None or isinstance(watermark, MicroBatchRounds):
        return df.withColumn("pass_time", none)
    if isinstance(strategy, GlobalWindow):
        if not isinstance(watermark, BatchEnd):
            return df.withColumn("pass_time", none)
        return df.crossJoin(F.broadcast(elements.agg(F.max("arrival_time").alias("pass_time"))))  # one row
    grid = (strategy.grain, strategy.origin) if strategy.aligned and strategy.grain > 1 else None
    return df.join(watermark.pass_times(df if getattr(watermark, "scope", None) == "window" else elements, df, grid), "win_end", "left")


def windowed_panes(
    df: DataFrame,
    keys: list[str],
    strategy: Strategy,
    trigger: Trigger | Automaton,
    mode: str,
    aggs: list[Combiner],
    watermark: Watermark | None = None,
    allowed_lateness: int | str | None = None,
    order: tuple[str, ...] = ("event_id",),
    value: str = "cents",
    unbounded: bool = False,
    engine: str = "bounded",
) -> DataFrame:
    """All panes that the pipeline emits.

    ``df`` has the keys, values, ``event_time`` and ``arrival_time``. Out come keys, ``win_start``,
    ``win_end``, ``fire_time``, ``pane_index``, ``timing``, ``sign``, ``seq``, the results, and
    ``event_time``, the stamp of the result (the window's end). ``order`` breaks ties of arrival.
    Elements that arrive after the watermark has passed their window's end by ``allowed_lateness``
    are dropped, as their window's state would be gone.

    ``engine``: ``bounded`` replays a finite input by its arrival times. ``microbatch`` and ``stateful`` take a
    stream and give one, on Spark's own streaming aggregates or on state and timers; there the
    rounds of the stream are processing time, so panes carry no ``fire_time``.
    """
    validate_unbounded(unbounded or df.isStreaming, strategy, trigger)
    if engine != "bounded":
        return on_stream(df, keys, strategy, trigger, mode, aggs, watermark, allowed_lateness, value, engine)
    if strategy.merging:
        return merging_panes(df, keys, strategy, trigger, mode, aggs, watermark, allowed_lateness, order, value)
    by = [*keys, "win_start", "win_end"]
    e = with_pass(strategy.assign(df), df, strategy, watermark)
    if allowed_lateness is not None and watermark is not None:
        late = micros(allowed_lateness)
        gone = watermark.pass_times(df, e.select((F.col("win_end") + late).alias("win_end")), (strategy.grain, strategy.origin + late) if strategy.aligned and strategy.grain > 1 else None).select((F.col("win_end") - late).alias("win_end"), F.col("pass_time").alias("__gone"))
        e = e.join(gone, "win_end", "left").where(F.col("__gone").isNull() | (F.col("arrival_time") <= F.col("__gone"))).drop("__gone")
    arrival = ["arrival_time", *order]
    if isinstance(trigger, Automaton):
        fired = with_automaton(e, trigger, by, arrival)
    elif isinstance(trigger, Machine) or not is_column(trigger):
        fired = with_machine(e, trigger, by, arrival)
    else:
        fired = with_fire(e, trigger, by, arrival, F.col("pass_time"))
    panes = fired.where("fire_time is not null").groupBy(*by, "fire_time", "pass_time").agg(*[a for c in aggs for a in c.aggregates()])
    return refine.apply_mode(panes, by, aggs, mode).withColumn("event_time", F.col("win_end"))


def merging_panes(df, keys, strategy, trigger, mode, aggs, watermark, allowed_lateness, order, value) -> DataFrame:
    """Panes of sessions.

    An element is dropped for lateness when the watermark had passed the end of its own window, before
    any merging, by ``allowed_lateness`` when it arrived.
    """
    if type(strategy) is not Sessions:
        raise NotImplementedError(f"{type(strategy).__name__} can't be replayed: an element that arrives late may split what was one window; group with its final windows (group_windows)")
    if isinstance(trigger, (Automaton, Machine)) or not plain(trigger) or watermark is None:
        raise NotImplementedError("sessions take a watermark and triggers that are a function of arrival, window and watermark; counts and automata have no state for windows that merge")
    seen = df
    if allowed_lateness is not None:
        late = strategy.gap_column() + F.lit(micros(allowed_lateness))
        marked = df.withColumn("__end", F.col("event_time") + late)
        gone = watermark.pass_times(df, marked.select(F.col("__end").alias("win_end"))).select(F.col("win_end").alias("__end"), F.col("pass_time").alias("__gone"))
        df = marked.join(gone, "__end", "left").where(F.col("__gone").isNull() | (F.col("arrival_time") <= F.col("__gone"))).drop("__end", "__gone")
    simple = {("n", "count"), ("total", value)}
    wanted = {(c.name, c.of) for c in aggs}
    if wanted <= simple:
        out = session_panes(df, keys, strategy.gap, trigger, mode, watermark, value, order[0], seen=seen)
        return out.drop(*[n for n, _ in simple - wanted])
    return session_panes(df, keys, strategy.gap, trigger, mode, watermark, value, order[0], aggs=aggs, seen=seen)


def early_stop(df: DataFrame, q: float) -> int | None:
    """The arrival at which a share ``q`` of all (bounded) input has been seen, exact: one number."""
    found = grouped_rank(df.select(F.lit(0).alias("all"), "arrival_time"), ["all"], q).first()
    return found and found["arrival_time"]


def tuple_window(n: int) -> tuple[Strategy, Trigger, str]:
    """Windows of ``n`` elements in order of arrival: strategy, trigger and mode for ``windowed_panes``."""
    return GlobalWindow(), Repeat(AfterCount(n)), refine.DISCARDING


def proc_time_window(period: int | str) -> tuple[Strategy, Trigger, str]:
    """Windows of processing time: what arrived between two boundaries."""
    return GlobalWindow(), Repeat(Every(period)), refine.DISCARDING
