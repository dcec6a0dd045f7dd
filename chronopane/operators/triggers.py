"""Triggers: at which processing-time instant an element's window is emitted.

Most triggers are a pure function from an element's arrival and its window to the instant of the
pane that it is part of; they compile to a column, and panes are then one grouping. Triggers with
memory compile to an automaton that is run over the elements of a key and window in order of
arrival, streaming through sorted partitions, so memory doesn't grow with a key.

Null means never. A trigger that doesn't repeat fires once and is finished: later elements of its
window are never emitted.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.micros import ceil_to, micros


@dataclass
class Context:
    """Columns that a trigger may use: the keys and window as a partition, and total order of arrival."""

    by: list[str]
    order: list[str]
    pass_: Column
    repeated: bool = False

    def group(self):
        return Window.partitionBy(*self.by)

    def arrivals(self):
        return self.group().orderBy(*self.order)


class Trigger:
    """``next_fire`` is the instant of the pane of an element that arrives at ``a``."""

    column = True

    def next_fire(self, a: Column, ctx: Context) -> Column:
        raise NotImplementedError

    def end(self, ctx: Context) -> Column:
        """The instant at which the trigger, not repeated, has fired and is finished."""
        first = F.min("arrival_time").over(ctx.group())
        return self.next_fire(first, Context(ctx.by, ctx.order, ctx.pass_, True))

    def once(self, a: Column, ctx: Context) -> Column:
        end = self.end(ctx)
        return F.when(a <= end, end)


@dataclass(frozen=True)
class AtWatermark(Trigger):
    """When the watermark passes the window's end; repeated, each later element at once.

    With a percentile estimator as the watermark this is the percentile trigger.
    """

    def next_fire(self, a, ctx):
        # greatest() skips nulls, but an end that is never passed never fires
        return F.when(ctx.pass_.isNotNull(), F.greatest(a, ctx.pass_)) if ctx.repeated else F.when(a <= ctx.pass_, ctx.pass_)

    def end(self, ctx):
        return ctx.pass_


@dataclass(frozen=True)
class Every(Trigger):
    """At boundaries of processing time."""

    period: int | str
    phase: int = 0

    def next_fire(self, a, ctx):
        return ceil_to(a, micros(self.period), self.phase) if ctx.repeated else self.once(a, ctx)


@dataclass(frozen=True)
class AtInstant(Trigger):
    """At one given instant."""

    at: int

    def next_fire(self, a, ctx):
        return F.when(a <= self.at, F.lit(self.at))

    def end(self, ctx):
        return F.lit(self.at)


@dataclass(frozen=True)
class AfterCount(Trigger):
    """With every n-th element of a key and window; the rest waits (``flush``: it goes out with the last)."""

    n: int
    flush: bool = False

    def next_fire(self, a, ctx):
        group = F.floor((F.row_number().over(ctx.arrivals()) - 1) / self.n)
        pane = Window.partitionBy(*ctx.by, "__pane")
        # the rank is put in a column by compile(); see there
        fire = F.when(F.count(F.lit(1)).over(pane) == self.n, F.max("arrival_time").over(pane))
        self_group = group.cast("long")
        return RankedFire(self_group, F.coalesce(fire, F.max("arrival_time").over(pane)) if self.flush else fire, ctx.repeated)


@dataclass(frozen=True)
class CumulativeBytes(Trigger):
    """Whenever the size so far crosses another multiple of ``b``."""

    b: int
    size: Callable[[], Column]

    def next_fire(self, a, ctx):
        upto = F.sum(self.size()).over(ctx.arrivals().rowsBetween(Window.unboundedPreceding, 0))
        before = upto - self.size()
        pane = Window.partitionBy(*ctx.by, "__pane")
        # an element belongs to the pane that the next crossing closes
        crossed = F.max(F.floor(upto / self.b)).over(pane) > F.col("__pane")
        return RankedFire(F.floor(before / self.b).cast("long"), F.when(crossed, F.max("arrival_time").over(pane)), ctx.repeated)


@dataclass
class RankedFire:
    """A fire instant in two steps: a pane number, then an instant over the panes of a window."""

    pane: Column
    fire: Column
    repeated: bool


@dataclass(frozen=True)
class OnPunctuation(Trigger):
    """With the first marker that arrives in the window at or after an element."""

    is_marker: Callable[[], Column]

    def next_fire(self, a, ctx):
        marks = F.when(self.is_marker(), F.col("arrival_time"))
        if not ctx.repeated:
            first = F.min(marks).over(ctx.group())
            return F.when(a <= first, first)
        return F.min(marks).over(ctx.arrivals().rowsBetween(0, Window.unboundedFollowing))

    def end(self, ctx):
        return F.min(F.when(self.is_marker(), F.col("arrival_time"))).over(ctx.group())


@dataclass(frozen=True)
class OnSignal(Trigger):
    """At the next of some external signals (a small sorted list of instants)."""

    signals: tuple[int, ...]

    def next_fire(self, a, ctx):
        if not self.signals:
            return F.lit(None).cast("long")
        if not ctx.repeated:
            return self.once(a, ctx)
        return F.array_min(F.filter(F.array(*map(F.lit, sorted(self.signals))), lambda s: s >= a))


@dataclass(frozen=True)
class AnyOf(Trigger):
    """The first of several."""

    parts: tuple[Trigger, ...]

    def next_fire(self, a, ctx):
        if len(self.parts) == 1:
            return self.parts[0].next_fire(a, ctx)
        return F.least(*[p.next_fire(a, ctx) for p in self.parts]) if ctx.repeated else self.once(a, ctx)

    def end(self, ctx):
        return F.least(*[p.end(ctx) for p in self.parts])


@dataclass(frozen=True)
class AllOf(Trigger):
    """When all have fired."""

    parts: tuple[Trigger, ...]

    def next_fire(self, a, ctx):
        if not ctx.repeated:
            return self.once(a, ctx)
        all_ = [p.next_fire(a, ctx) for p in self.parts]
        none = all_[0].isNull()
        for x in all_[1:]:
            none = none | x.isNull()
        return F.when(~none, F.greatest(*all_))

    def end(self, ctx):
        ends = [p.end(ctx) for p in self.parts]
        known = ends[0].isNotNull()
        for x in ends[1:]:
            known = known & x.isNotNull()
        return F.when(known, F.greatest(*ends))


@dataclass(frozen=True)
class Repeat(Trigger):
    """Again and again."""

    part: Trigger

    def next_fire(self, a, ctx):
        return self.part.next_fire(a, Context(ctx.by, ctx.order, ctx.pass_, True))

    def end(self, ctx):
        return F.lit(None).cast("long")


@dataclass(frozen=True)
class RepeatUntil(Trigger):
    """Again and again until another fires, and then a last time."""

    part: Trigger
    until: Trigger

    def next_fire(self, a, ctx):
        stop = self.until.end(ctx)
        fire = self.part.next_fire(a, Context(ctx.by, ctx.order, ctx.pass_, True))
        # while the other hasn't fired (or never does) the part alone decides
        return F.when(stop.isNull(), fire).when(a <= stop, F.least(fire, stop))

    def end(self, ctx):
        return self.until.end(ctx)


@dataclass(frozen=True)
class InSequence(Trigger):
    """One after the other has finished."""

    parts: tuple[Trigger, ...]

    def next_fire(self, a, ctx):
        out = self.parts[-1].next_fire(a, ctx)
        for p in reversed(self.parts[:-1]):
            end = p.end(ctx)
            out = F.when(end.isNull() | (a <= end), p.next_fire(a, ctx)).otherwise(out)
        return out


@dataclass(frozen=True)
class AtProgress(Trigger):
    """Once, when a share ``q`` of the whole (bounded) input has been seen; ``instant`` is that arrival."""

    instant: int

    def next_fire(self, a, ctx):
        return F.when(a <= self.instant, F.lit(self.instant))

    def end(self, ctx):
        return F.lit(self.instant)


def default_trigger() -> Trigger:
    return Repeat(AtWatermark())


def early_late(period: int | str) -> Trigger:
    """Partial results at boundaries until the watermark passes, one then, and one for each late element."""
    return InSequence((RepeatUntil(Every(period), AtWatermark()), Repeat(AtWatermark())))


def with_fire(df: DataFrame, trigger: Trigger, by: list[str], order: list[str], pass_: Column) -> DataFrame:
    """Adds ``fire_time``."""
    ctx = Context(by, order, pass_)
    fire = trigger.next_fire(F.col("arrival_time"), ctx)
    if isinstance(fire, RankedFire):
        out = df.withColumn("__pane", fire.pane).withColumn("fire_time", fire.fire)
        if not fire.repeated:
            out = out.withColumn("fire_time", F.when(F.col("__pane") == 0, F.col("fire_time")))
        return out.drop("__pane")
    return df.withColumn("fire_time", fire)


class Automaton:
    """A trigger with memory. ``start`` gives the state of a new window; ``step(state, row)`` takes
    an element (a dict) and returns the new state and whether the pane closes with it, or the
    instant before it at which it closed (a timer that ran out)."""

    def start(self) -> object:
        raise NotImplementedError

    def step(self, state, row: dict) -> tuple[object, bool, int | None]:
        """New state, whether the pane closes with this element, and a timer that closed it before."""
        raise NotImplementedError

    def timer(self, state) -> int | None:
        """The instant at which the open pane closes by itself, at the end of input."""
        return None


@dataclass(frozen=True)
class AfterDelay(Automaton):
    """A processing-time delay after the first element of a pane."""

    delay: int | str

    def start(self):
        return None

    def step(self, state, row):
        a = row["arrival_time"]
        if state is not None and a > state:
            return a + micros(self.delay), False, state
        return (a + micros(self.delay) if state is None else state), False, None

    def timer(self, state):
        return state


@dataclass(frozen=True)
class AfterBytes(Automaton):
    """When the bytes since the last pane reach ``b``."""

    b: int
    size: str

    def start(self):
        return 0

    def step(self, state, row):
        state += row[self.size] or 0
        return (0, True, None) if state >= self.b else (state, False, None)


@dataclass(frozen=True)
class OnPattern(Automaton):
    """When the last elements are of the given types, in order."""

    types: tuple[str, ...]
    column: str = "event_type"

    def start(self):
        return ()

    def step(self, state, row):
        state = (*state, row[self.column])[-len(self.types) :]
        return ((), True, None) if state == self.types else (state, False, None)


@dataclass(frozen=True)
class OnCondition(Automaton):
    """User code: a state, how an element changes it, and when it fires (which starts it anew)."""

    init: object
    change: Callable
    fires: Callable

    def start(self):
        return self.init

    def step(self, state, row):
        state = self.change(state, row)
        return (self.init, True, None) if self.fires(state, row) else (state, False, None)


@dataclass(frozen=True)
class CountAutomaton(Automaton):
    """The count trigger as an automaton, to hold both compilers against each other."""

    n: int

    def start(self):
        return 0

    def step(self, state, row):
        return (0, True, None) if state + 1 == self.n else (state + 1, False, None)


@dataclass(frozen=True)
class EarlyLateAutomaton(Automaton):
    """The early/late composite as an automaton; rows carry ``pass_time``."""

    period: int | str

    def start(self):
        return None

    def step(self, state, row):
        a, p, size = row["arrival_time"], row["pass_time"], micros(self.period)
        due = -(-a // size) * size
        fire = due if p is None else min(due, p) if a <= p else a
        if state is not None and state < fire:
            return fire, fire == a and p is not None and a > p, state
        return fire, fire == a and p is not None and a > p, None

    def timer(self, state):
        return state


def with_automaton(df: DataFrame, automaton: Automaton, by: list[str], order: list[str]) -> DataFrame:
    """Adds ``fire_time`` by running the automaton over each key and window in order of arrival.

    A scan over sorted partitions numbers the panes and marks where they close; one grouping then
    gives every element its pane's instant. Panes that never close keep null.
    """
    import pyarrow as pa

    columns = df.columns
    n_by = len(by)
    schema = df.schema.add("__pane", "long").add("__at", "long")

    def scan(batches):
        key, state, pane = None, None, 0
        for batch in batches:
            rows = batch.to_pylist()
            panes, ats = [], []
            for r in rows:
                k = tuple(r[c] for c in by)
                if k != key:
                    key, state, pane = k, automaton.start(), 0
                state, closes, ran_out = automaton.step(state, r)
                if ran_out is not None:
                    pane += 1
                panes.append(pane)
                t = automaton.timer(state)
                ats.append(r["arrival_time"] if closes else t)
                if closes:
                    pane += 1
                    if t is not None:
                        state = automaton.start()
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(panes, pa.int64()), pa.array(ats, pa.int64())], names=[*columns, "__pane", "__at"])

    # null keys and windows sort together, as any other value
    sorted_ = df.repartition(*by).sortWithinPartitions(*by, *order) if n_by else df.coalesce(1).sortWithinPartitions(*order)
    scanned = sorted_.mapInArrow(scan, schema)
    pane = Window.partitionBy(*by, "__pane")
    return scanned.withColumn("fire_time", F.max("__at").over(pane)).drop("__pane", "__at")
