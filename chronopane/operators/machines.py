"""Triggers as state machines, so that any trigger may be part of any other.

A machine lives in one key and window. Three things happen to it: it begins, an element arrives, and
an instant that it waits for comes. ``due`` names that instant, which may be the watermark's pass of the
window (a watermark timer) or any instant of processing time. Machines are composed of machines,
so counts, bytes, patterns, delays, signals and user code stand beside the watermark and
processing time in any tree. An element that arrives exactly at an instant counts before it.

What a tree of column triggers emits here is what its column emits (tested on random trees), but for
``AllOf``, which in a column is the later of its parts' instants for each element, and here is done when
each part has fired once since it began.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.micros import micros
from . import triggers as t


class Machine:
    """What a trigger of your own implements; ``window`` has the column values of the window's first row.

    ``begin`` is called with the instant (None: from the start of time) at which the machine begins, and again
    whenever it is repeated. ``arrive`` and ``tick`` tell whether it fires; a machine that is ``over`` never fires again.
    """

    over = False

    def begin(self, at: int | None, window: dict) -> None:
        raise NotImplementedError

    def arrive(self, at: int, row: dict) -> bool:
        return False

    def due(self) -> int | None:
        return None

    def tick(self, at: int) -> bool:
        return False


class Instant(Machine):
    """Fires once at an instant that is known when it begins, or when the first element arrives."""

    def __init__(self, known=None, after=None):
        self.known, self.after = known, after

    def begin(self, at, window):
        self.over, self.at = False, self.known(at, window) if self.known else None

    def arrive(self, at, row):
        if self.after and self.at is None and not self.over:
            self.at = self.after(at)
        return False

    def due(self):
        return None if self.over else self.at

    def tick(self, at):
        self.over = True
        return True


class Stepped(Machine):
    """An automaton over elements, with a timer; it is over when it has fired."""

    def __init__(self, automaton):
        self.automaton = automaton

    def begin(self, at, window):
        self.over, self.state = False, self.automaton.start()

    def arrive(self, at, row):
        if self.over:
            return False
        self.state, closes, _ = self.automaton.step(self.state, row)
        self.over = bool(closes)
        return self.over

    def due(self):
        return None if self.over else self.automaton.timer(self.state)

    def tick(self, at):
        self.over = True
        return True


@dataclass
class Marked(Machine):
    """Fires with the first element for which a column holds."""

    column: str

    def begin(self, at, window):
        self.over = False

    def arrive(self, at, row):
        self.over = self.over or bool(row[self.column])
        return self.over


@dataclass
class Parts(Machine):
    """Several at once: over at the first, or when all have fired."""

    parts: list[Machine]
    need_all: bool
    fired: list[bool] = field(default_factory=list)

    def begin(self, at, window):
        self.over, self.fired = False, [False] * len(self.parts)
        for p in self.parts:
            p.begin(at, window)

    def _judge(self) -> bool:
        self.over = all(self.fired) if self.need_all else any(self.fired)
        return self.over

    def arrive(self, at, row):
        if self.over:
            return False
        for k, p in enumerate(self.parts):
            self.fired[k] |= p.arrive(at, row)
        return self._judge()

    def due(self):
        return None if self.over else min((d for p, f in zip(self.parts, self.fired) if not f and (d := p.due()) is not None), default=None)

    def tick(self, at):
        for k, p in enumerate(self.parts):
            d = p.due()
            if not self.fired[k] and d is not None and d <= at:
                self.fired[k] |= p.tick(at)
        return self._judge()


@dataclass
class Again(Machine):
    """Begins anew whenever its part has fired, until another fires, if there is one.

    Between elements it waits: a pane needs one, so its part's timers count from the next arrival.
    """

    part: Machine
    until: Machine | None = None

    def begin(self, at, window):
        self.over, self.armed, self.window = False, None, window
        self.part.begin(at, window)
        if self.until:
            self.until.begin(at, window)

    def _again(self, at):
        self.armed = None
        self.part.begin(at, self.window)

    def arrive(self, at, row):
        if self.over:
            return False
        if self.armed is None:
            self.armed = at
        fired = self.part.arrive(at, row)
        if self.until and self.until.arrive(at, row):
            self.over = fired = True
        elif fired:
            self._again(at)
        return fired

    def _part_due(self):
        d = self.part.due()
        return None if d is None or self.armed is None else max(d, self.armed)

    def due(self):
        if self.over:
            return None
        some = [d for d in (self._part_due(), self.until.due() if self.until else None) if d is not None]
        return min(some, default=None)

    def tick(self, at):
        d, fired = self._part_due(), False
        if self.until and (u := self.until.due()) is not None and u <= at and self.until.tick(at):
            self.over = True
            return True
        if d is not None and d <= at and self.part.tick(at):
            fired = True
            self._again(at)
        return fired


@dataclass
class Sequence(Machine):
    """One after the other is over."""

    parts: list[Machine]

    def begin(self, at, window):
        self.over, self.k, self.window = False, 0, window
        self.parts[0].begin(at, window)

    def _next(self, at):
        while self.parts[self.k].over:
            if self.k + 1 == len(self.parts):
                self.over = True
                return
            self.k += 1
            self.parts[self.k].begin(at, self.window)

    def arrive(self, at, row):
        fired = not self.over and self.parts[self.k].arrive(at, row)
        self._next(at)
        return fired

    def due(self):
        return None if self.over else self.parts[self.k].due()

    def tick(self, at):
        fired = self.parts[self.k].tick(at)
        self._next(at)
        return fired


def compiled(trigger, columns: dict[str, Column]) -> Machine:
    """The machine of a trigger; columns that its parts need of each element are put into ``columns``."""
    deep = lambda x: compiled(x, columns)
    match trigger:
        case Machine():
            return trigger
        case t.Automaton():
            return Stepped(trigger)
        case t.AtWatermark():
            return Instant(known=lambda at, w: None if w["pass_time"] is None else w["pass_time"] if at is None else max(at, w["pass_time"]))
        case t.Every():
            size, phase = micros(trigger.period), trigger.phase
            return Instant(after=lambda a: a + (phase - a) % size)
        case t.AtInstant(at=x) | t.AtProgress(instant=x):
            return Instant(known=lambda at, w: x if at is None or at <= x else None)
        case t.OnSignal():
            signals = sorted(trigger.signals)
            return Instant(after=lambda a: next((s for s in signals if s >= a), None))
        case t.AfterCount():
            return Stepped(t.CountAutomaton(trigger.n))
        case t.OnPunctuation():
            name = f"__marker_{len(columns)}"
            columns[name] = trigger.is_marker()
            return Marked(name)
        case t.AnyOf(parts=parts):
            return Parts([deep(p) for p in parts], False)
        case t.AllOf(parts=parts):
            return Parts([deep(p) for p in parts], True)
        case t.Repeat(part=part):
            return Again(deep(part))
        case t.RepeatUntil(part=part, until=until):
            return Again(deep(part), deep(until))
        case t.InSequence(parts=parts):
            return Sequence([deep(p) for p in parts])
    raise TypeError(f"{trigger!r} can't be part of another trigger; AfterBytes counts bytes there")


def plain(trigger) -> bool:
    """Whether the trigger is a function of an element's arrival, its window and the watermark's pass."""
    match trigger:
        case t.AtWatermark() | t.Every() | t.AtInstant() | t.AtProgress() | t.OnSignal() | t.OnPunctuation():
            return True
        case t.AnyOf(parts=parts) | t.AllOf(parts=parts) | t.InSequence(parts=parts):
            return all(map(plain, parts))
        case t.RepeatUntil(part=part, until=until):
            return plain(part) and plain(until)
        case t.Repeat(part=part):
            return plain(part)
    return False


def is_column(trigger) -> bool:
    """Whether the trigger compiles to a column, or to two (ranks alone, or repeated); others run as machines."""
    ranked = (t.AfterCount, t.CumulativeBytes)
    return plain(trigger) or isinstance(trigger, ranked) or (isinstance(trigger, t.Repeat) and isinstance(trigger.part, ranked))


def run(machine: Machine, rows, by: int):
    """Pane number and closing instant (at a pane's last element, None if it never closes) of rows in order.

    ``rows``: pairs of a key and a dict with ``arrival_time``. Elements that come when the machine is
    over have no pane.
    """
    key, held = None, None  # the row whose pane may be closed by what comes next

    def until(at):
        """Timers before an arrival (None: all that are left for the open pane)."""
        nonlocal held
        while (d := machine.due()) is not None and (at is None or d < at):
            if at is None and held is None:
                break
            if machine.tick(d) and held is not None:
                held[1] = d
                yield held
                held = None

    pane = 0
    for k, row in rows:
        a = row["arrival_time"]
        if k != key:
            if key is not None:
                yield from until(None)
                if held is not None:
                    yield held
                    held = None
            key, pane = k, 0
            machine.begin(None, row)
        before = held
        yield from until(a)
        if before is not None and held is None:
            pane += 1
        if held is not None:
            yield held
        if machine.over:
            held = None
            yield [None, None]
            continue
        held = [pane, None]
        if machine.arrive(a, row):
            held[1] = a
            yield held
            held = None
            pane += 1
    if key is not None:
        yield from until(None)
        if held is not None:
            yield held


def with_machine(df: DataFrame, trigger, by: list[str], order: list[str]) -> DataFrame:
    """Adds ``fire_time`` by running a trigger's machine over each key and window in order of arrival.

    Rows stream through sorted partitions with the machine's state carried along, so memory doesn't
    grow with a key; a key and window is one task, in order, which is what such a trigger means.
    """
    import pyarrow as pa

    columns: dict[str, Column] = {}
    machine = compiled(trigger, columns)
    e = df.withColumns(columns) if columns else df
    names, kept = e.columns, df.columns
    schema = df.schema.add("__pane", "long").add("__at", "long")

    def scan(batches):
        import collections

        waiting = collections.deque()  # batches not given out yet, with the numbers of their rows found so far

        def rows():
            for batch in batches:
                waiting.append((batch, []))
                data = batch.to_pydict()
                where = [names.index(c) for c in by]
                for values in zip(*(data[n] for n in names)):
                    yield tuple(values[i] for i in where), dict(zip(names, values))

        for found in run(machine, rows(), len(by)):
            # a row's pane is known before the next row but one is read, so rows come out in order
            while len(waiting[0][1]) == waiting[0][0].num_rows:
                yield done(*waiting.popleft())
            waiting[0][1].append(found)
        while waiting:
            batch, out = waiting.popleft()
            if batch.num_rows:
                yield done(batch, out)

    def done(batch, out):
        kept_columns = [batch.column(names.index(c)) for c in kept]
        return pa.RecordBatch.from_arrays([*kept_columns, pa.array([p for p, _ in out], pa.int64()), pa.array([x for _, x in out], pa.int64())], names=[*kept, "__pane", "__at"])

    sorted_ = e.repartition(*by).sortWithinPartitions(*by, *order) if by else e.coalesce(1).sortWithinPartitions(*order)
    pane = Window.partitionBy(*by, "__pane")
    scanned = sorted_.mapInArrow(scan, schema)
    return scanned.withColumn("fire_time", F.when(F.col("__pane").isNotNull(), F.max("__at").over(pane))).drop("__pane", "__at")
