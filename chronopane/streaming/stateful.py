"""Panes with any refinement mode on a live stream, from arbitrary state and timers.

Spark's watermark serves as the horizon for collecting state: it trails the latest event time by
``lateness``, which must cover all elements that are to count. The watermark of the model trails
by the shorter ``delay`` and so passes an end E when Spark's passes E - (lateness - delay); timers
are set there, and at E itself, where a window's state goes: what could still change it would be
behind Spark's watermark. Each micro-batch is a round: the trigger ``round`` emits each changed
window at its end, ``watermark`` emits a window when the model's watermark passes, and anew in each
later round that brings it late elements. A window keeps one small row, with copies of what was
emitted for it or for the sessions that it absorbed and hasn't been taken back.

A call to the state store takes far longer than a window's arithmetic, so ``panes`` keeps the windows
of all keys with equal hash modulo ``buckets`` as one value, read and written once in a round, with one
timer for what is due next. A bucket is worked by one task and its live windows must fit in its memory.
"""

from __future__ import annotations

import json
import pickle
from collections.abc import Iterator

from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.types import StructType

from ..functions.micros import micros
from ..operators.refine import DISCARDING, RETRACTING

PANES = "win_start long, win_end long, timing string, sign integer, seq integer, n long, total long"
WINDOW = "win_end long, n long, total long, passed boolean, changed boolean, shown string"
ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
PROVIDER = "spark.sql.streaming.stateStore.providerClass"
#: Values of state that the keys of a stream share; fixed for the life of a checkpoint.
BUCKETS = 1024


def up_ms(t: int) -> int:
    return -(-t // 1000)


class PaneProcessor(StatefulProcessor):
    """Windows of a key, fixed (``size``) or sessions (``gap``): counts and sums, and what of them has been emitted."""

    def __init__(self, keys: list[str], size: int, merging: bool, trigger: str, mode: str, delay: int, lateness: int, value: str = "cents"):
        self.keys, self.size, self.merging, self.trigger, self.mode, self.ahead, self.value = keys, size, merging, trigger, mode, lateness - delay, value

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.windows = handle.getMapState("windows", "win_start long", WINDOW)

    def live(self) -> dict[int, list]:
        return {k[0]: [*list(v)[:5], json.loads(v[5])] for k, v in list(self.windows.iterator())}

    def keep(self, start: int, w: list) -> None:
        self.windows.updateValue((start,), (*w[:5], json.dumps(w[5])))

    def drop(self, start: int) -> None:
        self.windows.removeKey((start,))

    def emit(self, key, start: int, w: list, timing: str) -> Iterator[Row]:
        """The rows of a pane; ``w`` then remembers that it has been emitted."""
        end, n, total, _, _, shown = w

        def row(a, b, sign, seq, m, t):
            return Row(**dict(zip(self.keys, key)), win_start=a, win_end=b, timing=timing, sign=sign, seq=seq, n=m, total=t)

        if self.mode == RETRACTING:
            for a, b, m, t in sorted(shown):
                yield row(a, b, -1, 0, m, t)
        if self.mode == DISCARDING:
            n, total = n - sum(s[2] for s in shown), total - sum(s[3] for s in shown)
        yield row(start, end, 1, 1, n, total)
        w[4], w[5] = False, [[start, end, w[1], w[2]]]

    def timers(self, end: int, before: int | None = None) -> None:
        if end != before:
            self.handle.registerTimer(up_ms(end))
            if self.trigger == "watermark":
                self.handle.registerTimer(up_ms(end - self.ahead))

    def fold(self, live: dict[int, list], t: int, v: int) -> int:
        """Adds an element; gives the start of its window, which in a session may have absorbed others."""
        if not self.merging:
            start = t - t % self.size
            w = live.setdefault(start, [start + self.size, 0, 0, False, False, []])
            w[1], w[2], w[4] = w[1] + 1, w[2] + v, True
            return start
        start, new, passed = t, [t + self.size, 1, v, False, True, []], set()
        for s in [s for s, w in live.items() if s < t + self.size and t < w[0]]:
            w = live.pop(s)
            start, new[0] = min(start, s), max(new[0], w[0])
            new[1], new[2], new[5] = new[1] + w[1], new[2] + w[2], new[5] + w[5]
            if w[3]:
                passed.add(w[0])
        # the watermark has passed the new end only if it is the end of a session that it had passed
        new[3] = new[0] in passed
        live[start] = new
        return start

    def handleInputRows(self, key, rows, timerValues) -> Iterator[Row]:
        model = timerValues.getCurrentWatermarkInMs() * 1000 + self.ahead
        live = self.live()
        ends = {s: w[0] for s, w in live.items()}
        for r in rows:
            self.fold(live, r.event_time, getattr(r, self.value) or 0)
        yield from self.settle(key, live, ends, model)

    def settle(self, key, live: dict[int, list], ends: dict[int, int], model: int) -> Iterator[Row]:
        """What a round's elements have changed; ``ends`` has the windows from before it."""
        for start in ends.keys() - live.keys():
            self.drop(start)
        for start, w in sorted(live.items()):
            if not w[4] and start in ends:
                continue
            if self.trigger == "round":
                w[3] = w[0] <= model
            self.timers(w[0], ends.get(start))
            if self.trigger == "round" or w[3]:
                yield from self.emit(key, start, w, "LATE" if w[3] else "EARLY")
            self.keep(start, w)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[Row]:
        yield from self.expire(key, self.live(), expiredTimerInfo.getExpiryTimeInMs())

    def expire(self, key, live: dict[int, list], now: int) -> Iterator[Row]:
        """What the watermark has passed by ``now``."""
        for start, w in sorted(live.items()):
            if not w[3] and up_ms(w[0] - self.ahead) <= now:
                w[3] = True
                if w[4]:
                    # a session that is behind the watermark after merging takes back what was shown
                    yield from self.emit(key, start, w, "LATE" if w[5] else "ON_TIME")
                self.keep(start, w)
            if up_ms(w[0]) <= now:
                self.drop(start)

    def close(self) -> None:
        pass


def identity(value):
    """A value as part of a dictionary's key: equal for what Spark groups together, NaN included."""
    if isinstance(value, float):
        return value if value == value else "NaN"
    if isinstance(value, (list, tuple)):
        return tuple(map(identity, value))
    return bytes(value) if isinstance(value, bytearray) else value


class BucketProcessor(PaneProcessor):
    """The windows of many keys in one value of state; rows are keys, event time and value, by place."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.packed = handle.getValueState("packed", "packed binary")
        self.at: dict[int, list] = {}

    def load(self) -> None:
        """``known``: key and live windows by the key's identity; ``next``: the timer that is set."""
        found = self.packed.get()
        self.next, self.known = pickle.loads(bytes(found[0])) if found is not None else (None, {})

    def save(self) -> None:
        """One timer is set, for what is due first."""
        self.known = {k: kept for k, kept in self.known.items() if kept[1]}
        due = min((w[0] - (self.ahead if self.trigger == "watermark" and not w[3] else 0) for _, live in self.known.values() for w in live.values()), default=None)
        due = None if due is None else up_ms(due)
        if due != self.next:
            if self.next is not None:
                self.handle.deleteTimer(self.next)
            if due is not None:
                self.handle.registerTimer(due)
        if due is None:
            self.packed.clear()
        else:
            self.packed.update((pickle.dumps((due, self.known), 5),))

    def keep(self, start: int, w: list) -> None:
        self.at[start] = w

    def drop(self, start: int) -> None:
        self.at.pop(start, None)

    def timers(self, end: int, before: int | None = None) -> None:
        """Left to ``save``."""

    def handleInputRows(self, key, rows, timerValues) -> Iterator[Row]:
        model = timerValues.getCurrentWatermarkInMs() * 1000 + self.ahead
        self.load()
        n, before = len(self.keys), {}
        for r in rows:
            k = tuple(map(identity, r[:n]))
            kept = self.known.get(k)
            if kept is None:
                kept = self.known[k] = (tuple(r[:n]), {})
            if k not in before:
                before[k] = {s: w[0] for s, w in kept[1].items()}
            self.fold(kept[1], r[n], r[n + 1] or 0)
        for k, ends in before.items():
            own, self.at = self.known[k]
            yield from self.settle(own, self.at, ends, model)
        self.save()

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[Row]:
        self.load()
        # all that is due in this round at once; the timer that has fired is gone
        now, self.next = timerValues.getCurrentWatermarkInMs(), None
        for own, self.at in self.known.values():
            yield from self.expire(own, self.at, now)
        self.save()


def panes(stream: DataFrame, key: str | list[str], size: str, trigger: str, mode: str, delay: str = "1 hour", lateness: str = "4 days", merging: bool = False, value: str = "cents", buckets: int = BUCKETS) -> DataFrame:
    """The stream of panes of windows per key; run it with ``with_rocks``.

    ``size`` is that of fixed windows, or with ``merging`` the gap of sessions. A single key's column
    is named ``key``; several keep their names. All keep their types, and null is a key like any other.
    """
    keys = [key] if isinstance(key, str) else list(key)
    named = ["key"] if isinstance(key, str) else keys
    schema = StructType()
    for k, n in zip(keys, named):
        schema = schema.add(n, stream.schema[k].dataType)
    for f in PANES.split(", "):
        schema = schema.add(*f.split(" "))
    p = BucketProcessor(named, micros(size), merging, trigger, mode, micros(delay), micros(lateness), value)
    bucket = F.pmod(F.xxhash64(*keys), F.lit(buckets)).cast("int").alias("bucket")
    rows = stream.select(*[F.col(k).alias(f"k{i}") for i, k in enumerate(keys)], F.col("event_time").alias("t"), F.col(value).alias("v"), F.timestamp_micros("event_time").alias("ts"), bucket)
    late = rows.withWatermark("ts", f"{micros(lateness)} microseconds")
    return late.groupBy("bucket").transformWithState(statefulProcessor=p, outputStructType=schema, outputMode="Update", timeMode="EventTime")


class with_rocks:
    """State with timers needs the RocksDB store; the session's own setting comes back afterwards."""

    def __init__(self, spark):
        self.conf = spark.conf

    def __enter__(self):
        self.before = self.conf.get(PROVIDER, None)
        self.conf.set(PROVIDER, ROCKS)

    def __exit__(self, *_):
        if self.before is None:
            self.conf.unset(PROVIDER)
        else:
            self.conf.set(PROVIDER, self.before)
