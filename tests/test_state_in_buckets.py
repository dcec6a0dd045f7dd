"""Many keys in one value of state: the panes of a state per key, in two calls a round."""

import random
from types import SimpleNamespace

import pytest

from chronopane.operators import refine
from chronopane.streaming.stateful import BucketProcessor, PaneProcessor

SIZE, DELAY, LATENESS = 60_000_000, 30_000_000, 300_000_000
KEYS = [(None, 1), ("a", None), ("a", float("nan")), ("", 2.5), ("b", bytearray(b"x")), ("b", [1, None])]


class Handle:
    def __init__(self):
        self.state, self.timers, self.value, self.calls = {}, set(), None, 0

    def getMapState(self, *_):
        s = self.state
        return SimpleNamespace(iterator=lambda: iter(list(s.items())), updateValue=s.__setitem__, removeKey=lambda k: s.pop(k, None))

    def getValueState(self, *_):
        def get():
            self.calls += 1
            return self.value

        def put(v=None):
            self.calls += 1
            self.value = v

        return SimpleNamespace(get=get, update=put, clear=put)

    def registerTimer(self, ms):
        self.timers.add(ms)

    def deleteTimer(self, ms):
        self.timers.remove(ms)


def fire(p, h, key, values):
    for ms in sorted(t for t in h.timers if t <= values.getCurrentWatermarkInMs()):
        h.timers.discard(ms)
        yield from p.handleExpiredTimer(key, values, SimpleNamespace(getExpiryTimeInMs=lambda ms=ms: ms))


@pytest.mark.parametrize("mode", [refine.RETRACTING, refine.DISCARDING, refine.ACCUMULATING])
@pytest.mark.parametrize("trigger", ["round", "watermark"])
@pytest.mark.parametrize("merging", [False, True])
def test_bucket_emits_what_its_keys_do(merging, trigger, mode):
    rng = random.Random(2)
    args = (["k1", "k2"], SIZE, merging, trigger, mode, DELAY, LATENESS)
    apart = []
    for _ in KEYS:
        p, h = PaneProcessor(*args), Handle()
        p.init(h)
        apart.append((p, h))
    bucket, shared = BucketProcessor(*args), Handle()
    bucket.init(shared)
    wm, most, emitted = 0, 0, 0
    for step in range(250):
        values = SimpleNamespace(getCurrentWatermarkInMs=lambda wm=wm: wm)
        # now and then a gap after which all is collected
        now = step * 40_000_000 + step // 60 * 900_000_000
        rows = [(rng.randrange(len(KEYS)), now + rng.randrange(-250_000_000, 40_000_000), rng.choice([None, 5, -2])) for _ in range(rng.randrange(9))]
        rows = [r for r in rows if r[1] > 0 and r[1] // 1000 >= wm]
        want = []
        for i, (p, h) in enumerate(apart):
            own = [SimpleNamespace(event_time=t, cents=v) for k, t, v in rows if k == i]
            if own:
                want += p.handleInputRows(KEYS[i], iter(own), values)
            want += fire(p, h, KEYS[i], values)
        before, shared.calls = len(shared.timers), 0
        got = list(bucket.handleInputRows((7,), iter([(*KEYS[k], t, v) for k, t, v in rows]), values)) if rows else []
        got += fire(bucket, shared, (7,), values)
        assert sorted(map(repr, got)) == sorted(map(repr, want))
        assert shared.calls <= 4 and before <= 1 and len(shared.timers) <= 1
        emitted += len(got)
        most = max([most, *(r[1] for r in rows)])
        wm = max(wm, (most - LATENESS) // 1000)
    assert emitted > 200
    assert sum(len(h.state) for _, h in apart) == sum(len(live) for _, live in bucket.known.values())
