"""Composite triggers: the machines against the columns on random trees, and against plain Python."""

import random

import pytest
from pyspark.sql import functions as F

from chronopane.functions import combine as c
from chronopane.operators import machines, refine, windows
from chronopane.operators import triggers as t
from chronopane.operators.clock import BoundedDelay
from chronopane.plans.api import NeverFires, validate_unbounded, windowed_panes

AGGS = [c.count_(), c.sum_("cents")]


def tree(rng, depth=0, repeated=False):
    """A random tree of column triggers, whose columns and machines agree."""
    leaves = [t.AtWatermark(), t.Every(rng.choice([7, 20, 45])), t.AtInstant(rng.randrange(0, 250)), t.OnSignal(tuple(rng.sample(range(400), 5))), t.OnPunctuation(lambda: F.col("kind") == "m")]
    if depth == 2 or rng.random() < 0.3:
        return rng.choice(leaves[:2] + leaves[3:] if repeated else leaves)
    sub = lambda r=repeated: tree(rng, depth + 1, r)
    if repeated:
        return t.AnyOf((sub(), sub()))
    kind = rng.choice(["repeat", "until", "seq", "any"])
    if kind == "repeat":
        return t.Repeat(sub(True))
    if kind == "until":
        return t.RepeatUntil(sub(True), rng.choice(leaves[:3]))
    if kind == "seq":
        return t.InSequence((rng.choice([t.AtWatermark(), t.RepeatUntil(t.Every(20), t.AtWatermark()), t.AtInstant(100)]), t.Repeat(rng.choice([t.AtWatermark(), t.Every(30)]))))
    return t.AnyOf((rng.choice(leaves), rng.choice(leaves)))


def elements(spark, seed, n=160):
    rng = random.Random(seed)
    rows = [(i, rng.choice("ab"), rng.choice("mxyz"), i * 2, i * 2 + int(rng.expovariate(0.03)), rng.randrange(100)) for i in range(n)]
    return rows, spark.createDataFrame(rows, "event_id long, key string, kind string, event_time long, arrival_time long, cents long")


def emitted(e, trigger, machine, strategy=windows.Fixed(50)):
    from chronopane.plans.api import with_pass

    by = ["key", "win_start", "win_end"]
    w = with_pass(strategy.assign(e), e, strategy, BoundedDelay(15))
    order = ["arrival_time", "event_id"]
    f = machines.with_machine(w, trigger, by, order) if machine else t.with_fire(w, trigger, by, order, F.col("pass_time"))
    return {r["event_id"]: r["fire_time"] for r in f.select("event_id", "fire_time").collect()}


@pytest.mark.parametrize("seed", range(12))
def test_machines_equal_columns_on_random_trees(spark, seed):
    rng = random.Random(seed)
    _, e = elements(spark, seed)
    trigger = tree(rng)
    assert machines.is_column(trigger)
    assert emitted(e, trigger, True) == emitted(e, trigger, False), trigger


def plain(rows, fires):
    """Panes of a key in the global window: ``fires(pane, row)`` gives the instant at which a row closes its pane."""
    out, pane = {}, []
    for r in sorted(rows, key=lambda r: (r[4], r[0])):
        pane.append(r)
        if fires(pane):
            out.update({p[0]: r[4] for p in pane})
            pane = []
    return out | {p[0]: None for p in pane}


def test_period_or_count(spark):
    rows, e = elements(spark, 5)
    got = emitted(e, t.Repeat(t.AnyOf((t.Every(40), t.AfterCount(4)))), True, windows.GlobalWindow())
    for key in "ab":
        want, pane = {}, []
        close = lambda at: (want.update({p[0]: at for p in pane}), pane.clear())
        for r in sorted((r for r in rows if r[1] == key), key=lambda r: (r[4], r[0])):
            if pane and -(-pane[0][4] // 40) * 40 < r[4]:
                close(-(-pane[0][4] // 40) * 40)
            pane.append(r)
            if len(pane) == 4:
                close(r[4])
        if pane:
            close(-(-pane[0][4] // 40) * 40)
        assert {r[0]: got[r[0]] for r in rows if r[1] == key} == want


def test_pattern_or_bytes_and_user_machine(spark):
    class Third(machines.Machine):
        """Fires with each third element, or 50 after it began."""

        def begin(self, at, window):
            self.over, self.n, self.at = False, 0, None if at is None else at + 50

        def arrive(self, at, row):
            self.n += 1
            self.over = self.n == 3
            return self.over

        def due(self):
            return None if self.over else self.at

        def tick(self, at):
            self.over = True
            return True

    rows, e = elements(spark, 6)
    g = windows.GlobalWindow()
    got = emitted(e, t.Repeat(t.AnyOf((t.OnPattern(("x", "y"), "kind"), t.AfterBytes(150, "cents")))), True, g)
    for key in "ab":
        mine = [r for r in rows if r[1] == key]
        want = plain(mine, lambda p: [r[2] for r in p[-2:]] == ["x", "y"] or sum(r[5] for r in p) >= 150)
        assert {r[0]: got[r[0]] for r in mine} == want
    got = emitted(e, t.Repeat(Third()), True, g)
    assert sum(v is None for v in got.values()) <= 4 and len(set(got.values())) > 50 / 3


def test_composites_that_wait_never_fire_unbounded():
    w = t.AtWatermark()
    for trigger in (t.AllOf((t.Every(5), w)), t.InSequence((w, t.Every(5))), t.Repeat(t.AnyOf((w, w))), t.RepeatUntil(w, w)):
        with pytest.raises(NeverFires):
            validate_unbounded(True, windows.GlobalWindow(), trigger)
    for trigger in (t.AnyOf((t.Every(5), w)), t.early_late(5), t.Repeat(t.AfterCount(3))):
        validate_unbounded(True, windows.GlobalWindow(), trigger)


def test_panes_of_a_composite(spark):
    _, e = elements(spark, 7)
    trigger = t.InSequence((t.RepeatUntil(t.AfterCount(3), t.AtWatermark()), t.Repeat(t.AtWatermark())))
    p = windowed_panes(e, ["key"], windows.Fixed(50), trigger, refine.RETRACTING, AGGS, BoundedDelay(15))
    net = {(r["key"], r["win_start"]): (r["n"], r["total"]) for r in refine.net(p.withColumn("one", F.lit(1)).select("*"), ["key", "win_start"], ["total"]).collect()}
    last = p.where("sign = 1").groupBy("key", "win_start").agg(F.max_by("total", "fire_time").alias("total")).collect()
    assert {(r["key"], r["win_start"]): r["total"] for r in last} == {k: v[1] for k, v in net.items()}
