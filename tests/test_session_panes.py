"""Sessions through the one entry point: any combiner, gaps of their own, lateness, numbered panes."""

import random

import pytest
from pyspark.sql import functions as F

from chronopane.functions import combine as c
from chronopane.operators import clock, refine, triggers, windows
from chronopane.plans.api import windowed_panes

WM = clock.BoundedDelay(15)
TRIGGER = triggers.early_late(40)


def elements(spark, seed, n=70):
    rng = random.Random(seed)
    rows = []
    for i in range(n):
        t = rng.randrange(900)
        rows.append((i, rng.choice("ab"), t, t + int(rng.expovariate(0.02)), rng.randrange(100), rng.choice([10, 25])))
    return rows, spark.createDataFrame(rows, "event_id long, key string, event_time long, arrival_time long, cents long, own long").cache()


def passes(rows, end):
    return min((r[3] for r in rows if r[2] - 15 >= end), default=None)


def simulate(rows, gap, mode):
    """Events in order: arrivals make states, states fire by the early/late trigger unless replaced before."""
    out = []
    for key in "ab":
        mine = sorted((r for r in rows if r[1] == key), key=lambda r: (r[3], r[0]))
        live, states = [], []
        for r in mine:
            new, rest = [r], []
            span = lambda s: (min(x[2] for x in s["el"]), max(x[2] + gap(x) for x in s["el"]))
            for s in live:
                a, b = span(s)
                if a < r[2] + gap(r) and r[2] < b:
                    new += s["el"]
                    s["death"] = r[3]
                else:
                    rest.append(s)
            s = {"el": new, "birth": r[3], "death": None}
            states.append(s)
            live = [*rest, s]
        shown = []
        for s in states:
            s["a"], s["b"] = min(x[2] for x in s["el"]), max(x[2] + gap(x) for x in s["el"])
            p, due = passes(rows, s["b"]), -(-s["birth"] // 40) * 40
            fire = due if p is None else min(due, p) if s["birth"] <= p else s["birth"]
            if s["death"] is None or fire < s["death"]:
                s["fire"] = fire
                shown.append(s)
        for s in shown:
            old = [o for o in shown if o["fire"] < s["fire"] and s["a"] <= o["a"] and o["b"] <= s["b"]]
            el = s["el"]
            if mode == refine.DISCARDING:
                before = {x[0] for o in old for x in o["el"]}
                el = [x for x in el if x[0] not in before]
            if el:
                v = [x[4] for x in el]
                out.append((key, s["a"], s["b"], s["fire"], 1, max(v), round(sum(v) / len(v), 6), len(v)))
            if mode == refine.RETRACTING:
                later = [x["fire"] for x in shown if x["fire"] > s["fire"] and x["a"] <= s["a"] and s["b"] <= x["b"]]
                if later:
                    v = [x[4] for x in s["el"]]
                    out.append((key, s["a"], s["b"], min(later), -1, max(v), round(sum(v) / len(v), 6), len(v)))
    return sorted(out)


@pytest.mark.parametrize("mode", [refine.ACCUMULATING, refine.DISCARDING, refine.RETRACTING])
@pytest.mark.parametrize("own", [False, True])
def test_any_combiner_and_gap(spark, mode, own):
    rows, e = elements(spark, 3)
    strategy = windows.Sessions(F.col("own") if own else 20)
    p = windowed_panes(e, ["key"], strategy, TRIGGER, mode, [c.max_("cents"), c.mean_("cents"), c.count_()], WM)
    got = sorted((r["key"], r["win_start"], r["win_end"], r["fire_time"], r["sign"], r["most"], round(r["mean"], 6), r["n"]) for r in p.collect())
    assert got == simulate(rows, (lambda r: r[5]) if own else (lambda r: 20), mode)


def test_simple_and_general_paths_agree(spark):
    _, e = elements(spark, 4)
    for mode in (refine.ACCUMULATING, refine.DISCARDING, refine.RETRACTING):
        args = (e, ["key"], windows.Sessions(20), TRIGGER, mode)
        fast = windowed_panes(*args, [c.count_(), c.sum_("cents")], WM)
        slow = windowed_panes(*args, [c.count_(), c.sum_("cents"), c.max_("cents")], WM)
        columns = ["key", "win_start", "win_end", "fire_time", "pane_index", "timing", "sign", "seq", "n", "total", "event_time"]
        assert sorted(map(tuple, fast.select(columns).collect())) == sorted(map(tuple, slow.select(columns).collect())), mode


def test_lateness_drops_elements(spark):
    rows, e = elements(spark, 5)
    n = lambda late: windowed_panes(e, ["key"], windows.Sessions(20), TRIGGER, refine.RETRACTING, [c.count_()], WM, allowed_lateness=late).agg(F.sum(F.col("n") * F.col("sign"))).first()[0]
    for late in (0, 30, 10_000):
        kept = [r for r in rows if (p := passes(rows, r[2] + 20 + late)) is None or r[3] <= p]
        assert n(late) == len(kept)
    assert n(0) < n(None) == len(rows)


def test_what_cannot_be_replayed_says_so(spark):
    _, e = elements(spark, 6)
    with pytest.raises(NotImplementedError):
        windowed_panes(e, ["key"], windows.SessionsUntil(20, F.col("cents") > 50), TRIGGER, refine.ACCUMULATING, [c.count_()], WM)
    with pytest.raises(NotImplementedError):
        windowed_panes(e, ["key"], windows.Sessions(20), triggers.Repeat(triggers.AfterCount(3)), refine.ACCUMULATING, [c.count_()], WM)
