"""Worked examples on literal data, for both compilers where there are two."""

from datetime import datetime, timezone

import pytest
from pyspark.sql import functions as F

from chronopane.functions import combine as c
from chronopane.functions.micros import micros
from chronopane.operators import clock, element, refine, triggers, windows
from chronopane.plans.api import NeverFires, windowed_panes
from chronopane.plans.islands import state_history


def at(text: str) -> int:
    h, m, *s = (int(x) for x in text.split(":"))
    return int(datetime(2024, 1, 1, h, m, s[0] if s else 0, tzinfo=timezone.utc).timestamp()) * 1_000_000


#: value, event time, arrival
TEN = [(5, "12:00:30", "12:05:20"), (7, "12:02:10", "12:05:45"), (3, "12:03:45", "12:06:10"), (4, "12:03:55", "12:06:30"), (3, "12:04:40", "12:06:50"), (8, "12:03:00", "12:07:20"), (3, "12:06:10", "12:07:50"), (9, "12:01:20", "12:08:20"), (8, "12:06:50", "12:08:35"), (1, "12:07:30", "12:08:50")]
STEPS = [("12:07:05", "12:01:40"), ("12:07:10", "12:02:05"), ("12:07:40", "12:05:45"), ("12:08:05", "12:06:05"), ("12:09:30", "12:08:40"), ("12:10:00", "23:59:59")]
A, B, C, D = "12:00", "12:02", "12:04", "12:06"


@pytest.fixture(scope="module")
def ten(spark):
    rows = [(i, "k", v, at(e), at(a)) for i, (v, e, a) in enumerate(TEN)]
    return spark.createDataFrame(rows, "event_id long, key string, cents long, event_time long, arrival_time long")


@pytest.fixture(scope="module")
def wm():
    return clock.Trace(tuple((at(p), at(w)) for p, w in STEPS))


def shown(panes, windowed=True):
    rows = panes.orderBy("fire_time", "seq", "win_start").collect()
    clock_ = lambda t: datetime.fromtimestamp(t / 1e6, timezone.utc).strftime("%H:%M:%S").removesuffix(":00")
    return [(clock_(r["fire_time"]), *([clock_(r["win_start"])] if windowed else []), r["sign"] * r["total"]) for r in rows]


SUM = [c.sum_("cents")]
MIN1 = triggers.Repeat(triggers.Every("1 minute"))


def test_prefixes(spark):
    df = spark.createDataFrame([("fix", 1), ("fit", 2), ("", 3), (None, 4)], "key string, value int")
    got = {r["key"]: r["values"] for r in element.group_values(element.expand_prefixes(df, "key"), ["key"], "value").collect()}
    assert got == {"f": [1, 2], "fi": [1, 2], "fix": [1], "fit": [2]}


def test_sliding_assignment(spark):
    df = spark.createDataFrame([("v1", at("12:00")), ("v2", at("12:01"))], "v string, event_time long")
    got = sorted((r["v"], r["win_start"], r["win_end"]) for r in windows.Sliding("2 minutes", "1 minute").assign(df).collect())
    assert got == [("v1", at("11:59"), at("12:01")), ("v1", at("12:00"), at("12:02")), ("v2", at("12:00"), at("12:02")), ("v2", at("12:01"), at("12:03"))]
    fixed = windows.Fixed("2 minutes").assign(df).collect()
    assert [tuple(r) for r in windows.Sliding("2 minutes", "2 minutes").assign(df).collect()] == [tuple(r) for r in fixed]
    assert windows.Sliding("1 second", "1 hour").assign(df.where("v = 'v2'")).count() == 0


def test_sessions_merge_and_restamp(spark):
    rows = [("k1", "v1", "13:02"), ("k2", "v2", "13:14"), ("k1", "v3", "13:57"), ("k1", "v4", "13:20")]
    df = spark.createDataFrame([(k, v, at(t)) for k, v, t in rows], "key string, value string, event_time long")
    s = windows.Sessions("30 minutes")
    got = sorted((r["key"], r["vs"], r["win_start"], r["win_end"], r["event_time"]) for r in windows.group_windows(df, ["key"], s, [F.sort_array(F.collect_list("value")).alias("vs")]).collect())
    assert got == [("k1", ["v1", "v4"], at("13:02"), at("13:50"), at("13:50")), ("k1", ["v3"], at("13:57"), at("14:27"), at("14:27")), ("k2", ["v2"], at("13:14"), at("13:44"), at("13:44"))]


def test_exactly_the_gap_parts_sessions_in_all_plans(spark):
    g = micros("30 minutes")
    rows = [("k", t) for t in (0, g - 1, 2 * g - 1, 3 * g, -5, -g - 5)] + [(None, 7), (None, 7)]
    df = spark.createDataFrame([(k, t, 1) for k, t in rows], "key string, event_time long, cents int")
    s = windows.Sessions(g)
    want = sorted(map(str, [("k", -g - 5, -5, 1), ("k", -5, 2 * g - 1, 3), ("k", 2 * g - 1, 3 * g - 1, 1), ("k", 3 * g, 4 * g, 1), (None, 7, g + 7, 2)]))
    plain = windows.group_windows(df, ["key"], s, [F.count("*").alias("n")]).select("key", "win_start", "win_end", "n")
    for out in (plain, s.native(df, ["key"], [F.count("*").alias("n")]), s.aggregate(df, ["key"], [c.count_()], bucket=g // 2), s.aggregate(df, ["key"], [c.count_()])):
        assert sorted(map(str, map(tuple, out.collect()))) == want


def test_classic_batch(ten):
    p = windowed_panes(ten, ["key"], windows.GlobalWindow(), triggers.AtWatermark(), refine.DISCARDING, SUM, clock.BatchEnd())
    assert [r["total"] for r in p.collect()] == [51]


def test_global_periodic(ten):
    acc = windowed_panes(ten, ["key"], windows.GlobalWindow(), MIN1, refine.ACCUMULATING, SUM)
    assert shown(acc, False) == [("12:06", 12), ("12:07", 22), ("12:08", 33), ("12:09", 51)]
    dis = windowed_panes(ten, ["key"], windows.GlobalWindow(), MIN1, refine.DISCARDING, SUM)
    assert shown(dis, False) == [("12:06", 12), ("12:07", 10), ("12:08", 11), ("12:09", 18)]


@pytest.mark.parametrize("trigger", [triggers.Repeat(triggers.AfterCount(2)), triggers.CountAutomaton(2)])
def test_count(ten, trigger):
    p = windowed_panes(ten, ["key"], windows.GlobalWindow(), trigger, refine.DISCARDING, SUM)
    assert [x[1] for x in shown(p, False)] == [12, 7, 11, 12, 9]


def test_fixed_batch(ten):
    p = windowed_panes(ten, ["key"], windows.Fixed("2 minutes"), triggers.default_trigger(), refine.ACCUMULATING, SUM, clock.BatchEnd())
    assert sorted(x[1:] for x in shown(p)) == [(A, 14), (B, 22), (C, 3), (D, 12)]


def test_fixed_micro_batch(ten):
    p = windowed_panes(ten, ["key"], windows.Fixed("2 minutes"), MIN1, refine.ACCUMULATING, SUM, clock.MicroBatchRounds("1 minute"))
    assert shown(p) == [("12:06", A, 5), ("12:06", B, 7), ("12:07", B, 14), ("12:07", C, 3), ("12:08", B, 22), ("12:08", D, 3), ("12:09", A, 14), ("12:09", D, 12)]


def test_fixed_watermark_with_late_element(ten, wm):
    p = windowed_panes(ten, ["key"], windows.Fixed("2 minutes"), triggers.default_trigger(), refine.ACCUMULATING, SUM, wm)
    assert shown(p) == [("12:07:10", A, 5), ("12:07:40", B, 22), ("12:08:05", C, 3), ("12:08:20", A, 14), ("12:09:30", D, 12)]
    assert [r["timing"] for r in p.orderBy("fire_time").collect()] == ["ON_TIME", "ON_TIME", "ON_TIME", "LATE", "ON_TIME"]
    once = windowed_panes(ten, ["key"], windows.Fixed("2 minutes"), triggers.AtWatermark(), refine.ACCUMULATING, SUM, wm)
    assert sum(x[2] for x in shown(once)) == 42  # the late 9 is never emitted
    gone = windowed_panes(ten, ["key"], windows.Fixed("2 minutes"), triggers.default_trigger(), refine.DISCARDING, SUM, wm, allowed_lateness="1 minute")
    assert sum(x[2] for x in shown(gone)) == 42


@pytest.mark.parametrize("trigger", [triggers.early_late("1 minute"), triggers.EarlyLateAutomaton("1 minute")])
def test_fixed_with_partials(ten, wm, trigger):
    p = windowed_panes(ten, ["key"], windows.Fixed("2 minutes"), trigger, refine.ACCUMULATING, SUM, wm)
    assert shown(p) == [("12:06", A, 5), ("12:06", B, 7), ("12:07", B, 14), ("12:07", C, 3), ("12:07:40", B, 22), ("12:08", D, 3), ("12:08:20", A, 14), ("12:09", D, 12)]


def test_sessions_with_retractions(ten, wm):
    p = windowed_panes(ten, ["key"], windows.Sessions("1 minute"), triggers.early_late("1 minute"), refine.RETRACTING, SUM, wm)
    got = [(t, v) for t, _, v in shown(p)]
    by_instant = {}
    for t, v in got:
        by_instant.setdefault(t, []).append(v)
    assert by_instant == {"12:06": [5, 7], "12:07": [10], "12:07:40": [-7, -10, 25], "12:08": [3], "12:08:20": [-5, -25, 39], "12:09": [-3, 12]}
    assert sum(v for _, v in got) == 51
    acc = windowed_panes(ten, ["key"], windows.Sessions("1 minute"), triggers.early_late("1 minute"), refine.ACCUMULATING, SUM, wm)
    assert [v for _, _, v in shown(acc)] == [5, 7, 10, 25, 3, 39, 12]
    dis = windowed_panes(ten, ["key"], windows.Sessions("1 minute"), triggers.early_late("1 minute"), refine.DISCARDING, SUM, wm)
    assert [v for _, _, v in shown(dis)] == [5, 7, 10, 8, 3, 9, 9]


def test_state_history(ten):
    h = state_history(ten, ["key"], "1 minute", "cents").collect()
    assert sorted((r["total"], r["birth"], r["death"] or 0) for r in h) == sorted((v, at(b), at(d) if d else 0) for v, b, d in [(5, "12:05:20", "12:08:20"), (7, "12:05:45", "12:07:20"), (3, "12:06:10", "12:06:30"), (7, "12:06:30", "12:06:50"), (10, "12:06:50", "12:07:20"), (25, "12:07:20", "12:08:20"), (3, "12:07:50", "12:08:35"), (39, "12:08:20", None), (11, "12:08:35", "12:08:50"), (12, "12:08:50", None)])


def test_global_window_never_fires_unbounded():
    from chronopane.plans.api import validate_unbounded

    with pytest.raises(NeverFires):
        validate_unbounded(True, windows.GlobalWindow(), triggers.default_trigger())
    validate_unbounded(True, windows.GlobalWindow(), MIN1)
    validate_unbounded(False, windows.GlobalWindow(), triggers.default_trigger())
