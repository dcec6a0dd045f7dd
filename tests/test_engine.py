"""Properties: compilers agree, sessions evolve as an event-driven simulation says, modes and engines agree, streams recover."""

import random

import pytest
from pyspark.sql import functions as F

from chronopane import baselines, measures, workloads
from chronopane.functions import combine as c
from chronopane.functions.micros import ceil_to, floor_to, micros
from chronopane.operators import clock, element, refine, relops, triggers, windows
from chronopane.plans.api import proc_time_window, tuple_window, validate_deterministic, windowed_panes
from chronopane.plans.islands import session_panes
from chronopane.sources import io, sinks
from chronopane.streaming import microbatch, stateful

MIN = micros("1 minute")
CENTS = [c.count_(), c.sum_("cents")]


def elements(spark, seed, n=80, keys=3):
    rng = random.Random(seed)
    rows = [(i, f"k{rng.randrange(keys)}", rng.randrange(1, 9), t := rng.randrange(0, 40) * MIN // 2, t + rng.randrange(0, 12) * MIN // 2 + i) for i in range(n)]
    return rows, spark.createDataFrame(rows, "event_id long, key string, cents long, event_time long, arrival_time long")


def bounded_pass(rows, delay):
    return lambda end: min((a for *_, t, a in rows if t - delay >= end), default=None)


def simulate_sessions(rows, gap, period, delay):
    """Signed rows of evolving sessions by stepping through arrivals and due instants."""
    passes = bounded_pass(rows, delay)
    out = []
    for key in {r[1] for r in rows}:
        live, shown = [], []  # live: [start, end, n, total, fire]; shown: emitted and not taken back
        mine = sorted((r for r in rows if r[1] == key), key=lambda r: (r[4], r[0]))

        def emit(state):
            s, e, n, v, fire = state
            for o in [o for o in shown if s <= o[0] and o[1] <= e]:
                shown.remove(o)
                out.append((key, *o, fire, -1))
            shown.append((s, e, n, v))
            out.append((key, s, e, n, v, fire, 1))
            state[4] = None

        def due(upto):
            for state in sorted((x for x in live if x[4] is not None and (upto is None or x[4] < upto)), key=lambda x: x[4]):
                emit(state)

        for _, _, v, t, a in mine:
            due(a)
            s, e, n, total = t, t + gap, 1, v
            for x in [x for x in live if x[0] < t + gap and t < x[1]]:
                live.remove(x)
                s, e, n, total = min(s, x[0]), max(e, x[1]), n + x[2], total + x[3]
            p, b = passes(e), -(-a // period) * period
            live.append([s, e, n, total, b if p is None else min(b, p) if a <= p else a])
        due(None)
    return sorted(out)


@pytest.mark.parametrize("seed", range(4))
def test_sessions_as_simulated(spark, seed):
    rows, df = elements(spark, seed)
    p = session_panes(df, ["key"], "90 seconds", triggers.early_late("2 minutes"), refine.RETRACTING, clock.BoundedDelay("1 minute"), "cents")
    got = sorted((r["key"], r["win_start"], r["win_end"], r["n"], r["total"], r["fire_time"], r["sign"]) for r in p.collect())
    assert got == simulate_sessions(rows, micros("90 seconds"), 2 * MIN, MIN)
    assert any(g[-1] < 0 for g in got)


@pytest.mark.parametrize("seed", range(2))
def test_both_compilers_agree(spark, seed):
    _, df = elements(spark, seed)
    wm = clock.BoundedDelay("1 minute")
    for column, automaton in ((triggers.early_late("2 minutes"), triggers.EarlyLateAutomaton("2 minutes")), (triggers.Repeat(triggers.AfterCount(3)), triggers.CountAutomaton(3))):
        a, b = (sorted(map(tuple, windowed_panes(df, ["key"], windows.Fixed("5 minutes"), t, refine.RETRACTING, CENTS, wm).select("key", "win_start", "fire_time", "timing", "sign", "n", "total").collect())) for t in (column, automaton))
        assert a == b


def test_modes_and_baselines_agree(spark):
    _, df = elements(spark, 9)
    fixed, wm = windows.Fixed("5 minutes"), clock.BoundedDelay("1 minute")
    run = lambda mode: windowed_panes(df, ["key"], fixed, triggers.Repeat(triggers.Every("3 minutes")), mode, CENTS, wm)
    batch = fixed.assign(df).groupBy("key", "win_start", "win_end").agg(F.count("*").alias("n"), F.sum("cents").alias("total"))
    finals = {"d": sinks.additive(run(refine.DISCARDING), ["key"], ["n", "total"]), "a": sinks.latest(run(refine.ACCUMULATING), ["key"]).select("key", "win_start", "win_end", "n", "total"), "r": sinks.signed(run(refine.RETRACTING), ["key", "win_start", "win_end"], ["n", "total"])}
    for out in finals.values():
        assert tuple(measures.same_final(out, batch).first()) == (0, 0)
    same = baselines.batch_on_stream(df, ["key"], CENTS).select("key", "n", "total")
    assert tuple(measures.same_final(same, baselines.classic_batch(df, ["key"], CENTS)).first()) == (0, 0)
    # dropping late elements and adding them up elsewhere gives the final result
    patched = baselines.patch_late(df, ["key"], fixed, clock.BatchEnd(), "cents")
    assert tuple(measures.same_final(patched, batch.select("key", "win_start", "total")).first()) == (0, 0)


def test_late_and_on_time_are_all(spark):
    rows, df = elements(spark, 3)
    marked = {r["event_id"]: r["lateness"] for r in clock.mark_late(df, "1 minute", bucket=7 * MIN).collect()}
    for i, _, _, t, a in rows:
        seen = [r[3] for r in rows if r[4] < a]
        assert marked[i] == max(0, max(seen) - MIN - t if seen else 0)
    assert measures.late(clock.mark_late(element.stamp_arrival(df), 0)).first()["late"] == 0


def test_passes_as_defined(spark):
    rows, df = elements(spark, 5)
    ends = spark.createDataFrame([(k * MIN // 3,) for k in range(-2, 80)], "win_end long")
    for bucket in (MIN, 7 * MIN, 1000 * MIN):
        got = {r["win_end"]: r["pass_time"] for r in clock.threshold_pass(df, ends, F.col("event_time") - MIN, bucket).collect()}
        assert got == {r[0]: bounded_pass(rows, MIN)(r[0]) for r in ends.collect()}
    perfect = {r["win_end"]: r["pass_time"] for r in clock.Perfect().pass_times(df, ends).collect()}
    assert perfect == {e: max((a for *_, t, a in rows if t < e), default=None) for (e,) in ends.collect()}


def plain_automaton(rows, step, start, timer=lambda s: None):
    """Panes of an automaton by key, with their elements."""
    out = []
    for key in {r[0] for r in rows}:
        state, pane = start, []
        for r in sorted((r for r in rows if r[0] == key), key=lambda r: (r[1], r[2])):
            state, closes, ran_out = step(state, r)
            if ran_out is not None:
                out.append((key, ran_out, pane))
                pane = []
            pane = [*pane, r]
            if closes:
                out.append((key, r[1], pane))
                pane, state = [], start
        if pane and timer(state) is not None:
            out.append((key, timer(state), pane))
    return sorted((k, f, len(p), sum(x[3] for x in p)) for k, f, p in out)


def test_automata_as_plain_python(spark, sf):
    e = io.events(spark, sf).collect()
    users = [(r["user_id"], r["arrival_time"], r["event_id"], r["cents"], r["event_type"]) for r in e]
    delay = micros("6 hours")
    after = lambda s, r: (r[1] + delay, False, s) if s is not None and r[1] > s else (s if s is not None else r[1] + delay, False, None)
    assert sorted(map(tuple, workloads.t03a_after_delay(spark, sf).collect())) == plain_automaton(users, after, None, lambda s: s)
    pattern = lambda s, r: ((), True, None) if (s := (*s, r[4])[-3:]) == ("view", "click", "purchase") else (s, False, None)
    assert sorted(map(tuple, workloads.t08_on_pattern(spark, sf).collect())) == plain_automaton(users, pattern, ())
    large = lambda s, r: (0, True, None) if s + r[3] > 1_000_000 else (s + r[3], False, None)
    types = [(r[4], *r[1:]) for r in users]
    assert sorted(map(tuple, workloads.t09_on_condition(spark, sf).collect())) == plain_automaton(types, large, 0)
    docs = [(r["source"], r["doc_id"], r["doc_id"], r["n_chars"]) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    full = lambda s, r: (0, True, None) if s + r[3] >= 20_000 else (s + r[3], False, None)
    assert sorted(map(tuple, workloads.x29_bytes_reset(spark, sf).collect())) == plain_automaton(docs, full, 0)


def test_edges(spark):
    assert micros("1 hour 30 minutes") == 5_400_000_000 and micros(7) == 7
    with pytest.raises(ValueError):
        micros("soon")
    row = spark.range(1).select(floor_to(F.lit(-1), 10).alias("f"), ceil_to(F.lit(-11), 10).alias("c"), ceil_to(F.lit(20), 10).alias("same")).first()
    assert tuple(row) == (-10, -10, 20)
    _, df = elements(spark, 1, n=5)
    none = df.limit(0)
    for s in (windows.GlobalWindow(), windows.Fixed("1 minute"), windows.Sliding("2 minutes", "1 minute"), windows.Sessions("1 minute")):
        assert windowed_panes(none, ["key"], s, triggers.early_late("1 minute"), refine.RETRACTING, [c.sum_("cents")], clock.BoundedDelay(0)).count() == 0
    odd = spark.createDataFrame([(1, None, 2, -5 * MIN, 0), (2, None, 3, -5 * MIN, 0), (3, "a", None, MIN, MIN)], "event_id long, key string, cents long, event_time long, arrival_time long")
    p = windowed_panes(odd, ["key"], windows.Fixed("1 minute"), triggers.Repeat(triggers.Every("1 minute")), refine.ACCUMULATING, CENTS)
    assert sorted((r["key"] or "", r["win_start"], r["n"], r["total"] or 0) for r in p.collect()) == [("", -5 * MIN, 2, 5), ("a", MIN, 1, 0)]
    with pytest.raises(ValueError):
        validate_deterministic([F.rand()])
    validate_deterministic([F.col("x") + 1])


def test_moves_in_event_time(spark):
    df = spark.createDataFrame([(1, 10, 5), (2, 3, 5)], "event_id int, event_time long, wm long")
    back = F.col("event_time") - 1
    assert [r["is_late"] for r in element.with_event_time(df, back, "mark", "wm").orderBy("event_id").collect()] == [False, True]
    assert element.with_event_time(df, back, "drop", "wm").count() == 1
    with pytest.raises(Exception):
        element.with_event_time(df, back, "error", "wm").collect()


def test_retraction_reaches_another_group(spark):
    """A session that changes its group between emissions must leave the old one."""
    rows = [("u1", "ad1", 10, 1), ("u1", "ad1", 10, -1), ("u1", "ad2", 90, 1), ("u2", "ad1", 20, 1)]
    df = spark.createDataFrame(rows, "user string, item string, len long, sign int")
    assert sorted(map(tuple, refine.net(df, ["item"], ["len"]).collect())) == [("ad1", 1, 20), ("ad2", 1, 90)]
    assert sorted(map(tuple, refine.counted_values(df, ["item"], "len").collect())) == [("ad1", 20, 1), ("ad2", 90, 1)]


def test_plans_stay_in_the_jvm(spark, sf):
    for q in (workloads.x12_fixed_watermark, workloads.x13_partials, workloads.x02_sliding, workloads.x03_sessions_30m):
        assert measures.plan_shape(q(spark, sf))["python"] == 0


def test_window_ranges_reach_the_scan(spark, sf):
    plan = io.events(spark, sf, 1_704_844_800_000_000, 1_705_708_800_000_000)._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(ts" in plan and "LessThan(ts" in plan and "props" not in plan


def test_windows_by_trigger(spark):
    """Tuple and processing-time windows are global windows with a trigger."""
    _, df = elements(spark, 2)
    for (s, t, m), truth in ((tuple_window(4), baselines.tuple_only(df, ["key"], 4, CENTS).where("n = 4")), (proc_time_window(MIN), baselines.proc_time_only(df.withColumn("arrival_time", F.col("arrival_time") - 1), ["key"], MIN, CENTS))):
        got = windowed_panes(df, ["key"], s, t, m, CENTS)
        assert sorted((r["key"], r["n"], r["total"]) for r in got.collect()) == sorted((r["key"], r["n"], r["total"]) for r in truth.collect())


def test_asof_and_interval(spark):
    a = spark.createDataFrame([("k", 5), ("k", 1), ("j", 5)], "key string, t long")
    b = spark.createDataFrame([("k", 4, "x"), ("k", 5, "y"), ("k", 9, None)], "key string, u long, v string")
    assert sorted(map(str, map(tuple, relops.asof(a, b, "t", "u", ["v"], ["key"]).collect()))) == sorted(map(str, [("k", 5, "y"), ("k", 1, None), ("j", 5, None)]))
    assert sorted(map(str, map(tuple, relops.asof(a, b, "t", "u", ["v"], ["key"], "next").collect()))) == sorted(map(str, [("k", 5, "y"), ("k", 1, "x"), ("j", 5, None)]))


def test_formats_and_sinks(spark, tmp_path):
    df = spark.createDataFrame([(1, "a"), (2, "b")], "x int, y string")
    for fmt in ("csv", "json", "orc", "parquet"):
        df.write.format(fmt).save(f"{tmp_path}/{fmt}")
        assert sorted(map(tuple, io.load_any(spark, f"{tmp_path}/{fmt}", fmt, "x int, y string").collect())) == [(1, "a"), (2, "b")]
    panes = spark.createDataFrame([(0, 1), (micros("1 day"), 2)], "win_start long, n int")
    sinks.partitioned(panes, f"{tmp_path}/days")
    sinks.partitioned(panes.where("n = 2").withColumn("n", F.lit(5)), f"{tmp_path}/days")
    assert sorted(r["n"] for r in spark.read.parquet(f"{tmp_path}/days").collect()) == [1, 5]


def test_stream_recovers_from_its_checkpoint(spark, sf, tmp_path):
    """A run over half of the rounds, and another over the rest, give what one run gives."""
    import os
    import shutil

    out = f"{tmp_path}/replay"
    io.replay(io.events(spark, sf), "8 days", f"file://{out}")
    files = sorted(f for f in os.listdir(f"{out}/rounds") if f.endswith(".parquet"))
    os.makedirs(f"{tmp_path}/live")

    def feed(names):
        for f in names:
            shutil.copy2(f"{out}/rounds/{f}", f"{tmp_path}/live/{f}")

    def run():
        with stateful.with_rocks(spark):
            return microbatch.run(stateful.panes(io.file_stream(spark, f"{tmp_path}/live", microbatch.ELEMENTS), "event_type", "1 day", "round", refine.RETRACTING), f"file://{tmp_path}/run", "update")

    feed(files[:2])
    run()
    feed(files[2:])
    got = sinks.signed(run(), ["key", "win_start"], ["n", "total"])
    want = windows.Fixed("1 day").assign(io.events(spark, sf)).groupBy(F.col("event_type").alias("key"), "win_start").agg(F.count("*").alias("n"), F.sum("cents").alias("total"))
    assert tuple(measures.same_final(got, want).first()) == (0, 0)


def test_stateful_watermark_panes(spark, sf, tmp_path):
    io.replay(io.events(spark, sf), "4 days", f"file://{tmp_path}")
    with stateful.with_rocks(spark):
        out = microbatch.run(stateful.panes(io.file_stream(spark, f"file://{tmp_path}/rounds", microbatch.ELEMENTS), "event_type", "1 day", "watermark", refine.RETRACTING), f"file://{tmp_path}/run", "update").collect()
    per = {}
    for r in out:
        per.setdefault((r["key"], r["win_start"]), []).append(r)
    assert {r["timing"] for r in out} >= {"ON_TIME"}
    for rows in per.values():
        assert sum(r["timing"] == "ON_TIME" for r in rows) == 1
        assert sum(r["sign"] for r in rows) == 1
