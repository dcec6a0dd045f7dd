"""State that doesn't grow, passes without sorts of elements, ranks by histograms, uncombining."""

import random
from types import SimpleNamespace

import pytest
from pyspark.sql import functions as F

from chronopane.functions import combine as c
from chronopane.operators import clock, refine, relops, triggers, windows
from chronopane.plans.api import windowed_panes
from chronopane.plans.engines import NotOnThisEngine
from chronopane.sources import io
from chronopane.streaming import microbatch
from chronopane.streaming.stateful import PaneProcessor


class Handle:
    """A state store and timers in memory."""

    def __init__(self):
        self.state, self.timers = {}, set()

    def getMapState(self, *_):
        s = self.state
        return SimpleNamespace(iterator=lambda: iter(list(s.items())), updateValue=s.__setitem__, removeKey=lambda k: s.pop(k, None))

    def registerTimer(self, ms):
        self.timers.add(ms)


@pytest.mark.parametrize("merging", [False, True])
@pytest.mark.parametrize("trigger", ["round", "watermark"])
def test_state_is_collected_at_the_horizon(merging, trigger):
    rng = random.Random(1)
    size, delay, lateness = 60_000_000, 30_000_000, 300_000_000
    p, h = PaneProcessor(["key"], size, merging, trigger, refine.RETRACTING, delay, lateness), Handle()
    p.init(h)
    wm, most, net, kept, counts = 0, 0, {}, [], 0
    values = lambda: SimpleNamespace(getCurrentWatermarkInMs=lambda: wm)

    def take(rows):
        for r in rows:
            k = (r.win_start, r.win_end)
            a = net.setdefault(k, [0, 0])
            a[0] += r.sign
            a[1] += r.sign * r.n
    for step in range(400):
        times = [step * 40_000_000 + rng.randrange(-250_000_000, 40_000_000) for _ in range(3)]
        rows = [SimpleNamespace(event_time=t, cents=1) for t in times if t > 0 and t // 1000 >= wm]
        counts += len(rows)
        take(p.handleInputRows((None,), iter(rows), values()))
        most = max([most, *(r.event_time for r in rows)])
        wm = max(wm, (most - lateness) // 1000)
        for ms in sorted(t for t in h.timers if t <= wm):
            h.timers.discard(ms)
            take(p.handleExpiredTimer((None,), values(), SimpleNamespace(getExpiryTimeInMs=lambda ms=ms: ms)))
        kept.append(len(h.state))
    assert max(kept[200:]) <= max(kept[20:200]) + 3 and max(kept) < 20 and len(h.timers) < 40
    assert {v[0] for v in net.values()} <= {0, 1}
    if trigger == "round":
        assert sum(v[1] for v in net.values()) == counts


def test_what_an_engine_lacks_it_says(spark, tmp_path):
    io.replay(spark.range(10).select(F.col("id").alias("event_id"), F.lit(1).cast("long").alias("user_id"), F.lit("a").alias("event_type"), F.lit(1).cast("long").alias("cents"), F.col("id").alias("event_time"), F.col("id").alias("arrival_time")), 5, f"file://{tmp_path}")
    s = io.file_stream(spark, f"file://{tmp_path}/rounds", microbatch.ELEMENTS)
    wm = clock.BoundedDelay(1)
    args = (s, ["user_id"], windows.Fixed(5), triggers.early_late(5), refine.RETRACTING, [c.count_()], wm)
    for changed, engine in (((*args[:3], triggers.Repeat(triggers.AfterCount(2)), *args[4:]), "stateful"), (args, "microbatch"), ((*args[:5], [c.max_("cents")], wm), "stateful")):
        with pytest.raises(NotOnThisEngine):
            windowed_panes(*changed, allowed_lateness=5, engine=engine)
    with pytest.raises(NotOnThisEngine):
        windowed_panes(*args, engine="stateful")
    with pytest.raises(ValueError, match="bound between"):
        relops.stream_join(s, s, F.col("user_id") == F.col("user_id"), "t1", "t2", "1 day", "left_outer")


def random_elements(spark, seed, n=300):
    rng = random.Random(seed)
    rows = [(i, t := rng.randrange(-500, 5000), t + int(rng.expovariate(0.01))) for i in range(n)]
    return rows, spark.createDataFrame(rows, "event_id long, event_time long, arrival_time long")


@pytest.mark.parametrize("mark, best", [(clock.BoundedDelay(30), lambda rows, x: min((a for _, t, a in rows if t - 30 >= x), default=None)), (clock.Perfect(), lambda rows, x: max((a for _, t, a in rows if t < x), default=None))])
def test_passes_on_and_off_a_grid(spark, mark, best):
    rows, e = random_elements(spark, 2)
    ends = spark.createDataFrame([(x,) for x in range(-1000, 7000, 50)], "win_end long")
    want = {x: best(rows, x) for x in range(-1000, 7000, 50)}
    for grid in ((50, 0), (25, 0), None):
        assert {r["win_end"]: r["pass_time"] for r in mark.pass_times(e, ends, grid).collect()} == want


def test_passes_of_aligned_windows_sort_no_elements(spark):
    e = random_elements(spark, 3)[1]
    df = windows.Fixed(50).assign(e)
    plan = clock.BoundedDelay(30).pass_times(e, df, (50, 0))._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "CartesianProduct" not in plan and "Join" not in plan


def test_ranks_by_histogram(spark):
    rng = random.Random(4)
    rows = [(rng.choice("abc"), rng.choice([1, 5_000_000_000, rng.randrange(10**11)])) for _ in range(500)] + [("d", 7), ("e", None)]
    e = spark.createDataFrame(rows, "k string, arrival_time long")
    for q in (0.0, 0.3, 0.5, 0.95, 1.0):
        got = {r["k"]: r["arrival_time"] for r in clock.grouped_rank(e, ["k"], q).collect()}
        want = {r["k"]: r["x"] for r in e.where("arrival_time is not null").groupBy("k").agg(F.expr(f"percentile_disc({q}) WITHIN GROUP (ORDER BY arrival_time)").cast("long").alias("x")).collect()}
        assert got == want


def test_uncombine_equals_recomputing(spark):
    rng = random.Random(5)
    rows, left = [], []
    for i in range(300):
        key, v = rng.choice([None, "a", "b"]), rng.randrange(50)
        rows.append((key, v, i, 1))
        if rng.random() < 0.4:
            rows.append((key, v, i, -1))
        else:
            left.append((key, v, i))
    schema = "key string, v long, event_time long"
    aggs = [c.count_(), c.sum_("v"), c.mean_("v"), c.variance_("v"), c.min_("v"), c.max_("v"), c.distinct_("v"), c.top_("v", 3), c.quantile_("v", 0.5), c.first_("v"), c.collect_("v")]
    got = refine.regroup(spark.createDataFrame(rows, schema + ", sign int"), ["key"], aggs, ["v", "event_time"])
    d = spark.createDataFrame(left, schema).groupBy("key").agg(*[a for x in aggs for a in x.aggregates()]).select("key", *[x.result() for x in aggs])
    assert sorted(map(repr, (r.asDict() for r in got.select(d.columns).collect()))) == sorted(map(repr, (r.asDict() for r in d.collect())))


def test_sketched_quantile(spark):
    e = spark.range(10_000).select((F.col("id") % 2).alias("k"), F.col("id").alias("v"))
    q = c.sketched_quantile_("v", 0.5)
    got = e.groupBy("k").agg(*q.aggregates()).select("k", q.result()).collect()
    assert all(abs(r["quantile"] - 5000) < 400 for r in got)
