"""The experiments, re-expressed on the given tables, each with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import baselines, measures
from .functions import combine as c
from .functions.micros import instant, micros
from .operators import clock, element, refine, relops, triggers, windows
from .plans.api import early_stop, windowed_panes
from .plans.islands import session_panes
from .registry import QUERIES, SQL, query
from .sources import io, sinks

HOUR, DAY = micros("1 hour"), micros("1 day")
CENTS = [c.count_(), c.sum_("cents")]
WM = clock.BoundedDelay("1 hour")
SESSION = "6 hours"

#: Elements with their arrival, for the SQL side.
ARR = """arr AS (SELECT event_id, user_id, event_type, CAST(round(value * 100) AS BIGINT) AS cents, epoch_us(ts) AS et,
  epoch_us(ts) + 1000000 * (CASE WHEN event_id * 7919 % 100 < 80 THEN (event_id % 1000003) * 104729 % 120
    WHEN event_id * 7919 % 100 < 95 THEN 120 + (event_id % 1000003) * 1299709 % 3480
    WHEN event_id * 7919 % 100 < 99 THEN 3600 + (event_id % 1000003) * 15485863 % 39600
    ELSE 86400 + (event_id % 1000003) * 32452843 % 172800 END) AS arv FROM events)"""


def fixed_sql(size: int, time: str = "et") -> str:
    """Elements in fixed windows: ``ws``, ``we``."""
    return f"w AS (SELECT *, {time} - {time} % {size} AS ws, {time} - {time} % {size} + {size} AS we FROM arr)"


def pass_sql(delay: int = HOUR, where: str = "true") -> str:
    """When a bounded-delay watermark passes each end of ``w``."""
    return f"p AS (SELECT we, (SELECT min(a.arv) FROM arr a WHERE {where} AND a.et - {delay} >= e.we) AS pt FROM (SELECT DISTINCT we FROM w) e)"


def up(x: str, size: int) -> str:
    """Next multiple of a size, for positive instants."""
    return f"((({x}) + {size} - 1) // {size} * {size})"


EARLY_LATE = lambda p: f"CASE WHEN pt IS NULL THEN {up('arv', p)} WHEN arv <= pt THEN least({up('arv', p)}, pt) ELSE arv END"
TIMING = "CASE WHEN pt IS NULL OR fire < pt THEN 'EARLY' WHEN fire = pt THEN 'ON_TIME' ELSE 'LATE' END"


def panes_sql(keys: str, ws: str, pt: str, fire: str, mode: str, extra: str = "", source: str = "w LEFT JOIN p USING (we)") -> str:
    """Panes as a table ``q``: keys, ws, fire, timing, idx, n, total."""
    by = ", ".join(x for x in (keys, ws) if x)
    part = f"PARTITION BY {by}"
    run = f"OVER ({part} ORDER BY fire)" if mode != "discarding" else ""
    total = (lambda x: f"CAST(sum({x}) {run} AS BIGINT)") if run else (lambda x: x)
    return f"""f AS (SELECT *, {fire} AS fire FROM {source} {extra}),
g AS (SELECT {by}, fire, {pt} AS pt, CAST(count(*) AS BIGINT) AS n, CAST(sum(cents) AS BIGINT) AS total FROM f WHERE fire IS NOT NULL GROUP BY ALL),
q AS (SELECT {by}, fire, {TIMING} AS timing, CAST(row_number() OVER ({part} ORDER BY fire) - 1 AS INT) AS idx, {total('n')} AS n, {total('total')} AS total FROM g)"""


def shown(panes: DataFrame, *more: str) -> DataFrame:
    return panes.select(*more, "fire_time", "pane_index", "timing", "n", "total")


# ---- what and where -------------------------------------------------------------------------


@query("SELECT prefix, count(*) AS n, CAST(sum(p_size) AS BIGINT) AS sizes FROM (SELECT unnest(list_transform(range(1, length(p_name) + 1), lambda i: p_name[1:i])) AS prefix, p_size FROM part) GROUP BY 1")
def x01_prefix_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = io.load(spark, sf_dir, "part", ["p_name", "p_size"])
    return element.expand_prefixes(parts, "p_name").groupBy(F.col("p_name").alias("prefix")).agg(F.count("*").alias("n"), F.sum("p_size").alias("sizes"))


@query(f"WITH {ARR} SELECT event_type, ws AS win_start, ws + {2 * HOUR} AS win_end, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM (SELECT *, unnest([et - et % {HOUR}, et - et % {HOUR} - {HOUR}]) AS ws FROM arr) GROUP BY ALL")
def x02_sliding(spark, sf_dir):
    return windows.Sliding("2 hours", "1 hour").aggregate(io.events(spark, sf_dir), ["event_type"], CENTS)


def sessions_sql(gap: int) -> str:
    """Element-level islands ``s`` of final sessions by user."""
    return f"""l AS (SELECT *, CASE WHEN et - lag(et) OVER (PARTITION BY user_id ORDER BY et) < {gap} THEN 0 ELSE 1 END AS new FROM arr),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY et) AS island FROM l),
fin AS (SELECT user_id, island, min(et) AS win_start, max(et) + {gap} AS win_end, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total, arg_max(event_type, (et, event_id)) AS last FROM s GROUP BY ALL)"""


@query(f"WITH {ARR}, {sessions_sql(HOUR // 2)} SELECT user_id, win_start, win_end, n, total FROM fin")
def x03_sessions_30m(spark, sf_dir):
    return windows.Sessions("30 minutes").aggregate(io.events(spark, sf_dir), ["user_id"], CENTS)


@query(f"WITH {ARR}, {sessions_sql(6 * HOUR)} SELECT user_id, win_start, win_end, n, total, win_end AS event_time FROM fin")
def x03_sessions_6h(spark, sf_dir):
    """The five steps: assign, drop times, group, coalesce, regroup and stamp."""
    out = windows.group_windows(io.events(spark, sf_dir), ["user_id"], windows.Sessions(SESSION), [F.count("*").alias("n"), F.sum("cents").alias("total")])
    return out.select("user_id", "win_start", "win_end", "n", "total", "event_time")


@query(f"WITH {ARR}, {sessions_sql(6 * HOUR)} SELECT user_id, win_start, win_end, n, total FROM fin")
def x03_sessions_native(spark, sf_dir):
    return windows.Sessions(SESSION).native(io.events(spark, sf_dir), ["user_id"], [F.count("*").alias("n"), F.sum("cents").alias("total")])


@query(f"""WITH {ARR}, g AS (SELECT *, et + CASE WHEN event_type = 'view' THEN {12 * HOUR} ELSE {3 * HOUR} END AS e FROM arr),
l AS (SELECT *, CASE WHEN et < max(e) OVER (PARTITION BY user_id ORDER BY et ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) THEN 0 ELSE 1 END AS new FROM g),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY et) AS island FROM l)
SELECT user_id, min(et) AS win_start, max(e) AS win_end, count(*) AS n FROM s GROUP BY user_id, island""")
def x03_sessions_dynamic_gap(spark, sf_dir):
    gap = F.when(F.col("event_type") == "view", 12 * HOUR).otherwise(3 * HOUR)
    s = windows.Sessions(gap)
    e = s.islands(s.assign(io.events(spark, sf_dir)), ["user_id"])
    return e.groupBy("user_id", "island").agg(F.min("win_start").alias("win_start"), F.max("win_end").alias("win_end"), F.count("*").alias("n")).drop("island")


@query(f"""WITH {ARR}, l AS (SELECT *, CASE WHEN et - lag(et) OVER (PARTITION BY user_id ORDER BY et) < {6 * HOUR} AND lag(event_type) OVER (PARTITION BY user_id ORDER BY et) <> 'purchase' THEN 0 ELSE 1 END AS new FROM arr),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY et) AS island FROM l)
SELECT user_id, min(et) AS win_start, max(et) + {6 * HOUR} AS win_end, count(*) AS n FROM s GROUP BY user_id, island""")
def x03_sessions_until_marker(spark, sf_dir):
    """A strategy of the user's own: a purchase ends the session."""
    s = windows.SessionsUntil(SESSION, ends=F.col("event_type") == "purchase")
    e = s.islands(s.assign(io.events(spark, sf_dir)), ["user_id"])
    return e.groupBy("user_id", "island").agg(F.min("win_start").alias("win_start"), F.max("win_end").alias("win_end"), F.count("*").alias("n")).drop("island")


@query(f"WITH {ARR} SELECT user_id, CAST(sum(cents) AS BIGINT) AS total FROM arr GROUP BY 1")
def x04_keyed_sum(spark, sf_dir):
    return element.keyed_sum(io.events(spark, sf_dir), ["user_id"], "cents")


@query(f"WITH {ARR} SELECT user_id, CAST(sum(cents) AS BIGINT) AS total, (SELECT max(arv) FROM arr) AS fire_time FROM arr GROUP BY 1")
def x05_batch_total(spark, sf_dir):
    return baselines.batch_on_stream(io.events(spark, sf_dir), ["user_id"], [c.sum_("cents")]).select("user_id", "total", "fire_time")


@query(f"WITH {ARR} SELECT user_id, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM arr GROUP BY 1")
def b01_classic_batch(spark, sf_dir):
    return baselines.classic_batch(io.events(spark, sf_dir), ["user_id"], CENTS)


# ---- when and how ---------------------------------------------------------------------------


def global_periodic(spark, sf_dir, mode):
    return windowed_panes(io.events(spark, sf_dir), ["user_id"], windows.GlobalWindow(), triggers.Repeat(triggers.Every("1 day")), mode, CENTS).select("user_id", "fire_time", "pane_index", "n", "total")


def periodic_sql(mode: str) -> str:
    return f"WITH {ARR}, {panes_sql('user_id', '', 'NULL', up('arv', DAY), mode, source='arr')} SELECT user_id, fire AS fire_time, idx AS pane_index, n, total FROM q"


@query(periodic_sql("accumulating"))
def x06_periodic_acc(spark, sf_dir):
    return global_periodic(spark, sf_dir, refine.ACCUMULATING)


@query(periodic_sql("discarding"))
def x07_periodic_disc(spark, sf_dir):
    return global_periodic(spark, sf_dir, refine.DISCARDING)


@query(f"WITH {ARR} SELECT event_type, arv - arv % {DAY} AS win_start, count(*) AS n, 0::BIGINT AS late FROM arr GROUP BY ALL")
def x08_arrival_stamped(spark, sf_dir):
    e = clock.mark_late(element.stamp_arrival(io.events(spark, sf_dir)), 0)
    return windows.Fixed("1 day").assign(e).groupBy("event_type", "win_start").agg(F.count("*").alias("n"), F.count_if("is_late").alias("late"))


@query(f"""WITH {ARR}, r AS (SELECT *, (row_number() OVER (PARTITION BY user_id ORDER BY arv, event_id) - 1) // 10 AS idx FROM arr)
SELECT user_id, CAST(idx AS INT) AS pane_index, max(arv) AS fire_time, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM r GROUP BY user_id, idx HAVING count(*) = 10""")
def x09_count10_disc(spark, sf_dir):
    return windowed_panes(io.events(spark, sf_dir), ["user_id"], windows.GlobalWindow(), triggers.Repeat(triggers.AfterCount(10)), refine.DISCARDING, CENTS).select("user_id", "pane_index", "fire_time", "n", "total")


@query(f"""WITH {ARR}, r AS (SELECT *, (row_number() OVER (ORDER BY arv, event_id) - 1) // 100 AS pane FROM arr)
SELECT CAST(pane AS BIGINT) AS pane, max(arv) AS fire_time, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM r GROUP BY pane HAVING count(*) = 100""")
def x09_count100_one_key(spark, sf_dir):
    """Panes of 100 elements of all users together: one hot key, ranked in two levels."""
    ranked = relops.bucketed_rank(io.events(spark, sf_dir).withColumn("all", F.lit(1)), ["all"], "arrival_time", ["event_id"], "6 hours")
    panes = ranked.groupBy(F.floor((F.col("rank") - 1) / 100).cast("long").alias("pane"))
    return panes.agg(F.max("arrival_time").alias("fire_time"), F.count("*").alias("n"), F.sum("cents").alias("total")).where("n = 100")


@query(f"WITH {ARR}, {fixed_sql(2 * HOUR)} SELECT event_type, ws AS win_start, (SELECT max(arv) FROM arr) AS fire_time, CAST(dense_rank() OVER (ORDER BY ws) AS BIGINT) AS closes, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM w GROUP BY event_type, ws")
def x10_fixed_batch(spark, sf_dir):
    return baselines.batch_windows(io.events(spark, sf_dir), ["event_type"], windows.Fixed("2 hours"), CENTS).select("event_type", "win_start", "fire_time", "closes", "n", "total")


@query(f"WITH {ARR}, {fixed_sql(DAY)}, {panes_sql('user_id', 'ws', 'NULL', up('arv', 6 * HOUR), 'accumulating', source='w')} SELECT user_id, ws AS win_start, fire AS fire_time, idx AS pane_index, n, total FROM q")
def x11_microbatch(spark, sf_dir):
    return baselines.micro_batch(io.events(spark, sf_dir), ["user_id"], windows.Fixed("1 day"), "6 hours", CENTS).select("user_id", "win_start", "fire_time", "pane_index", "n", "total")


AFTER_PASS = "CASE WHEN pt IS NOT NULL THEN greatest(arv, pt) END"
PANES = "SELECT {keys}, ws AS win_start, fire AS fire_time, idx AS pane_index, timing, n, total FROM q"


@query(f"WITH {ARR}, {fixed_sql(2 * HOUR)}, {pass_sql()}, {panes_sql('event_type', 'ws', 'pt', AFTER_PASS, 'accumulating')} " + PANES.format(keys="event_type"))
def x12_fixed_watermark(spark, sf_dir):
    return shown(baselines.streaming_wm(io.events(spark, sf_dir), ["event_type"], windows.Fixed("2 hours"), WM, CENTS), "event_type", "win_start")


@query(f"WITH {ARR}, {fixed_sql(DAY)}, {pass_sql()}, {panes_sql('user_id', 'ws', 'pt', EARLY_LATE(6 * HOUR), 'accumulating')} " + PANES.format(keys="user_id"))
def x13_partials(spark, sf_dir):
    return shown(baselines.streaming_partials(io.events(spark, sf_dir), ["user_id"], windows.Fixed("1 day"), "6 hours", WM, CENTS), "user_id", "win_start")


def session_rows(spark, sf_dir, mode=refine.RETRACTING, last=None):
    return session_panes(io.events(spark, sf_dir), ["user_id"], SESSION, triggers.early_late("1 day"), mode, WM, "cents", last=last)


#: Sessions rebuilt at every arrival from what has arrived: states, when each is replaced, fires and is taken back.
SNAPSHOTS = f"""snap AS (SELECT o.event_id AS id, o.arv AS birth, o.user_id, a.et, a.event_id, a.cents, a.event_type, a.event_id = o.event_id AS own
  FROM arr o JOIN arr a ON a.user_id = o.user_id AND (a.arv, a.event_id) <= (o.arv, o.event_id) AND abs(a.et - o.et) <= {40 * DAY}),
sl AS (SELECT *, CASE WHEN et - lag(et) OVER (PARTITION BY id ORDER BY et) < {6 * HOUR} THEN 0 ELSE 1 END AS new FROM snap),
si AS (SELECT *, sum(new) OVER (PARTITION BY id ORDER BY et) AS island FROM sl),
st AS (SELECT id, user_id, any_value(birth) AS birth, min(et) AS ws, max(et) + {6 * HOUR} AS we, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total, max(cents) AS most, arg_max(event_type, (et, event_id)) AS last FROM si GROUP BY id, user_id, island HAVING bool_or(own)),
w AS (SELECT DISTINCT we FROM st),
{pass_sql()},
sd AS (SELECT st.*, p.pt, (SELECT min(x.birth) FROM st x WHERE x.user_id = st.user_id AND (x.birth, x.id) > (st.birth, st.id) AND x.ws <= st.ws AND x.we >= st.we) AS death FROM st JOIN p USING (we)),
sf AS (SELECT *, birth AS arv, CASE WHEN pt IS NULL THEN {up('birth', DAY)} WHEN birth <= pt THEN least({up('birth', DAY)}, pt) ELSE birth END AS fire FROM sd),
em AS (SELECT *, {TIMING} AS timing FROM sf WHERE death IS NULL OR fire < death),
tb AS (SELECT o.id, min(x.fire) AS fire FROM em o JOIN em x ON x.user_id = o.user_id AND x.fire > o.fire AND x.ws <= o.ws AND x.we >= o.we GROUP BY o.id),
signed AS (SELECT user_id, ws AS win_start, we AS win_end, fire AS fire_time, timing, n, total, last, 1 AS sign, 1 AS seq FROM em
  UNION ALL SELECT o.user_id, o.ws, o.we, tb.fire, (SELECT any_value(x.timing) FROM em x WHERE x.user_id = o.user_id AND x.fire = tb.fire AND x.ws <= o.ws AND x.we >= o.we), o.n, o.total, o.last, -1, 0 FROM tb JOIN em o USING (id))"""


@query(f"WITH {ARR}, {SNAPSHOTS} SELECT user_id, win_start, win_end, fire_time, timing, n, total, sign, seq FROM signed")
def x14_sessions_retract(spark, sf_dir):
    return session_rows(spark, sf_dir).select("user_id", "win_start", "win_end", "fire_time", "timing", "n", "total", "sign", "seq")


@query(f"WITH {ARR}, {SNAPSHOTS} SELECT user_id, ws AS win_start, we AS win_end, fire AS fire_time, n, total FROM em")
def x14_sessions_acc(spark, sf_dir):
    return session_rows(spark, sf_dir, refine.ACCUMULATING).select("user_id", "win_start", "win_end", "fire_time", "n", "total")


@query(f"""WITH {ARR}, {SNAPSHOTS},
taken AS (SELECT o.user_id, tb.fire, (SELECT any_value(x.id) FROM em x WHERE x.user_id = o.user_id AND x.fire = tb.fire AND x.ws <= o.ws AND x.we >= o.we) AS byid, o.n, o.total FROM tb JOIN em o USING (id)),
g AS (SELECT byid AS id, CAST(sum(n) AS BIGINT) AS gn, CAST(sum(total) AS BIGINT) AS gt FROM taken GROUP BY 1)
SELECT user_id, ws AS win_start, we AS win_end, fire AS fire_time, n - coalesce(gn, 0) AS n, total - coalesce(gt, 0) AS total FROM em LEFT JOIN g USING (id)""")
def x14_sessions_disc(spark, sf_dir):
    return session_rows(spark, sf_dir, refine.DISCARDING).select("user_id", "win_start", "win_end", "fire_time", "n", "total")


@query(f"WITH {ARR}, {SNAPSHOTS} SELECT user_id, ws AS win_start, we AS win_end, fire AS fire_time, timing, n, most, round(CAST(total AS DOUBLE) / n, 6) AS mean FROM em")
def x14_sessions_any_combiner(spark, sf_dir):
    """Evolving sessions with results other than counts and sums."""
    p = windowed_panes(io.events(spark, sf_dir), ["user_id"], windows.Sessions(SESSION), triggers.early_late("1 day"), refine.ACCUMULATING, [c.count_(), c.max_("cents", "most"), c.mean_("cents")], WM)
    return p.select("user_id", "win_start", "win_end", "fire_time", "timing", "n", "most", F.round("mean", 6).alias("mean"))


@query(f"WITH {ARR}, w AS (SELECT *, et + {6 * HOUR} AS we FROM arr), {pass_sql()} SELECT user_id, count(*) AS n FROM w LEFT JOIN p USING (we) WHERE pt IS NULL OR arv <= pt GROUP BY 1")
def x14_sessions_lateness(spark, sf_dir):
    """No lateness allowed: what arrives when its own window has been passed is dropped, and no retraction brings it in."""
    p = windowed_panes(io.events(spark, sf_dir), ["user_id"], windows.Sessions(SESSION), triggers.early_late("1 day"), refine.RETRACTING, [c.count_()], WM, allowed_lateness=0)
    return p.groupBy("user_id").agg(F.sum(F.col("n") * F.col("sign")).alias("n"))


# ---- experiences ----------------------------------------------------------------------------


@query(f"""WITH {ARR} SELECT at0 AS win_start, event_type, n_name, CAST(sum(cents) AS BIGINT) AS total, count(*) AS n FROM (SELECT et - et % {DAY} AS at0, event_type, n_name, cents FROM arr JOIN customer ON user_id = c_custkey JOIN nation ON n_nationkey = c_nationkey)
GROUP BY GROUPING SETS ((at0, event_type, n_name), (at0, event_type), (at0))""")
def x15_bill_daily(spark, sf_dir):
    """Daily bill by type and nation, with totals."""
    customers = io.load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"])
    nations = io.load(spark, sf_dir, "nation", ["n_nationkey", "n_name"])
    e = windows.Fixed("1 day").assign(io.events(spark, sf_dir))
    # sums by user come first, so that the joins see partials
    sums = e.groupBy("win_start", "event_type", "user_id").agg(F.sum("cents").alias("cents"), F.count("*").alias("m"))
    j = sums.join(customers, sums.user_id == customers.c_custkey).join(nations, F.col("n_nationkey") == F.col("c_nationkey"))
    return j.rollup("win_start", "event_type", "n_name").agg(F.sum("cents").alias("total"), F.sum("m").alias("n")).where("win_start is not null")


@query(f"""WITH {ARR}, {sessions_sql(6 * HOUR)} SELECT user_id, c_name, n_name, win_start, win_end - win_start - {6 * HOUR} AS length, n, total, last FROM fin JOIN customer ON user_id = c_custkey JOIN nation ON n_nationkey = c_nationkey""")
def x15_session_facts(spark, sf_dir):
    """Who watched when, for how long, and what came last."""
    e = io.events(spark, sf_dir).withColumn("at", F.struct("event_time", "event_id"))
    s = windows.Sessions(SESSION).aggregate(e, ["user_id"], [*CENTS, c.last_("event_type", "at", "last")])
    j = s.join(io.load(spark, sf_dir, "customer", ["c_custkey", "c_name", "c_nationkey"]), F.col("user_id") == F.col("c_custkey"))
    j = j.join(io.load(spark, sf_dir, "nation", ["n_nationkey", "n_name"]), F.col("n_nationkey") == F.col("c_nationkey"))
    return j.select("user_id", "c_name", "n_name", "win_start", (F.col("win_end") - F.col("win_start") - 6 * HOUR).alias("length"), "n", "total", "last")


SHORT = HOUR


@query(f"WITH {ARR}, {SNAPSHOTS}, k AS (SELECT last, CAST(sum(sign) AS BIGINT) AS sessions, CAST(sum(CASE WHEN win_end - win_start - {6 * HOUR} < {SHORT} THEN sign ELSE 0 END) AS BIGINT) AS short FROM signed GROUP BY 1) SELECT *, 2 * short > sessions AS unpopular FROM k")
def x16_unpopular(spark, sf_dir):
    """Two groupings in a row: sessions, then the type that each ends with. Retractions move a session that changes its last type."""
    rows = session_rows(spark, sf_dir, last="event_type").withColumn("short", (F.col("win_end") - F.col("win_start") - 6 * HOUR < SHORT).cast("long"))
    k = refine.net(rows, ["last"], ["short"]).withColumnRenamed("n", "sessions")
    return k.withColumn("unpopular", 2 * F.col("short") > F.col("sessions"))


@query(f"WITH o AS (SELECT o_orderkey, epoch_us(o_orderdate) AS t FROM orders), j AS (SELECT t - t % {30 * DAY} AS win_start, CAST(round(l_extendedprice * 100) AS BIGINT) AS c FROM o JOIN lineitem ON l_orderkey = o_orderkey) SELECT win_start, count(*) AS n, CAST(sum(c) AS BIGINT) AS revenue FROM j GROUP BY 1")
def x17_log_join(spark, sf_dir):
    """The batch half; ``s_log_join`` runs the same two functions on streams."""
    return revenue(log_join(io.load(spark, sf_dir, "orders"), io.load(spark, sf_dir, "lineitem")))


def log_join(orders: DataFrame, lines: DataFrame) -> DataFrame:
    """Lines with the windows of their orders; bounded or not."""
    o = orders.select("o_orderkey", instant("o_orderdate").alias("event_time"))
    li = lines.select("l_orderkey", F.round(F.col("l_extendedprice") * 100).cast("long").alias("c"))
    return windows.Fixed("30 days").assign(o).join(li, F.col("o_orderkey") == F.col("l_orderkey")).select("win_start", "c")


def revenue(joined: DataFrame) -> DataFrame:
    return joined.groupBy("win_start").agg(F.count("*").alias("n"), F.sum("c").alias("revenue"))


@query(f"""WITH {ARR}, d AS (SELECT et - et % {DAY} AS win_start, * FROM arr), t AS (SELECT win_start, CAST(sum(cents) AS BIGINT) AS truth FROM d GROUP BY 1),
e AS (SELECT win_start, CAST(sum(CASE WHEN event_id % 70 = 0 THEN 2 * cents ELSE cents END) AS BIGINT) AS estimate FROM d WHERE event_id % 50 <> 0 GROUP BY 1)
SELECT win_start, coalesce(estimate, 0) AS estimate, coalesce(truth, 0) AS truth, abs(coalesce(estimate, 0) - coalesce(truth, 0)) AS off FROM e FULL JOIN t USING (win_start)""")
def x18_weak_vs_truth(spark, sf_dir):
    e = windows.Fixed("1 day").assign(io.events(spark, sf_dir))
    daily = lambda d: d.groupBy("win_start").agg(F.sum("cents").alias("total"))
    return measures.error(daily(baselines.lossy(e, 50, 70)), daily(e), ["win_start"], "total")


@query(f"WITH {ARR} SELECT event_type, et - et % {DAY} AS win_start, et - et % {DAY} + {DAY} AS win_end, CAST(sum(cents) AS BIGINT) AS total FROM arr GROUP BY ALL HAVING sum(cents) IS NOT NULL")
def x19_bill_retract_net(spark, sf_dir):
    """The signs of all emissions of a daily bill add up to the final bill."""
    p = windowed_panes(io.events(spark, sf_dir), ["event_type"], windows.Fixed("1 day"), triggers.early_late("6 hours"), refine.RETRACTING, [c.sum_("cents")], WM)
    return sinks.signed(p, ["event_type", "win_start", "win_end"], ["total"])


@query(f"""WITH {ARR}, {fixed_sql(DAY)}, {pass_sql()}, {panes_sql('event_type', 'ws', 'pt', EARLY_LATE(6 * HOUR), 'accumulating')}, b AS (SELECT *, lag(n) OVER k AS bn, lag(total) OVER k AS bt FROM q WINDOW k AS (PARTITION BY event_type, ws ORDER BY fire))
SELECT event_type, ws AS win_start, fire AS fire_time, timing, 1 AS sign, n, total FROM b UNION ALL SELECT event_type, ws, fire, timing, -1, bn, bt FROM b WHERE bn IS NOT NULL""")
def x19_bill_retracting(spark, sf_dir):
    p = windowed_panes(io.events(spark, sf_dir), ["event_type"], windows.Fixed("1 day"), triggers.early_late("6 hours"), refine.RETRACTING, CENTS, WM)
    return p.select("event_type", "win_start", "fire_time", "timing", "sign", "n", "total")


@query(f"""WITH {ARR}, {fixed_sql(2 * HOUR)}, {pass_sql()} SELECT event_type, ws AS win_start, pt AS fire_time, round(CAST(sum(cents) AS DOUBLE) / count(*), 6) AS mean, count(*) AS n FROM w JOIN p USING (we) WHERE arv <= pt GROUP BY ALL""")
def x20_mean_at_wm(spark, sf_dir):
    p = baselines.drop_late(io.events(spark, sf_dir), ["event_type"], windows.Fixed("2 hours"), WM, [c.mean_("cents"), c.count_()])
    return p.select("event_type", "win_start", "fire_time", F.round("mean", 6).alias("mean"), "n")


def percentile_cte(q: str) -> str:
    return f"p AS (SELECT we, CAST(quantile_disc(arv, {q}) AS BIGINT) AS pt FROM w GROUP BY we)"


@query(f"WITH {ARR}, {fixed_sql(HOUR)}, {percentile_cte('0.9')} SELECT ws AS win_start, pt AS fire_time, count(*) AS n FROM w JOIN p USING (we) WHERE arv <= pt AND event_type = 'error' GROUP BY ALL")
def x21_percentile_abuse(spark, sf_dir):
    """Good enough is soon enough: errors per hour when nine tenths of the hour are in."""
    p = windowed_panes(io.events(spark, sf_dir), ["event_type"], windows.Fixed("1 hour"), triggers.AtWatermark(), refine.DISCARDING, [c.count_()], clock.Percentile(0.9))
    return p.where("event_type = 'error'").select("win_start", "fire_time", "n")


@query("SELECT source, count(*) AS n, CAST(sum(toxic) AS BIGINT) AS toxic FROM documents JOIN labels USING (doc_id) GROUP BY 1")
def x21_toxic_rate(spark, sf_dir):
    d = io.load(spark, sf_dir, "documents", ["doc_id", "source"]).join(io.load(spark, sf_dir, "labels", ["doc_id", "toxic"]), "doc_id")
    return d.groupBy("source").agg(F.count("*").alias("n"), F.sum("toxic").alias("toxic"))


@query(f"WITH {ARR}, s AS (SELECT quantile_disc(arv, 0.95) AS stop FROM arr) SELECT user_id, stop AS fire_time, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM arr, s WHERE arv <= stop GROUP BY ALL")
def x22_early_stop(spark, sf_dir):
    e = io.events(spark, sf_dir)
    p = windowed_panes(e, ["user_id"], windows.GlobalWindow(), triggers.AtProgress(early_stop(e, 0.95)), refine.DISCARDING, CENTS)
    return p.select("user_id", "fire_time", "n", "total")


@query(f"""WITH {ARR}, {sessions_sql(6 * HOUR)}, o AS (SELECT *, min(et) OVER (PARTITION BY user_id, island) AS win_start, row_number() OVER (PARTITION BY user_id, island ORDER BY et, event_id) AS ordinal FROM s)
SELECT a.user_id, a.win_start, a.event_id, a.event_type, CAST(a.ordinal AS BIGINT) AS ordinal, CAST((SELECT max(b.ordinal) FROM o b WHERE b.user_id = a.user_id AND b.island = a.island AND b.ordinal < a.ordinal AND b.event_type <> a.event_type) AS BIGINT) AS parent FROM o a""")
def x23_activity_tree(spark, sf_dir):
    """Events of a session, each under the latest earlier one of another type."""
    s = windows.Sessions(SESSION)
    e = s.islands(s.assign(io.events(spark, sf_dir)), ["user_id"])
    w = Window.partitionBy("user_id", "island").orderBy("event_time", "event_id")
    e = e.withColumns({"ordinal": F.row_number().over(w).cast("long"), "__change": F.coalesce(F.lag("event_type").over(w) != F.col("event_type"), F.lit(False))})
    # a run of one type hangs under the element before its start
    parent = F.max(F.when(F.col("__change"), F.col("ordinal") - 1)).over(w.rowsBetween(Window.unboundedPreceding, 0))
    start = F.min("event_time").over(Window.partitionBy("user_id", "island"))
    return e.select("user_id", start.alias("win_start"), "event_id", "event_type", "ordinal", parent.alias("parent"))


@query(f"""WITH {ARR}, {SNAPSHOTS}, m AS (SELECT user_id, ws, we, birth, {up('birth', DAY)} AS f2 FROM sd WHERE death IS NULL OR {up('birth', DAY)} < death),
o AS (SELECT m.user_id, m.ws, m.f2, a.event_id, a.event_type, row_number() OVER (PARTITION BY m.user_id, m.ws, m.f2 ORDER BY a.et, a.event_id) AS ordinal FROM m JOIN arr a ON a.user_id = m.user_id AND a.et >= m.ws AND a.et < m.we AND a.arv <= m.birth)
SELECT user_id, ws AS win_start, f2 AS fire_time, event_id, event_type, CAST(ordinal AS BIGINT) AS ordinal, CAST((SELECT max(b.ordinal) FROM o b WHERE b.user_id = a.user_id AND b.ws = a.ws AND b.f2 = a.f2 AND b.ordinal < a.ordinal AND b.event_type <> a.event_type) AS BIGINT) AS parent FROM o a""")
def x23_partial_trees(spark, sf_dir):
    """The trees as far as they have arrived, at the end of each day for sessions that changed in it."""
    e = io.events(spark, sf_dir).withColumn("node", F.struct("event_id", "event_type"))
    at = c.collect_("node", "event_time", "nodes")
    p = windowed_panes(e, ["user_id"], windows.Sessions(SESSION), triggers.Repeat(triggers.Every("1 day")), refine.ACCUMULATING, [at], WM)
    n = p.select("user_id", "win_start", "fire_time", F.posexplode("nodes").alias("k", "node"))
    w = Window.partitionBy("user_id", "win_start", "fire_time").orderBy("k")
    n = n.select("user_id", "win_start", "fire_time", "node.*", (F.col("k") + 1).cast("long").alias("ordinal"), "k")
    # a run of one type hangs under the element before its start
    change = F.coalesce(F.lag("event_type").over(w) != F.col("event_type"), F.lit(False))
    n = n.withColumn("__change", change)
    parent = F.max(F.when(F.col("__change"), F.col("ordinal") - 1)).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return n.select("user_id", "win_start", "fire_time", "event_id", "event_type", "ordinal", parent.alias("parent"))


def spikes(counts: DataFrame, hours: int = 24, z: int = 2) -> DataFrame:
    """Hours in which a count begins or ceases to lie more than ``z`` deviations above its trailing mean.

    In whole numbers: k n - s against z deviations of k trailing counts with sum s and sum of squares q.
    """
    order = Window.orderBy("win_start")  # one row per hour
    back = order.rowsBetween(-hours, -1)
    d = counts.withColumns({"k": F.count("n").over(back), "s": F.coalesce(F.sum("n").over(back), F.lit(0)), "q": F.coalesce(F.sum(F.col("n") * F.col("n")).over(back), F.lit(0))})
    over = F.col("k") * F.col("n") - F.col("s")
    d = d.withColumn("spike", (F.col("k") == hours) & (over > 0) & (over * over * (F.col("k") - 1) > z * z * F.col("k") * (F.col("k") * F.col("q") - F.col("s") * F.col("s"))))
    return d.withColumn("before", F.coalesce(F.lag("spike").over(order), F.lit(False)))


SPIKES = """{name} AS (SELECT *, coalesce(lag(spike) OVER (ORDER BY win_start), false) AS before FROM (SELECT win_start, n, k = 24 AND k * n - s > 0 AND (k * n - s) * (k * n - s) * (k - 1) > 4 * k * (k * q - s * s) AS spike
 FROM (SELECT win_start, n, count(n) OVER b AS k, coalesce(sum(n) OVER b, 0) AS s, coalesce(sum(n * n) OVER b, 0) AS q FROM {source} WINDOW b AS (ORDER BY win_start ROWS BETWEEN 24 PRECEDING AND 1 PRECEDING))))"""


@query(f"""WITH {ARR}, c AS (SELECT et - et % {HOUR} AS win_start, count(*) AS n, count(*) FILTER (event_type = 'error') AS e FROM arr GROUP BY 1), ce AS (SELECT win_start, e AS n FROM c), {SPIKES.format(name='a', source='c')}, {SPIKES.format(name='b', source='ce')}
SELECT win_start, a.n AS n, b.n AS errors, CASE WHEN a.spike AND NOT a.before THEN 'START' WHEN a.before AND NOT a.spike THEN 'STOP' ELSE '' END AS total_state, CASE WHEN b.spike AND NOT b.before THEN 'START' WHEN b.before AND NOT b.spike THEN 'STOP' ELSE '' END AS error_state, a.spike OR b.spike AS any_spike, a.spike AND b.spike AS all_spikes
FROM a JOIN b USING (win_start) WHERE a.spike <> a.before OR b.spike <> b.before""")
def x24_anomaly(spark, sf_dir):
    """Starts and stops of spikes, in all events and in errors, and both detectors together."""
    e = windows.Fixed("1 hour").assign(io.events(spark, sf_dir))
    counts = e.groupBy("win_start").agg(F.count("*").alias("n"), F.count_if(F.col("event_type") == "error").alias("errors"))
    a = spikes(counts.select("win_start", "n")).select("win_start", "n", F.col("spike").alias("sa"), F.col("before").alias("ba"))
    b = spikes(counts.select("win_start", F.col("errors").alias("n"))).select("win_start", F.col("n").alias("errors"), F.col("spike").alias("sb"), F.col("before").alias("bb"))
    state = lambda s, p: F.when(F.col(s) & ~F.col(p), "START").when(F.col(p) & ~F.col(s), "STOP").otherwise("")
    j = a.join(b, "win_start").where("sa <> ba or sb <> bb")
    return j.select("win_start", "n", "errors", state("sa", "ba").alias("total_state"), state("sb", "bb").alias("error_state"), (F.col("sa") | F.col("sb")).alias("any_spike"), (F.col("sa") & F.col("sb")).alias("all_spikes"))


@query(f"""WITH {ARR}, c AS (SELECT et - et % {HOUR} AS win_start, count(*) AS n FROM arr GROUP BY 1), h AS (SELECT win_start, count(n) OVER b AS k, coalesce(sum(n) OVER b, 0) AS s, coalesce(sum(n * n) OVER b, 0) AS q FROM c WINDOW b AS (ORDER BY win_start ROWS BETWEEN 24 PRECEDING AND 1 PRECEDING)),
r AS (SELECT et - et % {HOUR} AS win_start, arv, row_number() OVER (PARTITION BY et - et % {HOUR} ORDER BY arv, event_id) AS n FROM arr)
SELECT win_start, min(arv) AS fire_time, min(n) AS n FROM r JOIN h USING (win_start) WHERE k = 24 AND k * n - s > 0 AND (k * n - s) * (k * n - s) * (k - 1) > 4 * k * (k * q - s * s) GROUP BY 1""")
def x24_spike_instant(spark, sf_dir):
    """A spike is reported with the arrival that makes it certain, not at the end of its hour."""
    e = windows.Fixed("1 hour").assign(io.events(spark, sf_dir))
    d = spikes(e.groupBy("win_start").agg(F.count("*").alias("n"))).where("spike").select("win_start", "k", "s", "q")
    # elements of spike hours only are put in order
    near = e.join(d, "win_start").withColumn("n", F.row_number().over(Window.partitionBy("win_start").orderBy("arrival_time", "event_id")).cast("long"))
    over = F.col("k") * F.col("n") - F.col("s")
    certain = near.where((over > 0) & (over * over * (F.col("k") - 1) > 4 * F.col("k") * (F.col("k") * F.col("q") - F.col("s") * F.col("s"))))
    return certain.groupBy("win_start").agg(F.min("arrival_time").alias("fire_time"), F.min("n").alias("n"))


@query(f"WITH {ARR}, b AS (SELECT arv - arv % {6 * HOUR} + {6 * HOUR} AS proc_time, count(*) AS arrived, max(et) AS m FROM arr GROUP BY 1) SELECT proc_time, arrived, max(m) OVER (ORDER BY proc_time) AS wm, proc_time - max(m) OVER (ORDER BY proc_time) AS skew FROM b")
def x25_skew(spark, sf_dir):
    return clock.skew_profile(io.events(spark, sf_dir), "6 hours")


@query(f"""WITH {ARR}, a AS (SELECT user_id, et - et % {DAY} + {DAY} AS we FROM arr), s AS (SELECT user_id, user_id * 7919 % 86400 * 1000000 AS ph, et FROM arr), b AS (SELECT user_id, et - (et - ph) % {DAY} + {DAY} AS we FROM s)
SELECT 'aligned' AS kind, max(c) AS peak, count(*) AS instants FROM (SELECT count(DISTINCT user_id) AS c FROM a GROUP BY we) UNION ALL SELECT 'shifted', max(c), count(*) FROM (SELECT count(DISTINCT user_id) AS c FROM b GROUP BY we)""")
def x26_phase_shift(spark, sf_dir):
    e = io.events(spark, sf_dir)
    kinds = (("aligned", windows.Fixed("1 day")), ("shifted", windows.Fixed("1 day", phase_by_key="user_id")))
    a, b = (measures.close_load(s.assign(e), ["user_id"]).select(F.lit(k).alias("kind"), "peak", "instants") for k, s in kinds)
    return a.unionByName(b)


@query("SELECT conv_id, turn, least(row_number() OVER k, 3) AS n, CAST(sum(length(text)) OVER (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS chars FROM conversations WINDOW k AS (PARTITION BY conv_id ORDER BY turn)")
def x27_sliding_turns(spark, sf_dir):
    d = io.load(spark, sf_dir, "conversations", ["conv_id", "turn", "text"]).select("conv_id", "turn", F.length("text").alias("m"))
    return windows.sliding_tuples(d, ["conv_id"], 3, "turn", {"n": F.count("*"), "chars": F.sum("m")}).select("conv_id", "turn", "n", "chars")


@query("SELECT conv_id, turn // 3 * 3 AS win_start, count(*) AS n FROM conversations GROUP BY ALL")
def x27_logical_time(spark, sf_dir):
    """Tuple windows as fixed windows over logical time."""
    d = io.load(spark, sf_dir, "conversations", ["conv_id", F.col("turn").alias("event_time")])
    return windows.Fixed(3).assign(d).groupBy("conv_id", "win_start").agg(F.count("*").alias("n"))


BACK_FROM, BACK_TO = 1_704_844_800_000_000, 1_705_708_800_000_000


@query(f"""WITH {ARR}, d AS (SELECT et - et % {DAY} AS win_start, * FROM arr) SELECT event_type, win_start, CAST(sum(CASE WHEN win_start >= {BACK_FROM} AND win_start < {BACK_TO} THEN cents WHEN event_id % 50 = 0 THEN NULL WHEN event_id % 70 = 0 THEN 2 * cents ELSE cents END) AS BIGINT) AS total
FROM d WHERE (win_start >= {BACK_FROM} AND win_start < {BACK_TO}) OR event_id % 50 <> 0 GROUP BY ALL""")
def x28_backfill(spark, sf_dir):
    """A closed range of an earlier, lossy result is computed anew; only its elements are read for that."""
    e, day = io.events(spark, sf_dir), windows.Fixed("1 day")
    daily = lambda d: day.assign(d).groupBy("event_type", "win_start").agg(F.sum("cents").alias("total"))
    inside = (F.col("win_start") >= BACK_FROM) & (F.col("win_start") < BACK_TO)
    anew = daily(io.events(spark, sf_dir, BACK_FROM - DAY, BACK_TO + DAY)).where(inside)
    return daily(baselines.lossy(e, 50, 70)).where(~inside).unionByName(anew)


@query("""WITH d AS (SELECT source, doc_id, n_chars, sum(n_chars) OVER (PARTITION BY source ORDER BY doc_id) AS upto FROM documents), g AS (SELECT *, CAST((upto - n_chars) // 20000 AS BIGINT) AS pane FROM d),
h AS (SELECT *, max(upto // 20000) OVER (PARTITION BY source, pane) > pane AS closed, max(doc_id) OVER (PARTITION BY source, pane) AS fire FROM g)
SELECT source, fire AS fire_time, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM h WHERE closed GROUP BY source, pane, fire""")
def x29_bytes(spark, sf_dir):
    """Documents of a source, emitted whenever 20,000 more characters are in."""
    d = io.load(spark, sf_dir, "documents", ["doc_id", "source", "n_chars"])
    e = element.as_elements(d, ["source"], ["doc_id", "n_chars"], "doc_id", "doc_id").drop("win_start", "win_end")
    p = windowed_panes(e, ["source"], windows.GlobalWindow(), triggers.Repeat(triggers.CumulativeBytes(20_000, lambda: F.col("n_chars"))), refine.DISCARDING, [c.count_(), c.sum_("n_chars", "chars")], order=("doc_id",))
    return p.select("source", "fire_time", "n", "chars")


def steps_sql(source: str, key: str, order: str, first: str, then: str) -> str:
    """Rows ``r`` of each key in order, each with what it makes of the row before (``p``) and itself (``o``)."""
    return f"""o AS (SELECT *, row_number() OVER (PARTITION BY {key} ORDER BY {order}) AS rn FROM {source}),
r AS (SELECT o.*, {first} FROM o WHERE rn = 1 UNION ALL SELECT o.*, {then} FROM r p JOIN o ON o.{key} = p.{key} AND o.rn = p.rn + 1)"""


def closing_sql(key: str, fire: str, n: str = "count(*) AS n, CAST(sum(cents) AS BIGINT) AS total") -> str:
    """Panes that close, at their closing element."""
    return f"SELECT {key}, max({fire}) AS fire_time, {n} FROM r GROUP BY {key}, pane HAVING bool_or(closed)"


@query("WITH RECURSIVE " + steps_sql("documents", "source", "doc_id", "n_chars AS s, n_chars >= 20000 AS closed, 0 AS pane", "CASE WHEN p.closed THEN 0 ELSE p.s END + o.n_chars, CASE WHEN p.closed THEN 0 ELSE p.s END + o.n_chars >= 20000, p.pane + CAST(p.closed AS INT)") + " " + closing_sql("source", "doc_id", "count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars"))
def x29_bytes_reset(spark, sf_dir):
    """The same with the count of characters starting anew at each pane."""
    d = io.load(spark, sf_dir, "documents", ["doc_id", "source", "n_chars"])
    e = element.as_elements(d, ["source"], ["doc_id", "n_chars"], "doc_id", "doc_id").drop("win_start", "win_end")
    p = windowed_panes(e, ["source"], windows.GlobalWindow(), triggers.AfterBytes(20_000, "n_chars"), refine.DISCARDING, [c.count_(), c.sum_("n_chars", "chars")], order=("doc_id",))
    return p.select("source", "fire_time", "n", "chars")


@query(f"""WITH {ARR}, f AS (SELECT *, (SELECT min(b.arv) FROM arr b WHERE b.user_id = a.user_id AND b.event_type = 'signup' AND (b.arv, b.event_id) >= (a.arv, a.event_id)) AS fire FROM arr a) SELECT user_id, fire AS fire_time, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM f WHERE fire IS NOT NULL GROUP BY ALL""")
def x29_punctuation(spark, sf_dir):
    p = windowed_panes(io.events(spark, sf_dir), ["user_id"], windows.GlobalWindow(), triggers.Repeat(triggers.OnPunctuation(lambda: F.col("event_type") == "signup")), refine.DISCARDING, CENTS)
    return p.select("user_id", "fire_time", "n", "total")


@query(f"WITH {ARR}, {SNAPSHOTS} SELECT timing, count(*) FILTER (sign = 1) AS emitted, count(*) FILTER (sign = -1) AS retracted FROM signed GROUP BY 1")
def x30_offline(spark, sf_dir):
    """What users who come back after days of being offline set right."""
    return measures.retractions(session_rows(spark, sf_dir))


@query("SELECT event_type, epoch_us(date_trunc('week', ts)) AS win_start, epoch_us(date_trunc('week', ts) + INTERVAL 7 DAY) AS win_end, count(*) AS n FROM events GROUP BY ALL")
def w02_calendar_weeks(spark, sf_dir):
    return windows.Calendar("week").assign(io.events(spark, sf_dir)).groupBy("event_type", "win_start", "win_end").agg(F.count("*").alias("n"))


@query("SELECT event_type, epoch_us(date_trunc('month', ts)) AS win_start, count(*) AS n FROM events GROUP BY ALL")
def w02_calendar_months(spark, sf_dir):
    return windows.Calendar("month").assign(io.events(spark, sf_dir)).groupBy("event_type", "win_start").agg(F.count("*").alias("n"))


@query(f"WITH {ARR} SELECT event_type, ws AS win_start, count(*) AS n FROM (SELECT *, et - et % {3 * HOUR} AS ws FROM arr) WHERE et < ws + {HOUR} GROUP BY ALL")
def w03_sliding_gaps(spark, sf_dir):
    """A period above the size: elements between windows are in none."""
    return windows.Sliding("1 hour", "3 hours").aggregate(io.events(spark, sf_dir), ["event_type"], [c.count_()]).drop("win_end")


# ---- more triggers --------------------------------------------------------------------------


@query(f"WITH {ARR} SELECT user_id, count(*) AS n FROM arr WHERE arv <= {BACK_FROM} GROUP BY 1")
def t04_at_instant(spark, sf_dir):
    p = windowed_panes(io.events(spark, sf_dir), ["user_id"], windows.GlobalWindow(), triggers.AtInstant(BACK_FROM), refine.DISCARDING, [c.count_()])
    return p.select("user_id", "n")


@query(f"WITH RECURSIVE {ARR}, " + steps_sql("arr", "user_id", "arv, event_id", f"arv + {6 * HOUR} AS due, 0 AS pane", f"CASE WHEN o.arv > p.due THEN o.arv + {6 * HOUR} ELSE p.due END, p.pane + CAST(o.arv > p.due AS INT)") + " SELECT user_id, due AS fire_time, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM r GROUP BY user_id, pane, due")
def t03a_after_delay(spark, sf_dir):
    """Six hours after a pane's first element."""
    p = windowed_panes(io.events(spark, sf_dir), ["user_id"], windows.GlobalWindow(), triggers.AfterDelay("6 hours"), refine.DISCARDING, CENTS)
    return p.select("user_id", "fire_time", "n", "total")


LAST3 = "(list_append(CASE WHEN p.closed THEN [] ELSE p.h END, o.event_type))[-3:]"


@query(f"WITH RECURSIVE {ARR}, " + steps_sql("arr", "user_id", "arv, event_id", "[event_type] AS h, false AS closed, 0 AS pane", f"{LAST3}, {LAST3} = ['view', 'click', 'purchase'], p.pane + CAST(p.closed AS INT)") + " " + closing_sql("user_id", "arv"))
def t08_on_pattern(spark, sf_dir):
    """Whenever a view, a click and a purchase arrive one after the other."""
    p = windowed_panes(io.events(spark, sf_dir), ["user_id"], windows.GlobalWindow(), triggers.OnPattern(("view", "click", "purchase")), refine.DISCARDING, CENTS)
    return p.select("user_id", "fire_time", "n", "total")


@query(f"WITH RECURSIVE {ARR}, " + steps_sql("arr", "event_type", "arv, event_id", "coalesce(cents, 0) AS s, coalesce(cents, 0) > 1000000 AS closed, 0 AS pane", "CASE WHEN p.closed THEN 0 ELSE p.s END + coalesce(o.cents, 0), CASE WHEN p.closed THEN 0 ELSE p.s END + coalesce(o.cents, 0) > 1000000, p.pane + CAST(p.closed AS INT)") + " " + closing_sql("event_type", "arv"))
def t09_on_condition(spark, sf_dir):
    """User code on running statistics: a pane closes when its cents pass a million."""
    t = triggers.OnCondition(0, lambda s, r: s + (r["cents"] or 0), lambda s, r: s > 1_000_000)
    p = windowed_panes(io.events(spark, sf_dir), ["event_type"], windows.GlobalWindow(), t, refine.DISCARDING, CENTS)
    return p.select("event_type", "fire_time", "n", "total")


SIGNALS = tuple(1_704_067_200_000_000 + k * 7 * DAY for k in range(1, 6))


@query(f"WITH {ARR}, {fixed_sql(DAY)}, f AS (SELECT *, list_min(list_filter({list(SIGNALS)}, lambda s: s >= arv)) AS fire FROM w) SELECT event_type, ws AS win_start, fire AS fire_time, count(*) AS n FROM f WHERE fire IS NOT NULL GROUP BY ALL")
def t10_on_signal(spark, sf_dir):
    p = windowed_panes(io.events(spark, sf_dir), ["event_type"], windows.Fixed("1 day"), triggers.Repeat(triggers.OnSignal(SIGNALS)), refine.DISCARDING, [c.count_()])
    return p.select("event_type", "win_start", "fire_time", "n")


def either_sql(fn: str) -> str:
    fire = f"{fn}({up('arv', 12 * HOUR)}, CASE WHEN pt IS NOT NULL THEN greatest(arv, pt) END)"
    if fn == "greatest":
        fire = f"CASE WHEN pt IS NOT NULL THEN {fire} END"
    return f"WITH {ARR}, {fixed_sql(DAY)}, {pass_sql()}, {panes_sql('event_type', 'ws', 'pt', fire, 'discarding')} SELECT event_type, ws AS win_start, fire AS fire_time, n, total FROM q"


@query(either_sql("least"))
def t11_any_of(spark, sf_dir):
    t = triggers.Repeat(triggers.AnyOf((triggers.Every("12 hours"), triggers.AtWatermark())))
    return windowed_panes(io.events(spark, sf_dir), ["event_type"], windows.Fixed("1 day"), t, refine.DISCARDING, CENTS, WM).select("event_type", "win_start", "fire_time", "n", "total")


@query(either_sql("greatest"))
def t12_all_of(spark, sf_dir):
    t = triggers.Repeat(triggers.AllOf((triggers.Every("12 hours"), triggers.AtWatermark())))
    return windowed_panes(io.events(spark, sf_dir), ["event_type"], windows.Fixed("1 day"), t, refine.DISCARDING, CENTS, WM).select("event_type", "win_start", "fire_time", "n", "total")


@query(f"WITH {ARR}, {fixed_sql(DAY)}, {pass_sql()} SELECT event_type, ws AS win_start, least({up('arv', 6 * HOUR)}, pt) AS fire_time, count(*) AS n FROM w JOIN p USING (we) WHERE pt IS NULL OR arv <= pt GROUP BY ALL")
def t14_repeat_until(spark, sf_dir):
    t = triggers.RepeatUntil(triggers.Every("6 hours"), triggers.AtWatermark())
    return windowed_panes(io.events(spark, sf_dir), ["event_type"], windows.Fixed("1 day"), t, refine.DISCARDING, [c.count_()], WM).select("event_type", "win_start", "fire_time", "n")


@query(f"WITH {ARR}, {fixed_sql(DAY)}, {pass_sql(0, chr(97) + '.event_type = ' + chr(39) + 'signup' + chr(39))} SELECT ws AS win_start, pt AS fire_time, count(*) AS n FROM w JOIN p USING (we) WHERE arv <= pt GROUP BY ALL")
def p14_punctuated_watermark(spark, sf_dir):
    return baselines.drop_late(io.events(spark, sf_dir).withColumn("all", F.lit(1)), ["all"], windows.Fixed("1 day"), clock.Punctuated(F.col("event_type") == "signup"), [c.count_()]).select("win_start", "fire_time", "n")


@query(f"WITH {ARR}, {fixed_sql(2 * HOUR)} SELECT we AS win_end, (SELECT max(a.arv) FROM arr a WHERE a.et < e.we) AS pass_time FROM (SELECT DISTINCT we FROM w) e")
def p05_perfect_pass(spark, sf_dir):
    e = io.events(spark, sf_dir)
    return clock.Perfect().pass_times(e, windows.Fixed("2 hours").assign(e))


@query(f"WITH {ARR}, {fixed_sql(2 * HOUR)}, {pass_sql()} SELECT we AS win_end, pt AS pass_time FROM p")
def p04_bounded_pass(spark, sf_dir):
    e = io.events(spark, sf_dir)
    return WM.pass_times(e, windows.Fixed("2 hours").assign(e))


@query(f"WITH {ARR}, {fixed_sql(HOUR)}, {percentile_cte('0.5')} SELECT we AS win_end, pt AS pass_time FROM p")
def p06_percentile_pass(spark, sf_dir):
    e = windows.Fixed("1 hour").assign(io.events(spark, sf_dir))
    return clock.Percentile(0.5).pass_times(e, e)


@query(f"WITH {ARR}, {fixed_sql(6 * HOUR)} SELECT we AS win_end, CAST(quantile_disc(arr.arv, 0.9) AS BIGINT) AS pass_time FROM (SELECT DISTINCT we FROM w) JOIN arr ON arr.et < we GROUP BY we")
def p06_percentile_prefix(spark, sf_dir):
    e = io.events(spark, sf_dir)
    return clock.Percentile(0.9, "prefix").pass_times(e, windows.Fixed("6 hours").assign(e))


@query(f"""WITH {ARR}, {fixed_sql(DAY)}, {pass_sql(HOUR, "a.event_type = 'view'")}, p2 AS (SELECT we, (SELECT min(a.arv) FROM arr a WHERE a.event_type <> 'view' AND a.et - {HOUR} >= e.we) AS q FROM (SELECT DISTINCT we FROM w) e)
SELECT we AS win_end, CASE WHEN pt IS NOT NULL AND q IS NOT NULL THEN greatest(pt, q) END AS pass_time FROM p JOIN p2 USING (we)""")
def p11_two_sources(spark, sf_dir):
    """The slower of two sources holds the watermark back."""
    e = io.events(spark, sf_dir)
    ends = windows.Fixed("1 day").assign(e)
    a, b = (WM.pass_times(e.where(cond), ends) for cond in ("event_type = 'view'", "event_type <> 'view'"))
    return clock.combined(a, b)


@query(f"""WITH {ARR}, {fixed_sql(DAY)}, {pass_sql()}, f AS (SELECT we, max(CASE WHEN pt IS NOT NULL THEN greatest(arv, pt) END) AS fire FROM w JOIN p USING (we) GROUP BY we) SELECT a.we AS win_end, greatest(a.pt, (SELECT max(f.fire) FROM f WHERE f.we < a.we)) AS pass_time FROM p a""")
def p10_propagated(spark, sf_dir):
    e = io.events(spark, sf_dir)
    day = windows.Fixed("1 day")
    results = baselines.streaming_wm(e.withColumn("all", F.lit(1)), ["all"], day, WM, [c.count_()])
    return clock.propagated(WM.pass_times(e, day.assign(e)), results)


# ---- baselines ------------------------------------------------------------------------------


@query(f"""WITH {ARR}, {fixed_sql(DAY)}, {pass_sql()}, s AS (SELECT event_type, ws, CAST(sum(cents) AS BIGINT) AS t FROM w JOIN p USING (we) WHERE arv <= pt GROUP BY ALL), b AS (SELECT event_type, ws, CAST(sum(cents) AS BIGINT) AS t FROM w WHERE ws < {BACK_TO} GROUP BY ALL)
SELECT event_type, ws AS win_start, coalesce(b.t, s.t) AS total, CASE WHEN b.t IS NOT NULL THEN 'batch' ELSE 'speed' END AS layer FROM s FULL JOIN b USING (event_type, ws)""")
def b07_lambda(spark, sf_dir):
    e, day = io.events(spark, sf_dir), windows.Fixed("1 day")
    speed = baselines.drop_late(e, ["event_type"], day, WM, [c.sum_("cents")])
    batch = baselines.batch_windows(e, ["event_type"], day, [c.sum_("cents")])
    return baselines.lambda_view(speed, batch, ["event_type"], "total", BACK_TO)


@query(f"WITH {ARR}, {fixed_sql(2 * HOUR)}, {pass_sql()} SELECT event_type, ws AS win_start, pt AS fire_time, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM w JOIN p USING (we) WHERE arv <= pt GROUP BY ALL")
def b08_drop_late(spark, sf_dir):
    return baselines.drop_late(io.events(spark, sf_dir), ["event_type"], windows.Fixed("2 hours"), WM, CENTS).select("event_type", "win_start", "fire_time", "n", "total")


@query(f"""WITH {ARR}, a AS (SELECT event_type, arv - arv % {DAY} AS win_start, count(*) AS n FROM arr GROUP BY ALL), t AS (SELECT event_type, et - et % {DAY} AS win_start, count(*) AS n FROM arr GROUP BY ALL)
SELECT event_type, win_start, coalesce(a.n, 0) AS estimate, coalesce(t.n, 0) AS truth, abs(coalesce(a.n, 0) - coalesce(t.n, 0)) AS off FROM a FULL JOIN t USING (event_type, win_start)""")
def b09_proc_only(spark, sf_dir):
    e = io.events(spark, sf_dir)
    truth = windows.Fixed("1 day").assign(e).groupBy("event_type", "win_start").agg(F.count("*").alias("n"))
    return measures.error(baselines.proc_time_only(e, ["event_type"], "1 day", [c.count_()]), truth, ["event_type", "win_start"], "n")


@query(f'WITH {ARR}, r AS (SELECT *, (row_number() OVER (PARTITION BY user_id ORDER BY arv, event_id) - 1) // 25 AS "group" FROM arr) SELECT user_id, CAST("group" AS BIGINT) AS "group", count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM r GROUP BY ALL')
def b10_tuple_only(spark, sf_dir):
    return baselines.tuple_only(io.events(spark, sf_dir), ["user_id"], 25, CENTS)


@query(f"WITH {ARR}, {fixed_sql(2 * HOUR)}, {pass_sql(0)} SELECT event_type, ws AS win_start, count(*) AS n FROM w JOIN p USING (we) WHERE arv <= pt GROUP BY ALL")
def b11_ordered(spark, sf_dir):
    return baselines.assume_ordered(io.events(spark, sf_dir), ["event_type"], windows.Fixed("2 hours"), [c.count_()]).select("event_type", "win_start", "n")


@query(f"WITH {ARR} SELECT event_type, {up('arv', 12 * HOUR)} AS fire_time, count(*) AS n FROM arr GROUP BY ALL")
def b12_punct(spark, sf_dir):
    return baselines.punctuated(io.events(spark, sf_dir), ["event_type"], "12 hours", [c.count_()]).select("event_type", "fire_time", "n")


@query(f"WITH {ARR}, {sessions_sql(6 * HOUR)} SELECT pieces, count(*) AS sessions FROM (SELECT count(DISTINCT et // {6 * HOUR}) AS pieces FROM s GROUP BY user_id, island) GROUP BY 1")
def b14_fixed_vs_session(spark, sf_dir):
    p = baselines.fixed_for_sessions(io.events(spark, sf_dir), ["user_id"], "6 hours", SESSION)
    return p.groupBy("pieces").agg(F.count("*").alias("sessions"))


@query(f"WITH {ARR}, {fixed_sql(DAY)}, {pass_sql()} SELECT event_type, ws AS win_start, CAST(sum(cents) AS BIGINT) AS total FROM w JOIN p USING (we) WHERE pt IS NOT NULL GROUP BY ALL")
def b15_patch(spark, sf_dir):
    return baselines.patch_late(io.events(spark, sf_dir), ["event_type"], windows.Fixed("1 day"), WM, "cents")


# ---- measures -------------------------------------------------------------------------------


def named_styles(spark, sf_dir) -> dict[str, DataFrame]:
    e, day = io.events(spark, sf_dir), windows.Fixed("1 day")
    return {
        "micro_batch": baselines.micro_batch(e, ["event_type"], day, "6 hours", CENTS),
        "streaming_wm": baselines.streaming_wm(e, ["event_type"], day, WM, CENTS),
        "streaming_partials": baselines.streaming_partials(e, ["event_type"], day, "6 hours", WM, CENTS),
    }


def all_styles(spark, sf_dir, measure) -> DataFrame:
    out = None
    for name, panes in named_styles(spark, sf_dir).items():
        one = measure(panes).withColumn("style", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


def styles_sql(select: str) -> str:
    parts = []
    for name, fire in (("micro_batch", up("arv", 6 * HOUR)), ("streaming_wm", AFTER_PASS), ("streaming_partials", EARLY_LATE(6 * HOUR))):
        pt = "NULL" if name == "micro_batch" else "pt"
        parts.append(f"(WITH {panes_sql('event_type', 'ws', pt, fire, 'accumulating')} {select.format(style=name)})")
    return f"WITH {ARR}, {fixed_sql(DAY)}, {pass_sql()} " + " UNION ALL ".join(parts)


@query(styles_sql(f"SELECT '{{style}}' AS style, count(*) AS windows, CAST(floor(sum(floor(f / 1000000.0)) / count(*)) AS BIGINT) AS first_seconds, CAST(floor(sum(floor(l / 1000000.0)) / count(*)) AS BIGINT) AS final_seconds FROM (SELECT min(fire) - ws - {DAY} AS f, max(fire) - ws - {DAY} AS l FROM q GROUP BY event_type, ws)"))
def m01_latency(spark, sf_dir):
    """First and final latency of the three styles: partials are first, the watermark alone is last to show anything."""
    return all_styles(spark, sf_dir, lambda p: measures.latency_summary(p, ["event_type", "win_start"]))


@query(f"""WITH {ARR}, {fixed_sql(DAY)}, {pass_sql()}, f AS (SELECT arv, {AFTER_PASS} AS fire FROM w LEFT JOIN p USING (we)) SELECT count(fire) AS emitted, count(*) FILTER (fire IS NULL) AS waiting, CAST(sum(fire - arv) AS BIGINT) AS total_latency, max(fire - arv) AS most_latency FROM f""")
def m03_element_latency(spark, sf_dir):
    return measures.element_latency(fired(spark, sf_dir, triggers.default_trigger()))


def fired(spark, sf_dir, trigger) -> DataFrame:
    """Elements by type and day with the instant of their pane."""
    from .plans.api import with_pass

    e, day = io.events(spark, sf_dir), windows.Fixed("1 day")
    return triggers.with_fire(with_pass(day.assign(e), e, day, WM), trigger, ["event_type", "win_start"], ["arrival_time", "event_id"], F.col("pass_time"))


@query(styles_sql("SELECT '{style}' AS style, panes, count(*) AS windows FROM (SELECT count(*) AS panes FROM q GROUP BY event_type, ws) GROUP BY panes"))
def m04_pane_counts(spark, sf_dir):
    return all_styles(spark, sf_dir, lambda p: measures.pane_counts(p, ["event_type", "win_start"]))


DELAYS = {"5 minutes": HOUR // 12, "1 hour": HOUR, "12 hours": 12 * HOUR}


@query(f"WITH {ARR}, {fixed_sql(2 * HOUR)}, " + ", ".join(f"p{i} AS (SELECT we, (SELECT min(a.arv) FROM arr a WHERE a.et - {d} >= e.we) AS pt FROM (SELECT DISTINCT we FROM w) e)" for i, d in enumerate(DELAYS.values())) + " " + " UNION ALL ".join(f"SELECT '{name}' AS delay, CAST(sum(o) AS BIGINT) AS on_time, CAST(sum(n) AS BIGINT) AS final, count(*) FILTER (o = n) AS complete_windows, count(*) AS windows FROM (SELECT count(*) FILTER (arv <= pt) AS o, count(*) AS n FROM w JOIN p{i} USING (we) WHERE pt IS NOT NULL GROUP BY event_type, we)" for i, name in enumerate(DELAYS)))
def m05_completeness(spark, sf_dir):
    """A longer delay makes the on-time pane more complete."""
    out, e = None, io.events(spark, sf_dir)
    for name in DELAYS:
        p = baselines.streaming_wm(e, ["event_type"], windows.Fixed("2 hours"), clock.BoundedDelay(name), CENTS)
        one = measures.completeness(p, ["event_type", "win_start"]).withColumn("delay", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query(f"""WITH {ARR}, m AS (SELECT et, arv, (SELECT max(b.et) FROM arr b WHERE b.arv < a.arv) - {HOUR} AS wm FROM arr a), l AS (SELECT greatest(coalesce(wm - et, 0), 0) AS lateness FROM m)
SELECT count(*) AS n, count(*) FILTER (lateness > 0) AS late, max(lateness) AS most, CAST((SELECT quantile_disc(lateness, 0.5) FROM l WHERE lateness > 0) AS BIGINT) AS median FROM l""")
def m07_late(spark, sf_dir):
    return measures.late(clock.mark_late(io.events(spark, sf_dir), "1 hour"))


@query(f"""WITH {ARR}, {fixed_sql(DAY)}, {pass_sql()}, f AS (SELECT event_type, ws, arv, {AFTER_PASS} AS fire FROM w LEFT JOIN p USING (we)), g AS (SELECT event_type, ws, min(arv) AS arv, min(fire) AS fire FROM f GROUP BY ALL),
t AS (SELECT DISTINCT x - x % {DAY} + {DAY} AS t FROM (SELECT arv AS x FROM f UNION ALL SELECT fire FROM f WHERE fire IS NOT NULL))
SELECT t, (SELECT count(*) FROM f WHERE arv < t) - (SELECT count(*) FROM f WHERE fire < t) AS discarding, (SELECT count(*) FROM f WHERE arv < t) AS accumulating, (SELECT count(*) FROM f WHERE arv < t) + (SELECT count(*) FROM g WHERE fire < t) AS retracting,
 (SELECT count(*) FROM g WHERE arv < t) AS accumulating_combined, (SELECT count(*) FROM g WHERE arv < t) + (SELECT count(*) FROM g WHERE fire < t) AS retracting_combined FROM t""")
def m09_state_size(spark, sf_dir):
    return measures.state_size(fired(spark, sf_dir, triggers.default_trigger()), ["event_type", "win_start"], "1 day")


@query(f"WITH {ARR}, {SNAPSHOTS}, {sessions_sql(6 * HOUR)}, k AS (SELECT DISTINCT user_id, win_start, win_end FROM fin), a AS (SELECT user_id, ws AS win_start, we AS win_end FROM em GROUP BY ALL), r AS (SELECT user_id, win_start, win_end FROM signed GROUP BY ALL HAVING sum(sign) > 0) SELECT 'accumulating' AS mode, count(*) AS orphans FROM a ANTI JOIN k USING (user_id, win_start, win_end) UNION ALL SELECT 'retracting', count(*) FROM r ANTI JOIN k USING (user_id, win_start, win_end)")
def m11_orphans(spark, sf_dir):
    """Sessions that were emitted and have since grown: left over unless retracted."""
    finals = windows.Sessions(SESSION).aggregate(io.events(spark, sf_dir), ["user_id"], [c.count_()])
    a, b = (measures.orphans(session_rows(spark, sf_dir, m), ["user_id"], finals).select(F.lit(m).alias("mode"), "orphans") for m in (refine.ACCUMULATING, refine.RETRACTING))
    return a.unionByName(b)


@query("SELECT count(*) AS before, 2 * count(*) AS after FROM events")
def m12_fanout(spark, sf_dir):
    return measures.fanout(io.events(spark, sf_dir), windows.Sliding("2 hours", "1 hour"))


@query("SELECT 0::BIGINT AS only_first, 0::BIGINT AS only_second")
def m14_same_final(spark, sf_dir):
    """Finals of the pane engine against plain batch."""
    e, day = io.events(spark, sf_dir), windows.Fixed("1 day")
    finals = sinks.latest(windowed_panes(e, ["event_type"], day, triggers.Repeat(triggers.Every("6 hours")), refine.ACCUMULATING, CENTS), ["event_type"]).select("event_type", "win_start", "n", "total")
    batch = day.assign(e).groupBy("event_type", "win_start").agg(F.count("*").alias("n"), F.sum("cents").alias("total"))
    return measures.same_final(finals, batch)


@query(f"WITH {ARR}, {fixed_sql(DAY)} SELECT event_type, ws AS win_start, we AS win_end, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM w GROUP BY ALL")
def r06_additive_sink(spark, sf_dir):
    """Discarding panes add up to the final result."""
    p = windowed_panes(io.events(spark, sf_dir), ["event_type"], windows.Fixed("1 day"), triggers.Repeat(triggers.Every("6 hours")), refine.DISCARDING, CENTS)
    return sinks.additive(p, ["event_type"], ["n", "total"])


@query(f"""WITH {ARR}, {fixed_sql(DAY)} SELECT event_type, ws AS win_start, min(cents) AS least, max(cents) AS most, round(avg(cents), 6) AS mean, CAST(floor((CAST(sum(cents * cents) AS DOUBLE) - CAST(sum(cents) AS DOUBLE) * CAST(sum(cents) AS DOUBLE) / count(*)) / (count(*) - 1)) AS BIGINT) AS variance, count(DISTINCT user_id) AS users, CAST(quantile_disc(cents, 0.5) AS BIGINT) AS median, arg_min(event_id, (et, event_id)) AS first_id, arg_max(event_id, (et, event_id)) AS last_id,
 list_sort(list(cents), 'DESC')[1:3]::VARCHAR AS top3 FROM w GROUP BY ALL""")
def c09_combiners(spark, sf_dir):
    """All combiners, merged from the panes of a day."""
    aggs = [c.min_("cents"), c.max_("cents"), c.mean_("cents"), c.variance_("cents"), c.distinct_("user_id", "users"), c.quantile_("cents", 0.5, "median"), c.first_("event_id", name="first_id"), c.last_("event_id", name="last_id"), c.top_("cents", 3, "top3")]
    p = windowed_panes(io.events(spark, sf_dir), ["event_type"], windows.Fixed("1 day"), triggers.Repeat(triggers.Every("12 hours")), refine.ACCUMULATING, aggs)
    out = sinks.latest(p, ["event_type"])
    top = F.concat(F.lit("["), F.array_join(F.col("top3").cast("array<string>"), ", "), F.lit("]"))
    return out.select("event_type", "win_start", "least", "most", F.round("mean", 6).alias("mean"), F.floor("variance").cast("long").alias("variance"), "users", "median", "first_id", "last_id", top.alias("top3"))


@query("SELECT label, i, round(avg(x), 6) AS mean FROM (SELECT label, unnest(range(1, 65)) AS i, unnest(embedding)::DOUBLE AS x FROM embeddings) GROUP BY ALL")
def c09_vector_mean(spark, sf_dir):
    e = io.load(spark, sf_dir, "embeddings", ["label", "embedding"])
    flat = e.select("label", F.posexplode("embedding").alias("i", "x"))
    return flat.groupBy("label", (F.col("i") + 1).cast("long").alias("i")).agg(F.round(F.avg(F.col("x").cast("double")), 6).alias("mean"))


# ---- the same styles under their baseline's name -----------------------------------------------

for _alias, _name in {"b02_batch_on_stream": "x05_batch_total", "b03_batch_windows": "x10_fixed_batch", "b04_micro_batch": "x11_microbatch", "b05_streaming_wm": "x12_fixed_watermark", "b06_streaming_partials": "x13_partials", "b13_lossy": "x18_weak_vs_truth"}.items():
    QUERIES[_alias], SQL[_alias] = QUERIES[_name], SQL[_name]


def either_steps(closed_first: str, closed: str, carried_first: str, carried: str, period: int) -> str:
    """Panes of a user that close with an element or at the boundary after their first, whichever comes first."""
    new = "(p.closed OR o.arv > p.due)"
    return steps_sql("arr", "user_id", "arv, event_id", f"{up('arv', period)} AS due, {carried_first}, {closed_first} AS closed, 0 AS pane", f"CASE WHEN {new} THEN {up('o.arv', period)} ELSE p.due END, {carried.format(new=new)}, {closed.format(new=new)}, p.pane + CAST({new} AS INT)") + " SELECT user_id, CASE WHEN bool_or(closed) THEN max(arv) ELSE max(due) END AS fire_time, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM r GROUP BY user_id, pane"


@query(f"WITH RECURSIVE {ARR}, " + either_steps("false", "CASE WHEN {new} THEN 1 ELSE p.m + 1 END = 5", "1 AS m", "CASE WHEN {new} THEN 1 ELSE p.m + 1 END", 2 * DAY))
def t11_period_or_count(spark, sf_dir):
    """A column trigger and a count as parts of one: every two days, or with five elements."""
    t = triggers.Repeat(triggers.AnyOf((triggers.Every("2 days"), triggers.AfterCount(5))))
    p = windowed_panes(io.events(spark, sf_dir), ["user_id"], windows.GlobalWindow(), t, refine.DISCARDING, CENTS)
    return p.select("user_id", "fire_time", "n", "total")


@query(f"WITH RECURSIVE {ARR}, " + either_steps("false", "NOT {new} AND p.event_type = 'click' AND o.event_type = 'purchase'", "1 AS m", "1", DAY))
def t11_pattern_or_period(spark, sf_dir):
    """When a purchase follows a click, or at the end of the day."""
    t = triggers.Repeat(triggers.AnyOf((triggers.OnPattern(("click", "purchase")), triggers.Every("1 day"))))
    p = windowed_panes(io.events(spark, sf_dir), ["user_id"], windows.GlobalWindow(), t, refine.DISCARDING, CENTS)
    return p.select("user_id", "fire_time", "n", "total")


@query(f"""WITH {ARR}, {fixed_sql(6 * HOUR)}, {pass_sql()}, j AS (SELECT *, arv > pt AS late, row_number() OVER (PARTITION BY event_type, ws, arv > pt ORDER BY arv, event_id) - 1 AS k FROM w JOIN p USING (we) WHERE pt IS NOT NULL),
g AS (SELECT event_type, ws, CASE WHEN late THEN k // 2 ELSE -1 END AS pane, max(arv) AS last, max(pt) AS pt, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM j GROUP BY ALL)
SELECT event_type, ws AS win_start, CASE WHEN pane < 0 THEN pt ELSE last END AS fire_time, n, total FROM g WHERE pane < 0 OR n = 2""")
def t15_watermark_then_count(spark, sf_dir):
    """Once at the watermark, then with every second late element."""
    t = triggers.InSequence((triggers.AtWatermark(), triggers.Repeat(triggers.AfterCount(2))))
    p = windowed_panes(io.events(spark, sf_dir), ["event_type"], windows.Fixed("6 hours"), t, refine.DISCARDING, CENTS, WM)
    return p.select("event_type", "win_start", "fire_time", "n", "total")


@query(f"WITH {ARR}, d AS (SELECT event_type, et - et % {DAY} AS ws, CAST(sum(cents) AS BIGINT) AS total FROM arr GROUP BY ALL) SELECT event_type, count(*) AS n, round(CAST(sum(total) AS DOUBLE) / count(*), 6) AS mean, max(total) AS most, quantile_disc(total, 0.5) AS middle FROM d GROUP BY 1")
def c06_uncombine(spark, sf_dir):
    """Statistics over daily bills that were corrected by retractions: reversible ones are uncombined, the others recomputed from what is left."""
    p = windowed_panes(io.events(spark, sf_dir), ["event_type"], windows.Fixed("1 day"), triggers.early_late("6 hours"), refine.RETRACTING, [c.sum_("cents")], WM)
    out = refine.regroup(p, ["event_type"], [c.count_(), c.mean_("total"), c.max_("total", "most"), c.quantile_("total", 0.5, "middle")], ["win_start", "total"])
    return out.select("event_type", "n", F.round("mean", 6).alias("mean"), "most", "middle")
