"""Operators that a user of the methods needs beside them, on the given tables, each with its SQL."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Window
from pyspark.sql import functions as F

from .functions import udf
from .functions.micros import instant
from .operators import clock, relops, windows
from .registry import query
from .sources import io, sinks
from .sources.io import load
from .workloads import ARR, DAY, HOUR, fixed_sql


def cents(c: str):
    return F.round(F.col(c) * 100).cast("long")


@query("SELECT event_id, user_id FROM events WHERE event_type = 'purchase'")
def op_scan(spark, sf_dir):
    return load(spark, sf_dir, "events", where="event_type = 'purchase'").select("event_id", "user_id")


@query("SELECT event_id, user_id % 10 AS shard, upper(event_type) AS kind, CAST(round(value * 100) AS BIGINT) AS cents FROM events")
def op_project(spark, sf_dir):
    return load(spark, sf_dir, "events", ["event_id", "user_id", "event_type", "value"]).select("event_id", (F.col("user_id") % 10).alias("shard"), F.upper("event_type").alias("kind"), cents("value").alias("cents"))


@query("SELECT o_orderkey FROM orders WHERE o_orderstatus IN ('F', 'O') AND o_orderpriority LIKE '1%' AND o_totalprice BETWEEN 1000 AND 200000 AND o_custkey IS NOT DISTINCT FROM o_custkey")
def op_filter(spark, sf_dir):
    """Conditions on attributes only, over all orders."""
    k = F.col("o_custkey")
    return load(spark, sf_dir, "orders").where(F.col("o_orderstatus").isin("F", "O") & F.col("o_orderpriority").like("1%") & F.col("o_totalprice").between(1000, 200000) & k.eqNullSafe(k)).select("o_orderkey")


@query("SELECT event_id FROM events WHERE ts >= TIMESTAMP '2024-01-09' AND ts < TIMESTAMP '2024-01-12'")
def op_prune(spark, sf_dir):
    """A window range as a plain predicate on the column itself, which reaches the scan."""
    return load(spark, sf_dir, "events", ["event_id", "ts"], where="ts >= timestamp_ntz'2024-01-09' and ts < timestamp_ntz'2024-01-12'").select("event_id")


JOINED = "SELECT {0}, count(*) AS n, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS total FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1"


def orders_lines(spark, sf_dir, hint):
    o, li = load(spark, sf_dir, "orders", ["o_orderkey", "o_orderstatus"]), load(spark, sf_dir, "lineitem", ["l_orderkey", "l_extendedprice"])
    return o.hint(hint).join(li, o.o_orderkey == li.l_orderkey).groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.sum(cents("l_extendedprice")).alias("total"))


@query(JOINED.format("o_orderstatus"))
def op_join_smj(spark, sf_dir):
    return orders_lines(spark, sf_dir, "merge")


@query(JOINED.format("o_orderstatus"))
def op_join_shj(spark, sf_dir):
    return orders_lines(spark, sf_dir, "shuffle_hash")


@query("SELECT n_name, r_name, count(*) AS n FROM customer JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ALL")
def op_join_bhj(spark, sf_dir):
    """Nations and regions are fixed lists of 25 and 5 rows."""
    c = load(spark, sf_dir, "customer", ["c_nationkey"]).groupBy("c_nationkey").agg(F.count("*").alias("n"))
    n, r = load(spark, sf_dir, "nation"), load(spark, sf_dir, "region", ["r_regionkey", "r_name"])
    return c.join(F.broadcast(n), F.col("n_nationkey") == F.col("c_nationkey")).join(F.broadcast(r), F.col("r_regionkey") == F.col("n_regionkey")).groupBy("n_name", "r_name").agg(F.sum("n").alias("n"))


def whole_sql(kind):
    return f"SELECT d.doc_id AS left_id, l.doc_id AS right_id, quality FROM documents d {kind} JOIN labels l ON d.doc_id = l.doc_id"


def whole_join(spark, sf_dir, how):
    """All documents and all labels."""
    d = load(spark, sf_dir, "documents", ["doc_id"]).withColumnRenamed("doc_id", "left_id")
    lab = load(spark, sf_dir, "labels", ["doc_id", "quality"]).withColumnRenamed("doc_id", "right_id")
    return d.join(lab, F.col("left_id") == F.col("right_id"), how)


@query(whole_sql("LEFT"))
def op_join_left(spark, sf_dir):
    return whole_join(spark, sf_dir, "left")


@query(whole_sql("RIGHT"))
def op_join_right(spark, sf_dir):
    return whole_join(spark, sf_dir, "right")


@query(whole_sql("FULL"))
def op_join_full(spark, sf_dir):
    return whole_join(spark, sf_dir, "full")


@query("SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 300000)")
def op_semi(spark, sf_dir):
    o = load(spark, sf_dir, "orders", ["o_custkey"], "o_totalprice > 300000")
    return load(spark, sf_dir, "customer", ["c_custkey"]).join(o, F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@query("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_custkey IS NOT NULL)")
def op_anti(spark, sf_dir):
    return load(spark, sf_dir, "customer", ["c_custkey"]).join(load(spark, sf_dir, "orders", ["o_custkey"]), F.col("c_custkey") == F.col("o_custkey"), "left_anti")


@query("SELECT a.r_name AS a, b.n_name AS b FROM region a JOIN nation b ON a.r_regionkey < b.n_regionkey")
def op_theta(spark, sf_dir):
    """A theta join of two fixed lists (5 and 25 rows)."""
    r, n = load(spark, sf_dir, "region"), load(spark, sf_dir, "nation")
    return n.join(F.broadcast(r), F.col("r_regionkey") < F.col("n_regionkey")).select(F.col("r_name").alias("a"), F.col("n_name").alias("b"))


@query(f"WITH {ARR} SELECT d AS day, count(*) AS n FROM arr JOIN (SELECT {1704067200000000} + i * {DAY} + i * {HOUR} AS s, i AS d FROM range(0, 20) t(i)) ON et >= s AND et < s + {30 * HOUR} GROUP BY 1")
def op_range_join(spark, sf_dir):
    r = spark.range(20).select((F.lit(1704067200000000) + F.col("id") * (DAY + HOUR)).alias("s"), F.col("id").alias("day")).withColumn("e", F.col("s") + 30 * HOUR)
    return relops.range_join(io.events(spark, sf_dir).select("event_id", "event_time"), r, "event_time", "s", "e", "1 day").groupBy("day").agg(F.count("*").alias("n"))


def asof_sql(op: str, fn: str) -> str:
    return f"WITH {ARR} SELECT a.event_id, (SELECT {fn}(b.et) FROM arr b WHERE b.user_id = a.user_id AND b.event_type = 'signup' AND b.et {op} a.et) AS signup FROM arr a WHERE a.event_type = 'purchase'"


def asof_signup(spark, sf_dir, direction):
    e = io.events(spark, sf_dir)
    buys = e.where("event_type = 'purchase'").select("event_id", "user_id", "event_time")
    signs = e.where("event_type = 'signup'").select("user_id", F.col("event_time").alias("signup"))
    return relops.asof(buys, signs, "event_time", "signup", ["signup"], ["user_id"], direction).select("event_id", "signup")


@query(asof_sql("<=", "max"))
def op_asof(spark, sf_dir):
    return asof_signup(spark, sf_dir, "previous")


@query(asof_sql(">=", "min"))
def op_asof_next(spark, sf_dir):
    return asof_signup(spark, sf_dir, "next")


@query(f"WITH {ARR} SELECT a.event_id AS click, b.event_id AS purchase FROM arr a JOIN arr b ON a.user_id = b.user_id AND b.et BETWEEN a.et AND a.et + {6 * HOUR} WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
def op_interval_join(spark, sf_dir):
    e = io.events(spark, sf_dir)
    a = e.where("event_type = 'click'").select("user_id", F.col("event_id").alias("click"), F.col("event_time").alias("t1"))
    b = e.where("event_type = 'purchase'").select("user_id", F.col("event_id").alias("purchase"), F.col("event_time").alias("t2"))
    return relops.interval_join(a, b, ["user_id"], "t1", "t2", "6 hours").select("click", "purchase")


@query(f"WITH {ARR}, {fixed_sql(DAY)}, a AS (SELECT user_id, ws, count(*) AS clicks FROM w WHERE event_type = 'click' GROUP BY ALL), b AS (SELECT user_id, ws, count(*) AS buys FROM w WHERE event_type = 'purchase' GROUP BY ALL) SELECT user_id, ws AS win_start, clicks, buys FROM a FULL JOIN b USING (user_id, ws)")
def op_window_join(spark, sf_dir):
    e = windows.Fixed("1 day").assign(io.events(spark, sf_dir))
    n = lambda t, name: e.where(F.col("event_type") == t).groupBy("user_id", "win_start", "win_end").agg(F.count("*").alias(name))
    return relops.window_join(n("click", "clicks"), n("purchase", "buys"), ["user_id"], "full").drop("win_end")


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(CAST(round(l_quantity * 100) AS BIGINT)) AS BIGINT) AS qty, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS price FROM lineitem WHERE l_shipdate <= TIMESTAMP '1998-09-02' GROUP BY ALL")
def op_agg(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem", ["l_returnflag", "l_linestatus", "l_quantity", "l_extendedprice", "l_shipdate"], "l_shipdate <= timestamp_ntz'1998-09-02'")
    return li.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.sum(cents("l_quantity")).alias("qty"), F.sum(cents("l_extendedprice")).alias("price"))


@query("SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
def op_distinct(spark, sf_dir):
    return load(spark, sf_dir, "events", ["event_type", "user_id"]).groupBy("event_type").agg(F.count_distinct("user_id").alias("users"))


@query()
def op_distinct_approx(spark, sf_dir):
    return load(spark, sf_dir, "events", ["event_type", "user_id"]).groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


SETS = "SELECT n_regionkey, event_type, count(*) AS n FROM events JOIN customer ON user_id = c_custkey JOIN nation ON n_nationkey = c_nationkey GROUP BY {0}"


def by_region(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["user_id", "event_type"]).join(load(spark, sf_dir, "customer", ["c_custkey", "c_nationkey"]), F.col("user_id") == F.col("c_custkey"))
    return e.join(F.broadcast(load(spark, sf_dir, "nation", ["n_nationkey", "n_regionkey"])), F.col("n_nationkey") == F.col("c_nationkey"))


@query(SETS.format("ROLLUP (n_regionkey, event_type)"))
def op_rollup(spark, sf_dir):
    return by_region(spark, sf_dir).rollup("n_regionkey", "event_type").agg(F.count("*").alias("n"))


@query(SETS.format("CUBE (n_regionkey, event_type)"))
def op_cube(spark, sf_dir):
    return by_region(spark, sf_dir).cube("n_regionkey", "event_type").agg(F.count("*").alias("n"))


@query(SETS.format("GROUPING SETS ((n_regionkey), (event_type))"))
def op_gsets(spark, sf_dir):
    return by_region(spark, sf_dir).groupingSets([("n_regionkey",), ("event_type",)], "n_regionkey", "event_type").agg(F.count("*").alias("n"))


@query("SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view, count(*) FILTER (value > 100) AS large FROM events GROUP BY 1")
def op_pivot(spark, sf_dir):
    e = load(spark, sf_dir, "events", ["user_id", "event_type", "value"])
    p = e.groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).na.fill(0)
    return p.join(e.groupBy("user_id").agg(F.count_if(F.col("value") > 100).alias("large")), "user_id")


@query("SELECT event_type, quantile_disc(value, 0.5) AS q50, quantile_disc(value, 0.9) AS q90 FROM events GROUP BY 1")
def op_quantile(spark, sf_dir):
    q = lambda x: F.expr(f"percentile_disc({x}) WITHIN GROUP (ORDER BY value)")
    return load(spark, sf_dir, "events", ["event_type", "value"]).groupBy("event_type").agg(q(0.5).alias("q50"), q(0.9).alias("q90"))


@query()
def op_quantile_approx(spark, sf_dir):
    return load(spark, sf_dir, "events", ["event_type", "value"]).groupBy("event_type").agg(F.percentile_approx("value", [0.5, 0.9], 10_000).alias("q"))


@query("SELECT conv_id, string_agg(role, '>' ORDER BY turn) AS roles FROM conversations GROUP BY 1")
def op_collect(spark, sf_dir):
    c = load(spark, sf_dir, "conversations", ["conv_id", "turn", "role"])
    return c.groupBy("conv_id").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("turn", "role"))), lambda x: x["role"]), ">").alias("roles"))


@query("SELECT o_orderkey, CAST(row_number() OVER w AS BIGINT) AS rn, CAST(rank() OVER p AS BIGINT) AS rk, CAST(dense_rank() OVER p AS BIGINT) AS dr, CAST(ntile(4) OVER w AS BIGINT) AS quarter, round(percent_rank() OVER p, 6) AS pr, round(cume_dist() OVER p, 6) AS cd FROM orders WINDOW w AS (PARTITION BY o_orderstatus ORDER BY o_custkey, o_orderkey), p AS (PARTITION BY o_orderstatus ORDER BY o_custkey)")
def op_rank(spark, sf_dir):
    w, p = (Window.partitionBy("o_orderstatus").orderBy(*c) for c in (("o_custkey", "o_orderkey"), ("o_custkey",)))
    o = load(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderstatus"])
    long = lambda c: c.cast("long")
    return o.select("o_orderkey", long(F.row_number().over(w)).alias("rn"), long(F.rank().over(p)).alias("rk"), long(F.dense_rank().over(p)).alias("dr"), long(F.ntile(4).over(w)).alias("quarter"), F.round(F.percent_rank().over(p), 6).alias("pr"), F.round(F.cume_dist().over(p), 6).alias("cd"))


@query("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id, 2) OVER w AS after, first_value(event_id) OVER w AS first, nth_value(event_id, 2) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)")
def op_lag_lead(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("event_id")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return load(spark, sf_dir, "events", ["event_id", "user_id"]).select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id", 2).over(w).alias("after"), F.first("event_id").over(w).alias("first"), F.nth_value("event_id", 2).over(whole).alias("second"))


@query(f"WITH {ARR} SELECT event_id, CAST(sum(cents) OVER (PARTITION BY user_id ORDER BY et, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS last3, count(*) OVER (PARTITION BY user_id ORDER BY et RANGE BETWEEN {6 * HOUR} PRECEDING AND CURRENT ROW) AS near, CAST(sum(cents) OVER (PARTITION BY user_id ORDER BY et, event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running FROM arr")
def op_frames(spark, sf_dir):
    w, r = Window.partitionBy("user_id").orderBy("event_time", "event_id"), Window.partitionBy("user_id").orderBy("event_time")
    return io.events(spark, sf_dir).select("event_id", F.sum("cents").over(w.rowsBetween(-2, 0)).alias("last3"), F.count("*").over(r.rangeBetween(-6 * HOUR, 0)).alias("near"), F.sum("cents").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def op_topk(spark, sf_dir):
    return load(spark, sf_dir, "orders", ["o_orderkey", "o_totalprice"]).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


@query(f"WITH {ARR}, {fixed_sql(DAY)} SELECT ws AS win_start, event_id, cents FROM w QUALIFY row_number() OVER (PARTITION BY ws ORDER BY cents DESC, event_id) <= 3")
def op_topk_window(spark, sf_dir):
    w = Window.partitionBy("win_start").orderBy(F.desc("cents"), "event_id")
    return windows.Fixed("1 day").assign(io.events(spark, sf_dir)).withColumn("r", F.row_number().over(w)).where("r <= 3").select("win_start", "event_id", "cents")


def set_sql(op: str) -> str:
    return f"SELECT c_custkey AS k FROM customer {op} SELECT o_custkey FROM orders"


def two_sets(spark, sf_dir):
    return load(spark, sf_dir, "customer", ["c_custkey"]).select(F.col("c_custkey").alias("k")), load(spark, sf_dir, "orders", ["o_custkey"]).select(F.col("o_custkey").alias("k"))


@query(set_sql("UNION ALL"))
def op_union_all(spark, sf_dir):
    a, b = two_sets(spark, sf_dir)
    return a.unionByName(b)


@query(set_sql("UNION"))
def op_union(spark, sf_dir):
    a, b = two_sets(spark, sf_dir)
    return a.unionByName(b).distinct()


@query(set_sql("INTERSECT"))
def op_intersect(spark, sf_dir):
    a, b = two_sets(spark, sf_dir)
    return a.intersect(b)


@query(set_sql("INTERSECT ALL"))
def op_intersect_all(spark, sf_dir):
    a, b = two_sets(spark, sf_dir)
    return a.intersectAll(b)


@query(set_sql("EXCEPT"))
def op_except(spark, sf_dir):
    a, b = two_sets(spark, sf_dir)
    return a.subtract(b)


@query("SELECT o_custkey AS k FROM orders EXCEPT ALL SELECT c_custkey FROM customer")
def op_except_all(spark, sf_dir):
    a, b = two_sets(spark, sf_dir)
    return b.exceptAll(a)


@query(f"WITH {ARR} SELECT event_id, cents FROM arr")
def op_dedup(spark, sf_dir):
    """All elements, of which some were delivered twice, each once."""
    from .baselines import repeated

    return sinks.dropped_duplicates(repeated(io.events(spark, sf_dir), 3), "event_id", "arrival_time").select("event_id", "cents")


@query("SELECT p_partkey, length(p_name) AS n, lower(p_name) AS low, substring(p_name, 2, 3) AS mid, string_split(p_name, ' ')[1] AS first, regexp_extract(p_type, '([A-Z]+)', 1) AS word, concat_ws('-', p_brand, trim(p_type)) AS both, replace(p_name, 'a', 'A') AS repl FROM part")
def op_string(spark, sf_dir):
    p = load(spark, sf_dir, "part", ["p_partkey", "p_name", "p_type", "p_brand"])
    return p.select("p_partkey", F.length("p_name").cast("long").alias("n"), F.lower("p_name").alias("low"), F.substring("p_name", 2, 3).alias("mid"), F.split("p_name", " ")[0].alias("first"), F.regexp_extract("p_type", "([A-Z]+)", 1).alias("word"), F.concat_ws("-", "p_brand", F.trim("p_type")).alias("both"), F.replace("p_name", F.lit("a"), F.lit("A")).alias("repl"))


@query(f"SELECT event_id, epoch_us(date_trunc('hour', ts)) AS hour, CAST(year(ts) * 100 + month(ts) AS BIGINT) AS ym, CAST(extract(dow FROM ts) AS BIGINT) AS dow, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS days, epoch_us(ts + INTERVAL 1 DAY) AS next FROM events")
def op_date(spark, sf_dir):
    ts = F.col("ts").cast("timestamp")
    return load(spark, sf_dir, "events", ["event_id", "ts"]).select("event_id", F.unix_micros(F.date_trunc("hour", ts)).alias("hour"), (F.year(ts) * 100 + F.month(ts)).cast("long").alias("ym"), (F.dayofweek(ts) - 1).cast("long").alias("dow"), F.date_diff(F.to_date(ts), F.lit("2024-01-01").cast("date")).cast("long").alias("days"), (instant("ts") + DAY).alias("next"))


@query("SELECT l_orderkey, l_linenumber, CAST(round(l_quantity * 100) AS BIGINT) % 7 AS m, CAST(floor(l_extendedprice) AS BIGINT) AS f, CAST(ceil(l_extendedprice) AS BIGINT) AS c, greatest(l_discount, l_tax) AS g, least(l_discount, l_tax) AS s, round(sqrt(l_quantity), 6) AS r FROM lineitem")
def op_math(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem", ["l_orderkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax"])
    return li.select("l_orderkey", "l_linenumber", F.pmod(cents("l_quantity"), F.lit(7)).alias("m"), F.floor("l_extendedprice").cast("long").alias("f"), F.ceil("l_extendedprice").cast("long").alias("c"), F.greatest("l_discount", "l_tax").alias("g"), F.least("l_discount", "l_tax").alias("s"), F.round(F.sqrt("l_quantity"), 6).alias("r"))


@query("SELECT vec_id, len(embedding) AS n, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS positive, round(list_sum(list_transform(embedding[1:8], lambda x: x::DOUBLE * x::DOUBLE)), 6) AS head FROM embeddings")
def op_array(spark, sf_dir):
    e = load(spark, sf_dir, "embeddings", ["vec_id", "embedding"])
    head = F.aggregate(F.slice("embedding", 1, 8), F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))
    return e.select("vec_id", F.size("embedding").cast("long").alias("n"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"), F.round(head, 6).alias("head"))


@query("SELECT user_id, count(DISTINCT event_type) AS kinds, count(*) FILTER (event_type = 'view') AS views FROM events GROUP BY 1")
def op_map(spark, sf_dir):
    c = load(spark, sf_dir, "events", ["user_id", "event_type"]).groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = c.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.size(F.map_keys("m")).cast("long").alias("kinds"), F.coalesce(F.try_element_at("m", F.lit("view")), F.lit(0)).cast("long").alias("views"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def op_json(spark, sf_dir):
    return load(spark, sf_dir, "events", ["event_id", "props"]).select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders) AND EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o.o_orderkey AND l_quantity > 45)")
def op_subquery(spark, sf_dir):
    register_views(spark, sf_dir, "orders", "lineitem")
    return spark.sql("SELECT o_orderkey FROM cp_orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM cp_orders) AND EXISTS (SELECT 1 FROM cp_lineitem WHERE l_orderkey = o.o_orderkey AND l_quantity > 45)")


def register_views(spark, sf_dir, *names: str) -> None:
    """Tables as temporary views with the prefix ``cp_``."""
    for n in names:
        load(spark, sf_dir, n).createOrReplaceTempView(f"cp_{n}")


@query(f"SELECT event_type, epoch_us(time_bucket(INTERVAL 2 HOURS, ts)) AS win_start, count(*) AS n FROM events GROUP BY ALL")
def op_sql_window(spark, sf_dir):
    register_views(spark, sf_dir, "events")
    return spark.sql("SELECT event_type, unix_micros(window.start) AS win_start, count(*) AS n FROM (SELECT event_type, cast(ts AS timestamp) AS t FROM cp_events) GROUP BY event_type, window(t, '2 hours')")


@query("SELECT p_partkey, lower(p_name) AS low FROM part")
def op_udf(spark, sf_dir):
    udf.register_all(spark)
    return load(spark, sf_dir, "part", ["p_partkey", "p_name"]).select("p_partkey", F.call_function("fold_case", F.col("p_name")).alias("low"))


@query("SELECT n_name, unnest(list_transform(range(1, length(n_name) + 1), lambda i: n_name[1:i])) AS prefix FROM nation")
def op_udtf(spark, sf_dir):
    udf.register_all(spark)
    register_views(spark, sf_dir, "nation")
    return spark.sql("SELECT n_name, prefix FROM cp_nation, LATERAL prefixes(n_name)")


@query("SELECT label, count(*) AS n FROM embeddings GROUP BY 1")
def op_grouped_map(spark, sf_dir):
    one = lambda t: pa.table({"label": t["label"][:1], "n": pa.array([len(t)], pa.int64())})
    return udf.grouped_map(load(spark, sf_dir, "embeddings", ["label", "vec_id"]), ["label"], one, "label int, n long")


@query(f"WITH {ARR}, m AS (SELECT event_id, et, (SELECT max(b.et) FROM arr b WHERE b.arv < a.arv) - {HOUR} AS wm FROM arr a) SELECT event_id, CASE WHEN wm > et THEN 'side' ELSE 'main' END AS output FROM m")
def op_late_side(spark, sf_dir):
    """Late elements go to a side output; nothing is dropped."""
    e = clock.mark_late(io.events(spark, sf_dir), "1 hour")
    main, side = e.where("not is_late"), e.where("is_late")
    return main.select("event_id", F.lit("main").alias("output")).unionByName(side.select("event_id", F.lit("side").alias("output")))
