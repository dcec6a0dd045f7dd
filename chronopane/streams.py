"""Workloads on the streaming engines; their finals must equal those of the replay and of plain batch."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import functions as F

from .functions import combine as c
from .functions.micros import instant
from .operators import refine, relops, triggers, windows
from .operators.clock import BoundedDelay
from .plans.api import windowed_panes
from .registry import SQL, query
from .sources import io, sinks
from .streaming import microbatch, stateful
from .workloads import ARR, CENTS, DAY, HOUR, SESSION, fixed_sql, log_join, revenue, sessions_sql


def shared_folder(spark) -> str:
    """A new folder that all machines see (the cluster's checkpoint folder; a temporary one on a single machine)."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        base = "file://" + tempfile.mkdtemp(prefix="streams-")
    return f"{base.rstrip('/')}/{uuid.uuid4().hex}"


def rounds(spark, sf_dir, where: str | None = None):
    """The event stream replayed in rounds of arrival, and a folder for what is made of it."""
    folder = shared_folder(spark)
    e = io.events(spark, sf_dir)
    io.replay(e.where(where) if where else e, "8 days", folder)
    return io.file_stream(spark, f"{folder}/rounds", microbatch.ELEMENTS), folder


DAILY = f"WITH {ARR}, {fixed_sql(DAY)} SELECT event_type, ws AS win_start, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM w GROUP BY ALL"


def count_sum():
    return [F.count(F.lit(1)).alias("n"), F.sum("cents").alias("total")]


@query(DAILY)
def s_fixed_update(spark, sf_dir):
    """Native fixed windows in update mode; the last row of a window counts."""
    stream, folder = rounds(spark, sf_dir)
    out = microbatch.run(microbatch.aligned(stream, ["event_type"], "1 day", count_sum(), "4 days"), folder, "update")
    return microbatch.upserted(out, ["event_type", "win_start", "win_end"]).select("event_type", "win_start", "n", "total")


@query(f"WITH {ARR}, s AS (SELECT event_type, unnest([et - et % {12 * HOUR}, et - et % {12 * HOUR} - {12 * HOUR}]) AS ws, cents FROM arr), c AS (SELECT event_type, ws AS win_start, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM s GROUP BY ALL) SELECT * FROM c WHERE win_start + {DAY} <= (SELECT max(et) - {4 * DAY} FROM arr)")
def s_sliding_append(spark, sf_dir):
    """Native sliding windows in append mode: each once, when the watermark has passed it."""
    stream, folder = rounds(spark, sf_dir)
    out = microbatch.run(microbatch.aligned(stream, ["event_type"], "1 day", count_sum(), "4 days", "12 hours"), folder, "append")
    return out.select("event_type", "win_start", "n", "total")


@query(f"""WITH {ARR}, l AS (SELECT *, CASE WHEN et - lag(et) OVER (PARTITION BY user_id ORDER BY et) < {6 * HOUR} THEN 0 ELSE 1 END AS new FROM arr), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY et) AS island FROM l),
f AS (SELECT user_id, min(et) AS win_start, max(et) + {6 * HOUR} AS win_end, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM s GROUP BY user_id, island) SELECT * FROM f WHERE win_end - 1 <= (SELECT max(et) - {4 * DAY} FROM arr)""")
def s_sessions_append(spark, sf_dir):
    stream, folder = rounds(spark, sf_dir)
    out = microbatch.run(microbatch.sessions(stream, ["user_id"], "6 hours", count_sum(), "4 days"), folder, "append")
    return out.select("user_id", "win_start", "win_end", "n", "total")


@query(f"WITH {ARR} SELECT user_id, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM arr GROUP BY 1")
def s_global_complete(spark, sf_dir):
    """The global window in complete mode: every round rewrites all keys; the last round is the result."""
    stream, folder = rounds(spark, sf_dir)
    out = microbatch.run(stream.groupBy("user_id").agg(*count_sum()), folder, "complete")
    return microbatch.upserted(out, ["user_id"])


def stateful_panes(spark, sf_dir, trigger, mode):
    stream, folder = rounds(spark, sf_dir)
    with stateful.with_rocks(spark):
        return microbatch.run(stateful.panes(stream, "event_type", "1 day", trigger, mode), folder, "update")


@query(DAILY)
def s_stateful_retracting(spark, sf_dir):
    """Signed panes from state and timers; their net is the final result."""
    out = stateful_panes(spark, sf_dir, "round", refine.RETRACTING)
    return sinks.signed(out, ["key", "win_start"], ["n", "total"]).withColumnRenamed("key", "event_type")


@query(DAILY)
def s_stateful_discarding(spark, sf_dir):
    out = stateful_panes(spark, sf_dir, "round", refine.DISCARDING)
    return out.groupBy(F.col("key").alias("event_type"), "win_start").agg(F.sum("n").alias("n"), F.sum("total").alias("total"))


@query(f"WITH {ARR}, a AS (SELECT user_id, event_id AS click, et AS t1 FROM arr WHERE event_type = 'click'), b AS (SELECT user_id, event_id AS purchase, et AS t2 FROM arr WHERE event_type = 'purchase') SELECT click, purchase FROM a JOIN b USING (user_id) WHERE t2 BETWEEN t1 AND t1 + {6 * HOUR}")
def s_stream_join(spark, sf_dir):
    """Two streams joined within six hours of event time."""
    stream, folder = rounds(spark, sf_dir)
    other = io.file_stream(spark, f"{folder}/rounds", microbatch.ELEMENTS)
    a = microbatch.stamped(stream).where("event_type = 'click'").select(F.col("user_id").alias("u1"), F.col("event_id").alias("click"), F.col("ts").alias("t1"))
    b = microbatch.stamped(other).where("event_type = 'purchase'").select(F.col("user_id").alias("u2"), F.col("event_id").alias("purchase"), F.col("ts").alias("t2"))
    cond = F.expr("u1 = u2 AND t2 >= t1 AND t2 <= t1 + INTERVAL 6 HOURS")
    return microbatch.run(relops.stream_join(a, b, cond, "t1", "t2", "4 days").select("click", "purchase"), folder, "append").select("click", "purchase")


@query(f"WITH {ARR} SELECT event_id, cents FROM arr")
def s_dedup(spark, sf_dir):
    """All elements, of which some were delivered twice, kept once within a watermark that holds back for the latest arrival."""
    from .baselines import repeated

    folder = shared_folder(spark)
    io.replay(repeated(io.events(spark, sf_dir), 3), "8 days", folder)
    stream = microbatch.stamped(io.file_stream(spark, f"{folder}/rounds", microbatch.ELEMENTS))
    once = stream.withWatermark("ts", "4 days").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "cents")
    return microbatch.run(once, folder, "append").select("event_id", "cents")


@query(f"WITH {ARR}, {sessions_sql(6 * HOUR)} SELECT user_id, win_start, win_end, n, total FROM fin")
def s_sessions_retracting(spark, sf_dir):
    """The pipeline of ``x14_sessions_retract`` on a stream: sessions merge in state and take back what they absorb; the net is the final sessions."""
    stream, folder = rounds(spark, sf_dir)
    out = windowed_panes(stream, ["user_id"], windows.Sessions(SESSION), triggers.early_late("1 day"), refine.RETRACTING, CENTS, BoundedDelay("1 hour"), "4 days", engine="stateful")
    with stateful.with_rocks(spark):
        emitted = microbatch.run(out, folder, "update")
    return sinks.signed(emitted, ["user_id", "win_start", "win_end"], ["n", "total"])


@query(f"WITH {ARR}, {fixed_sql(DAY)} SELECT event_type, ws AS win_start, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total, max(cents) AS most FROM w GROUP BY ALL")
def s_engine_microbatch(spark, sf_dir):
    """Fixed windows with partials through the one entry point, on native aggregates in update mode."""
    stream, folder = rounds(spark, sf_dir)
    out = windowed_panes(stream, ["event_type"], windows.Fixed("1 day"), triggers.early_late("6 hours"), refine.ACCUMULATING, [*CENTS, c.max_("cents")], BoundedDelay("1 hour"), "4 days", engine="microbatch")
    return microbatch.upserted(microbatch.run(out, folder, "update"), ["event_type", "win_start", "win_end"]).drop("win_end")


@query(f"WITH {ARR} SELECT user_id, count(*) AS n, CAST(sum(cents) AS BIGINT) AS total FROM arr GROUP BY 1")
def s_batch_on_stream(spark, sf_dir):
    """Plain batch on the streaming engine: one window over all time, nothing shown before the input ends."""
    stream, folder = rounds(spark, sf_dir)
    last = microbatch.run(stream.groupBy("user_id").agg(*count_sum()), folder, "complete")
    return last.where(F.col("batch_id") == last.agg(F.max("batch_id")).first()[0]).drop("batch_id")


@query(SQL["x17_log_join"])
def s_log_join(spark, sf_dir):
    """``x17_log_join`` with orders and lines as streams that come in rounds, by the same two functions."""
    folder = shared_folder(spark)

    def source(name: str, time: str):
        table = io.load(spark, sf_dir, name)
        io.replay(table.withColumn("at", instant(time)), "1000 days", f"{folder}/{name}", "at")
        return io.file_stream(spark, f"{folder}/{name}/rounds", table.schema)

    return revenue(microbatch.run(log_join(source("orders", "o_orderdate"), source("lineitem", "l_shipdate")), folder, "append"))


@query(f"""WITH {ARR}, a AS (SELECT user_id, event_id AS click, et AS t1 FROM arr WHERE event_type = 'click'), b AS (SELECT user_id, event_id AS purchase, et AS t2 FROM arr WHERE event_type = 'purchase'), m AS (SELECT max(et) - {4 * DAY} AS wm FROM arr)
SELECT click, purchase FROM a LEFT JOIN b ON a.user_id = b.user_id AND t2 BETWEEN t1 AND t1 + {6 * HOUR}, m WHERE purchase IS NOT NULL OR t1 + {6 * HOUR} < (SELECT min(x) FROM (SELECT max(t1) - {4 * DAY} AS x FROM a UNION ALL SELECT max(t2) - {4 * DAY} FROM b))""")
def s_stream_left_join(spark, sf_dir):
    """Left outer join of two streams: a click without a purchase comes out when the watermark rules one out."""
    stream, folder = rounds(spark, sf_dir)
    other = io.file_stream(spark, f"{folder}/rounds", microbatch.ELEMENTS)
    a = microbatch.stamped(stream).where("event_type = 'click'").select(F.col("user_id").alias("u1"), F.col("event_id").alias("click"), F.col("ts").alias("t1"))
    b = microbatch.stamped(other).where("event_type = 'purchase'").select(F.col("user_id").alias("u2"), F.col("event_id").alias("purchase"), F.col("ts").alias("t2"))
    cond = F.expr("u1 = u2 AND t2 >= t1 AND t2 <= t1 + INTERVAL 6 HOURS")
    return microbatch.run(relops.stream_join(a, b, cond, "t1", "t2", "4 days", "left_outer").select("click", "purchase"), folder, "append").select("click", "purchase")
