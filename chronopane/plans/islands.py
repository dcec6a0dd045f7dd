"""Sessions that evolve: which sessions a key has at each instant, what is emitted and what taken back.

Elements of different final sessions never share a session before, so a final session (an island)
is a unit of work of its own. Inside one, elements are taken in order of arrival; each makes a new
state, which replaces the states that it overlaps. Islands of one element (nearly all, if the gap is
short) take a path of expressions only; the rest stream through sorted partitions, keeping only
the live states of one island. The trigger stays a column: a state is emitted if it fires before
the arrival that replaces it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.combine import Combiner
from ..operators.clock import Watermark
from ..operators.refine import ACCUMULATING, DISCARDING, RETRACTING, timing
from ..operators.triggers import Context, Trigger
from ..operators.windows import Sessions

STATE = "win_start long, win_end long, n long, total long, last string, birth long, death long"


def state_history(df: DataFrame, keys: list[str], gap: int | str | Column, value: str, order: str = "event_id", last: str | None = None) -> DataFrame:
    """One row per distinct state: keys, ``island``, bounds, ``n``, ``total``, ``last``, ``birth`` and ``death`` (null: final).

    ``last`` is the text of column ``last`` in the element that is latest in event time, then order.
    """
    import pyarrow as pa

    s = Sessions(gap)
    e = s.islands(s.assign(df), keys).withColumn("__m", F.count(F.lit(1)).over(Window.partitionBy(*keys, "island")))
    text = F.col(last).cast("string") if last else F.lit(None).cast("string")
    single = e.where("__m = 1").select(*keys, "island", "win_start", "win_end", F.lit(1).cast("long").alias("n"), F.coalesce(value, F.lit(0)).cast("long").alias("total"), text.alias("last"), F.col("arrival_time").alias("birth"), F.lit(None).cast("long").alias("death"))
    many = e.where("__m > 1").select(*keys, "island", "event_time", "arrival_time", F.col(order).alias("__o"), F.col(value).cast("long").alias("__v"), text.alias("__l"), F.col("win_end").alias("__e"))
    many = many.repartition(*keys, "island").sortWithinPartitions(*keys, "island", "arrival_time", "__o")
    k = len(keys) + 1
    schema = many.select(*keys, "island").schema
    names = [*schema.names, "win_start", "win_end", "n", "total", "last", "birth", "death"]

    def scan(batches):
        unit, live, out = None, [], []

        def flush():
            columns = list(zip(*out))
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types)], names=names)

        types = None
        for batch in batches:
            if types is None:
                types = [batch.schema.field(i).type for i in range(k)] + [pa.int64()] * 4 + [pa.string()] + [pa.int64()] * 2
            cols = [batch.column(i).to_pylist() for i in range(batch.num_columns)]
            for row in zip(*cols):
                head, t, a, v = row[:k], row[k], row[k + 1], row[k + 3]
                top = (t, row[k + 2], row[k + 4])
                if head != unit:
                    out += [(*unit, *state[:4], state[4][2], state[5], None) for state in live]
                    unit, live = head, []
                size = row[k + 5] - t
                start, end, n, total = t, t + size, 1, v or 0
                rest = []
                for state in live:
                    if state[0] < t + size and t < state[1]:
                        start, end, n, total = min(start, state[0]), max(end, state[1]), n + state[2], total + state[3]
                        top = max(top, state[4], key=lambda x: x[:2])
                        out.append((*unit, *state[:4], state[4][2], state[5], a))
                    else:
                        rest.append(state)
                live = [*rest, (start, end, n, total, top, a)]
            if out:
                yield flush()
                out.clear()
        out += [(*unit, *state[:4], state[4][2], state[5], None) for state in live]
        if out:
            yield flush()

    for f in STATE.split(", "):
        schema = schema.add(*f.split(" "))
    return single.unionByName(many.mapInArrow(scan, schema))


def session_panes(df: DataFrame, keys: list[str], gap: int | str | Column, trigger: Trigger, mode: str, watermark: Watermark, value: str, order: str = "event_id", last: str | None = None, aggs: list[Combiner] | None = None, seen: DataFrame | None = None) -> DataFrame:
    """Panes of evolving sessions, with ``n`` and ``total`` (and ``last``) as results, or those of ``aggs``.

    Any combiner goes: the elements of an emitted state are those of its island that lie in its bounds
    and arrived by its birth, so its results are a grouping of a join inside the island. ``pane_index``
    counts the emissions of a final session. ``seen``: all elements that moved the watermark, if some were dropped.
    """
    states = state_history(df, keys, gap, value, order, last)
    passes = watermark.pass_times(df if seen is None else seen, states)
    s = states.join(passes, "win_end", "left")
    fire = trigger.next_fire(F.col("birth"), Context([*keys, "island"], ["birth"], F.col("pass_time")))
    s = s.withColumn("fire_time", fire).where("fire_time is not null and (death is null or fire_time < death)")
    unit = [*keys, "island"]
    of_island = Window.partitionBy(*unit).orderBy("fire_time", "win_start")
    shown = timing(s).withColumn("pane_index", (F.row_number().over(of_island) - 1).cast("int")).select(*unit, "win_start", "win_end", "fire_time", "pane_index", "timing", "n", "total", "last", "birth")
    if aggs is not None:
        return with_results(df, keys, gap, shown, mode, aggs, order).withColumn("event_time", F.col("win_end")).drop("island")
    shown = shown.drop("birth")
    # the later emission that takes an earlier one's place: the first of its island that covers it
    o, new = shown.alias("o"), shown.select(*unit, *[F.col(c).alias(f"new_{c}") for c in ("win_start", "win_end", "fire_time", "timing", "pane_index")])
    many = shown.withColumn("__c", F.count(F.lit(1)).over(Window.partitionBy(*unit))).where("__c > 1").drop("__c")
    covers = (F.col("new_fire_time") > F.col("fire_time")) & (F.col("new_win_start") <= F.col("win_start")) & (F.col("new_win_end") >= F.col("win_end"))
    replaced = many.join(new, unit).where(covers).groupBy(*unit, "win_start", "win_end", "fire_time", "n", "total", "last").agg(F.min_by(F.struct("new_fire_time", "new_timing", "new_win_start", "new_win_end", "new_pane_index"), "new_fire_time").alias("by"))
    plus = shown.withColumns({"sign": F.lit(1), "seq": F.lit(1)})
    if mode == DISCARDING:
        gone = replaced.groupBy(*unit, F.col("by.new_fire_time").alias("fire_time"), F.col("by.new_win_start").alias("win_start"), F.col("by.new_win_end").alias("win_end")).agg(F.sum("n").alias("gone_n"), F.sum("total").alias("gone_total"))
        plus = plus.join(gone, [*unit, "fire_time", "win_start", "win_end"], "left")
        plus = plus.withColumns({"n": F.col("n") - F.coalesce("gone_n", F.lit(0)), "total": F.col("total") - F.coalesce("gone_total", F.lit(0))}).drop("gone_n", "gone_total")
    elif mode == RETRACTING:
        minus = replaced.select(*unit, "win_start", "win_end", F.col("by.new_fire_time").alias("fire_time"), F.col("by.new_pane_index").alias("pane_index"), F.col("by.new_timing").alias("timing"), "n", "total", "last", F.lit(-1).alias("sign"), F.lit(0).alias("seq"))
        plus = plus.unionByName(minus)
    elif mode != ACCUMULATING:
        raise ValueError(mode)
    return plus.withColumn("event_time", F.col("win_end")).drop(*(["island"] if last else ["island", "last"]))


def with_results(df: DataFrame, keys: list[str], gap: int | str | Column, shown: DataFrame, mode: str, aggs: list[Combiner], order: str) -> DataFrame:
    """Emitted rows with the results of any combiners.

    ``shown``: one row per emission (``birth``: the arrival that made its state). Each element meets the
    emissions of its own island only. It is new to the first of them that holds it (discarding), and an
    emission is taken back by the next of its island that covers its bounds (retracting).
    """
    s = Sessions(gap)
    unit = [*keys, "island"]
    e = s.islands(s.assign(df), keys).drop("win_start", "win_end").withColumns({"__a": F.col("arrival_time"), "__t": F.col("event_time"), "__o": F.col(order)})
    same = None
    marks = shown.select(*[F.col(u).alias(f"__u_{u}") for u in unit], "win_start", "win_end", "fire_time", "pane_index", "timing", "birth")
    for u in unit:
        c = F.col(u).eqNullSafe(F.col(f"__u_{u}"))
        same = c if same is None else same & c
    held = e.join(marks, same & (F.col("__t") >= F.col("win_start")) & (F.col("__t") < F.col("win_end")) & (F.col("__a") <= F.col("birth")))
    if mode == DISCARDING:
        element = Window.partitionBy(*unit, "__a", "__t", "__o")
        held = held.withColumn("__first", F.min("fire_time").over(element)).where("fire_time = __first")
    pane = [*unit, "win_start", "win_end", "fire_time", "pane_index", "timing"]
    out = held.groupBy(*pane).agg(*[a for c in aggs for a in c.aggregates()]).select(*pane, *[c.result() for c in aggs])
    one = F.lit(1)
    plus = out.withColumns({"sign": one, "seq": one})
    if mode in (DISCARDING, ACCUMULATING):
        return plus
    if mode != RETRACTING:
        raise ValueError(mode)
    new = out.select(*[F.col(u).alias(f"__u_{u}") for u in unit], *[F.col(c).alias(f"__n_{c}") for c in ("win_start", "win_end", "fire_time", "pane_index", "timing")])
    covers = same & (F.col("__n_fire_time") > F.col("fire_time")) & (F.col("__n_win_start") <= F.col("win_start")) & (F.col("__n_win_end") >= F.col("win_end"))
    taken = out.join(new, covers).groupBy(*unit, F.col("pane_index").alias("__p")).agg(F.min_by(F.struct("__n_fire_time", "__n_pane_index", "__n_timing"), "__n_fire_time").alias("__by"), F.first(F.struct(*out.columns)).alias("__old"))
    minus = taken.select("__by", "__old.*")
    minus = minus.withColumns({"fire_time": F.col("__by.__n_fire_time"), "pane_index": F.col("__by.__n_pane_index"), "timing": F.col("__by.__n_timing"), "sign": F.lit(-1), "seq": F.lit(0)})
    return plus.unionByName(minus.select(*plus.columns))
