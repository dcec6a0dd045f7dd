"""Refinement: how a later pane of a window relates to the ones before it."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.combine import Combiner

DISCARDING, ACCUMULATING, RETRACTING = "discarding", "accumulating", "retracting"


def timing(df: DataFrame) -> DataFrame:
    """Before, at or after the watermark's pass of the window."""
    t = F.when(F.col("pass_time").isNull() | (F.col("fire_time") < F.col("pass_time")), "EARLY").when(F.col("fire_time") == F.col("pass_time"), "ON_TIME").otherwise("LATE")
    return df.withColumn("timing", t)


def apply_mode(panes: DataFrame, by: list[str], aggs: list[Combiner], mode: str) -> DataFrame:
    """From partials per pane (``by``, ``fire_time``, ``pass_time``, parts) to emitted rows.

    Panes are far fewer than elements; one window function over the panes of a key and window does
    all modes. ``seq`` orders the rows of an instant: retractions first.
    """
    order = Window.partitionBy(*by).orderBy("fire_time")
    out = timing(panes).withColumn("pane_index", (F.row_number().over(order) - 1).cast("int"))
    names = [c.name for c in aggs]
    if mode == DISCARDING:
        results = [c.result() for c in aggs]
    else:
        so_far = order.rowsBetween(Window.unboundedPreceding, 0)
        merged = {f"{c.name}__{p}": m for c in aggs for p, m in c.merged(so_far).items()}
        out = out.select(*[c for c in out.columns if c not in merged], *[m.alias(k) for k, m in merged.items()])
        results = [c.result() for c in aggs]
    head = [*by, "fire_time", "pane_index", "timing"]
    out = out.select(*head, *results)
    one = F.lit(1)
    if mode != RETRACTING:
        return out.withColumns({"sign": one, "seq": one})
    row = lambda sign, seq, source: F.struct(F.lit(sign).alias("sign"), F.lit(seq).alias("seq"), *[(source[n] if source is not None else F.col(n)).alias(n) for n in names])
    out = out.withColumn("__prev", F.lag(F.struct(*names)).over(order))
    rows = F.when(F.col("__prev").isNull(), F.array(row(1, 1, None))).otherwise(F.array(row(-1, 0, F.col("__prev")), row(1, 1, None)))
    return out.withColumn("__r", F.explode(rows)).select(*head, "__r.*")


def net(signed: DataFrame, by: list[str], totals: list[str]) -> DataFrame:
    """A second grouping that takes signed rows: old values leave the groups that they had gone to."""
    return signed.groupBy(*by).agg(F.sum("sign").cast("long").alias("n"), *[F.sum(F.col(t) * F.col("sign")).alias(t) for t in totals]).where("n <> 0")


def counted_values(signed: DataFrame, by: list[str], value: str) -> DataFrame:
    """Signed input for results that can't be reversed (least, median, distinct): a multiset of what is left."""
    return signed.groupBy(*by, value).agg(F.sum("sign").cast("long").alias("n")).where("n <> 0")


def regroup(signed: DataFrame, by: list[str], aggs: list[Combiner], values: list[str]) -> DataFrame:
    """A second grouping of signed rows with any combiners, finished.

    Reversible combiners are uncombined: the parts of what was taken back are subtracted from the parts
    of what was emitted, a row of numbers per group. The others are computed over what is left of the
    multiset of ``values``, the columns that they look at, in which each value has a count.
    """
    there = signed.groupBy(*by).agg(F.sum("sign").alias("__net")).where("__net <> 0").drop("__net")
    out = there
    back = [c for c in aggs if c.inverse]
    if back:
        sides = signed.groupBy(*by, "sign").agg(*[a for c in back for a in c.aggregates()])
        parts = sides.groupBy(*by).agg(*[F.sum(F.col(p) * F.col("sign")).alias(p) for c in back for p in c.parts()])
        out = _beside(out, parts.select(*by, *[c.result() for c in back]), by)
    rest = [c for c in aggs if not c.inverse]
    if rest:
        left = signed.groupBy(*by, *values).agg(F.sum("sign").alias("__n")).where("__n > 0")
        left = left.withColumn("__k", F.explode(F.sequence(F.lit(1).cast("long"), F.col("__n"))))
        found = left.groupBy(*by).agg(*[a for c in rest for a in c.aggregates()])
        out = _beside(out, found.select(*by, *[c.result() for c in rest]), by)
    return out


def _beside(left: DataFrame, right: DataFrame, by: list[str]) -> DataFrame:
    """Joins on groups, null keys included."""
    same, right = F.lit(True), right.select(*[F.col(k).alias(f"__r_{k}") for k in by], *[c for c in right.columns if c not in by])
    for k in by:
        same = same & F.col(k).eqNullSafe(F.col(f"__r_{k}"))
    return left.join(right, same, "left").drop(*[f"__r_{k}" for k in by])
