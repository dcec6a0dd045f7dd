"""Mixing sources to target weights by entropy balancing, as DataFrame expressions only.

Every document i of a source s has a rate, the number of copies aimed at. Among all rates from 0 to
``MOST`` whose words meet the sources' token targets, the balanced ones stay closest to 1 in relative
entropy, sum of rate * log(rate) - rate. They are an exponential tilt by size, cut at the limit,

    rate = min(MOST, exp(lambda_s * size / mean_s)),

and the multipliers lambda_s minimise the convex dual, whose gradient for a source is the words that the
rates give less its target. Newton's iterations, kept inside a bracket by bisection, run on all
sources at once: each is one distributed aggregate of gradient and curvature over a table of
(source, size, number of documents), which holds all that the dual needs from the corpus, and one
number, the worst relative gradient, reaches the driver.

Rates are then rounded into copies: the whole part for all, and one copy more for documents whose
hash, divided by the rest of the rate, lies below the source's cutoff. The cutoff is found on sums
of size over ``BUCKETS`` buckets of that quotient, so no source is sorted or gathered anywhere.

The plan has one row per source and is checkpointed; it is broadcast only after its rows are counted.

Defined results: null texts have size 0 and, like other texts without words, a rate of 1; null sources
form one source that comes last; a total of 0 gives targets of 0. The words taken from a source
miss its target by half the words of one bucket at most (for a small source: of one document). Rows
with equal keys share a hash and so, at equal sizes, their copies; rows with a null key are told apart by their
texts. No document is taken more than ``MOST`` times, as no target exceeds that many times a
size. Extra columns pass through whatever their names. A table without rows gives one without rows.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, col, cut, fresh

BUCKETS = 4096
#: Sources up to this many (a few MB) are sent to all tasks; more are joined by shuffling.
MOST_BROADCAST = 50_000
#: Weights of the sources in code point order, and the most copies of anything.
WEIGHTS = (5.0, 2.0, 1.0)
MOST = 3.0
#: The dual is solved when no source's words miss its target by more than this share, at the latest after so many iterations.
TOLERANCE, ITERATIONS = 1e-9, 200
BY = ["no_source", "source"]


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def hash_share(key: Column, text: Column) -> Column:
    """A number above 0 and below 1 that is fixed by the key, or by the text if there is no key."""
    h = F.when(key.isNull(), F.xxhash64(F.lit(1), text)).otherwise(F.xxhash64(key))
    return (F.pmod(h, F.lit(1 << 52)) + 0.5) / float(1 << 52)


def tilted(size: Column, plan) -> Column:
    """Rate of a document; ``plan`` gives its source's columns by name."""
    free = F.least(F.lit(MOST), F.exp(plan("tilt") * size / plan("mean")))
    return F.when(size == 0, F.lit(1.0)).when(plan("stopped"), F.lit(MOST)).otherwise(free)


def whole_part(rate: Column) -> Column:
    return F.floor(rate + 1e-9).cast("long")


def bucket_of(share: Column, rate: Column) -> Column:
    """Bucket of hash / rest of the rate, mapped from 0 and up to 0 to 1; null without a rest."""
    rest = rate - whole_part(rate)
    return F.when(rest > 1e-9, F.floor(share / (share + rest) * BUCKETS).cast("int"))


def source_targets(sizes: DataFrame) -> DataFrame:
    """Adds ``target`` to one row per source (``no_source``, ``source``, ``source_size``).

    Sources are few (one row each); they alone go through one partition, for their order.
    """
    order = Window.orderBy(*BY)
    w = sizes.withColumn("w", F.element_at(F.array(*map(F.lit, WEIGHTS)), F.pmod(F.row_number().over(order) - 1, F.lit(len(WEIGHTS))) + 1))
    # sources stop at their limits in order of limit by weight; the rest share by weight
    by_limit = Window.orderBy(F.col("source_size") / F.col("w"), *BY)
    before = by_limit.rowsBetween(Window.unboundedPreceding, -1)
    limit = F.col("source_size") * F.lit(MOST)
    w = w.withColumns({"total": F.sum("source_size").over(Window.partitionBy()), "all_w": F.sum("w").over(Window.partitionBy()), "gone": F.coalesce(F.sum(limit).over(before), F.lit(0.0)), "gone_w": F.coalesce(F.sum("w").over(before), F.lit(0.0))})
    level = (F.col("total") - F.col("gone")) / (F.col("all_w") - F.col("gone_w"))
    w = w.withColumn("free", F.when(level * F.col("w") <= limit, level))
    # the level of the first source that isn't stopped holds for all
    first = F.first("free", ignorenulls=True).over(by_limit.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    return w.withColumn("target", F.least(limit, F.coalesce(first, F.lit(0.0)) * F.col("w"))).select(*BY, "source_size", "target")


def spread(plan: DataFrame) -> DataFrame:
    """The plan, sent to all tasks if it is small."""
    return F.broadcast(plan) if plan.count() <= MOST_BROADCAST else plan


def newton_round(table: DataFrame, plan: DataFrame) -> DataFrame:
    """One iteration for all sources; ``table`` has sizes and numbers of documents, ``plan`` the multipliers."""
    x = F.col("size") / F.col("mean")
    rate = F.exp(F.col("tilt") * x)
    words = F.col("size") * F.col("n")
    sums = table.join(spread(plan), BY).groupBy(*BY).agg(F.sum(words * F.least(rate, F.lit(MOST))).alias("given"), F.sum(F.when(rate < MOST, words * x * rate).otherwise(0.0)).alias("curvature"))
    p = plan.join(sums, BY, "left").withColumn("gradient", F.coalesce("given", F.col("target")) - F.col("target"))
    # the root lies above where words are missing, and below where there are too many
    p = p.withColumns({"low": F.when(F.col("gradient") < 0, F.col("tilt")).otherwise(F.col("low")), "high": F.when(F.col("gradient") > 0, F.col("tilt")).otherwise(F.col("high"))})
    step = F.col("tilt") - F.col("gradient") / F.nullif(F.col("curvature"), F.lit(0.0))
    inside = (step > F.col("low")) & (step < F.col("high"))
    done = F.col("stopped") | (F.abs("gradient") <= TOLERANCE * F.col("target")) | (F.col("high") - F.col("low") <= 1e-15 * F.abs("tilt"))
    tilt = F.when(done, F.col("tilt")).when(inside, step).otherwise((F.col("low") + F.col("high")) / 2)
    off = F.when(done, F.lit(0.0)).otherwise(F.abs("gradient") / F.col("target"))
    return p.select(*BY, "source_size", "mean", "target", "stopped", tilt.alias("tilt"), "low", "high", off.alias("off"))


def solve(table: DataFrame, targets: DataFrame) -> DataFrame:
    """Adds ``tilt``, ``mean`` and ``stopped`` to one row per source with its target.

    ``table``: ``no_source``, ``source``, ``size`` (above 0), ``n``; ``targets``: of ``source_targets``.
    """
    means = table.groupBy(*BY).agg((F.sum(F.col("size") * F.col("n")) / F.sum("n")).alias("mean"))
    p = targets.join(means, BY, "left").withColumn("mean", F.coalesce("mean", F.lit(1.0)))
    p = p.withColumn("stopped", F.col("target") >= F.col("source_size") * MOST * (1 - 1e-12))
    ratio = F.when((F.col("source_size") > 0) & ~F.col("stopped"), F.log(F.col("target") / F.col("source_size"))).otherwise(0.0)
    # at these ends every rate is on the far side of the target's share
    p = p.withColumns({"tilt": ratio, "low": F.least(F.lit(0.0), F.col("mean") * ratio) - 1e-6, "high": F.when(ratio > 0, F.col("mean") * math.log(MOST)).otherwise(0.0) + 1e-6})
    p = cut(p)
    for _ in range(ITERATIONS):
        p = cut(newton_round(table, p))
        if (p.agg(F.max("off")).first()[0] or 0.0) == 0.0:
            return p.drop("low", "high", "off")
    raise RuntimeError(f"the dual isn't solved after {ITERATIONS} iterations")


def mixing_plan(sized: DataFrame) -> DataFrame:
    """One row per source: its size, target, tilt, and the bucket up to which one more copy is taken.

    ``sized``: ``no_source``, ``source``, ``size``, ``share``, read several times.
    """
    table = cut(sized.groupBy(*BY, "size").agg(F.count("*").alias("n")))
    targets = source_targets(table.groupBy(*BY).agg(F.sum(F.col("size") * F.col("n")).alias("source_size")))
    plan = solve(table.where("size > 0"), targets)
    rate = tilted(F.col("size"), F.col)
    rated = sized.where("size > 0").join(spread(plan), BY).withColumns({"whole": whole_part(rate) * F.col("size"), "bucket": bucket_of(F.col("share"), rate)})
    sums = cut(rated.groupBy(*BY, "bucket").agg(F.sum("whole").alias("whole"), F.sum("size").alias("size")))
    need = plan.join(sums.groupBy(*BY).agg(F.sum("whole").alias("sure")), BY).select(*BY, (F.col("target") - F.col("sure")).alias("need"))
    upto = Window.partitionBy(*BY).orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0)
    near = sums.where("bucket is not null").withColumn("upto", F.sum("size").over(upto)).join(need, BY)
    # a bucket is in if that brings the sum nearer to what is needed
    last = near.where(F.col("upto") - F.col("size") / 2 <= F.col("need")).groupBy(*BY).agg(F.max("bucket").alias("last"))
    return cut(plan.join(last, BY, "left").withColumn("last", F.coalesce("last", F.lit(-1))))


def with_mix(docs: DataFrame, key: str, text: str, source: str) -> tuple[DataFrame, str]:
    """Adds a struct of ``size``, ``source_size``, ``target``, ``copies`` and ``taken``; gives its name too."""
    mixed, plan_, no_source, name, size, share = fresh(docs, "mix", "plan", "no_source", "source", "size", "share")
    added = {no_source: col(source).isNull(), name: F.coalesce(col(source).cast("string"), F.lit("")), size: word_count(col(text)), share: hash_share(col(key), col(text))}
    sized = cut(docs.select(*[v.alias(k) for k, v in zip(("no_source", "source", "size", "share"), added.values())]))
    plan = mixing_plan(sized)
    plan = plan.select(F.col("no_source").alias(no_source), F.col("source").alias(name), F.struct("source_size", "target", "tilt", "mean", "stopped", "last").alias(plan_))
    field = lambda f: F.col(plan_)[f]
    rate = tilted(F.col(size), field)
    copies = whole_part(rate) + F.coalesce((bucket_of(F.col(share), rate) <= field("last")).cast("long"), F.lit(0))
    value = F.struct(F.col(size).alias("size"), field("source_size").alias("source_size"), field("target").alias("target"), copies.alias("copies"), (copies * F.col(size)).alias("taken"))
    # a plan that is sent to all tasks leaves the texts where they are
    return docs.withColumns(added).join(spread(plan), [no_source, name]).withColumn(mixed, value).drop(*added, plan_), mixed


def mix(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """Adds ``size``, ``source_size``, ``target``, ``copies`` and ``taken`` to every row, replacing columns of these names."""
    added = ["size", "source_size", "target", "copies", "taken"]
    out, mixed = with_mix(docs, key, text, source)
    return out.select(*[col(c) for c in docs.columns if c not in added], *[F.col(mixed)[c].alias(c) for c in added])


def take(docs: DataFrame, key: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """The mix itself: every row as often as it has copies, with the columns of ``docs``."""
    out, mixed = with_mix(docs, key, text, source)
    return out.select("*", F.explode(F.sequence(F.lit(1).cast("long"), F.greatest(F.col(mixed)["copies"], F.lit(1)))).alias(mixed + "_copy")).where(F.col(mixed)["copies"] > 0).select(*[col(c) for c in docs.columns])
