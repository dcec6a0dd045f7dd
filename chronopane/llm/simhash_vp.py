"""SimHash near-duplicates by sharded vantage-point trees.

Fingerprints are 64 majority bits over the hashes of word shingles. Equal fingerprints are one
class. Two classes link when at most ``RADIUS`` of their bits differ. A fingerprint has
``SEGMENTS`` segments of equal width; fingerprints within the radius lie within
``RADIUS // SEGMENTS`` of each other in one segment at least, so each segment has a
vantage-point tree of its own with that smaller radius, which prunes far better.

A tree over a bounded sample (``SAMPLE`` fingerprints) cuts the space into shards by distance to
vantage points. A fingerprint lives in one shard and visits every other shard that a ball of the
radius around it overlaps, by the triangle inequality. Inside a shard the tree goes on down to
``LEAF`` fingerprints, and whole fingerprints are compared there. A shard gives each of its
fingerprints the least class that it is linked to through others of the shard, so a group of n
near copies makes about n rows and never n * n. Components of these links are found by
alternating large and small stars, with a checkpoint after each round.

Defined results: null and empty texts, and texts without words, have fingerprint zero and link
like any other. Rows with equal ids aren't linked by that, so two components may have the same
least id; ``keep_first`` keeps a row of each. Rows with a null id get the least id
of their component, or null if it has none. A table without rows gives one without rows.
``near_duplicates`` gives a row of three columns for every row; ``keep_first`` passes whole rows
through, whatever the names of their columns.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, fresh

#: Fixed by the contract: linking radius, shingle words and hash seed.
RADIUS, SHINGLE, SEED = 3, 3, 42
SEGMENTS = 2
#: Bounds: fingerprints for the trees (or ``PER_SHARD`` for each shard, if that is more: a few bytes for each
#: ``SHARD`` rows), fingerprints per shard aimed at, fingerprints of a leaf in a shard.
SAMPLE, PER_SHARD, SHARD, LEAF = 65_536, 4, 4096, 96
#: Pairs compared at once inside a shard.
BLOCK = 1 << 21


def fingerprint(text: str | None, shingle: int = SHINGLE, at_once: int = 1 << 16) -> int:
    """Majority bits of XXH64 over shingles, as an unsigned number."""
    import xxhash

    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    joined = memoryview(b" ".join(words))
    sizes = np.fromiter(map(len, words), "i8", len(words))
    ends = np.cumsum(sizes + 1) - 1
    k = min(shingle, len(words))
    starts, ends = (ends - sizes)[: len(words) - k + 1].tolist(), ends[k - 1 :].tolist()
    digest, total = xxhash.xxh64_intdigest, np.zeros(64, "i8")
    for a in range(0, len(starts), at_once):
        h = np.array([digest(joined[s:e], SEED) for s, e in zip(starts[a : a + at_once], ends[a : a + at_once])], "<u8")
        total += np.unpackbits(h.view("u1").reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype="i8")
    return int(np.packbits(total * 2 > len(starts), bitorder="little").view("<u8")[0])


def fingerprint_column(text: Column | str, shingle: int = SHINGLE) -> Column:
    """The fingerprint's bits as a (signed) long."""

    @F.arrow_udf("long")
    def of(texts: pa.Array) -> pa.Array:
        return pa.array(np.array([fingerprint(t.as_py(), shingle) for t in texts], "u8").view("i8"))

    return of(text)


class VantageTree:
    """Vantage points and cuts over one segment, in heap order; children of i are 2i+1 and 2i+2.

    Left are segments at a distance of at most the cut. A sample without spread ends in cuts that
    send all to one side, which is right, if not balanced.
    """

    def __init__(self, sample: np.ndarray, levels: int):
        self.levels = levels
        self.points = np.zeros((1 << levels) - 1, "u8")
        self.cuts = np.zeros((1 << levels) - 1, "i2")
        rng = np.random.default_rng(7)
        parts = [sample]
        for level in range(levels):
            below = []
            for k, part in enumerate(parts):
                i = (1 << level) - 1 + k
                some = part if len(part) else sample[:1]
                best = None
                for p in rng.choice(some, min(4, len(some)), replace=False):
                    d = np.bitwise_count(some ^ p)
                    c = int(np.median(d))
                    # the best vantage point has few of the sample near its cut and halves it well
                    cost = ((d >= c) & (d <= c + 1)).mean() + abs((d <= c).mean() - 0.5)
                    if best is None or cost < best[0]:
                        best = (cost, p, c)
                self.points[i], self.cuts[i] = best[1], best[2]
                left = np.bitwise_count(part ^ best[1]) <= best[2]
                below += [part[left], part[~left]]
            parts = below

    def route(self, x: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Row, shard and whether the row lives there, for every shard that a ball around the row overlaps."""
        rows, nodes, home = np.arange(len(x)), np.zeros(len(x), "i8"), np.ones(len(x), bool)
        for _ in range(self.levels):
            d = np.bitwise_count(x[rows] ^ self.points[nodes]).astype("i2")
            c = self.cuts[nodes]
            left, right = d - radius <= c, d + radius > c
            inside = d <= c
            rows, nodes, home = (np.concatenate(p) for p in ((rows[left], rows[right]), (2 * nodes[left] + 1, 2 * nodes[right] + 2), (home[left] & inside[left], home[right] & ~inside[right])))
        return rows, nodes - ((1 << self.levels) - 1), home


def segment(fp: np.ndarray, k: int, segments: int) -> np.ndarray:
    width = 64 // segments
    return (fp >> np.uint64(k * width)) & np.uint64((1 << width) - 1) if segments > 1 else fp


def hook(parent: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
    """Joins the sets of a[i] and b[i]; a set's root is its smallest member."""

    def root(x: np.ndarray) -> np.ndarray:
        while True:
            up = parent[x]
            if (up == x).all():
                return x
            x = parent[x] = parent[up]

    while len(a):
        a, b = root(a), root(b)
        apart = a != b
        a, b = a[apart], b[apart]
        np.minimum.at(parent, np.maximum(a, b), np.minimum(a, b))


def link(fp: np.ndarray, seg: np.ndarray, home: np.ndarray, radius: int, seg_radius: int, leaf: int = LEAF) -> np.ndarray:
    """Smallest index that each row is linked to through pairs of a home row and any row.

    Goes down a vantage-point tree over ``seg``, then, where segments don't differ, over whole
    fingerprints, and compares whole fingerprints in the leaves.
    """
    parent = np.arange(len(fp))
    rng = np.random.default_rng(11)
    todo = [(np.flatnonzero(home), np.arange(len(fp)), 0)]
    while todo:
        own, all_, failed = todo.pop()
        if not len(own) or not len(all_):
            continue
        if len(own) <= leaf or failed >= 6:
            size = max(1, BLOCK // len(all_))
            for k in range(0, len(own), size):
                i, j = np.nonzero(np.bitwise_count(fp[own[k : k + size], None] ^ fp[None, all_]) <= radius)
                hook(parent, own[k : k + size][i], all_[j])
            continue
        values, r = (seg, seg_radius) if failed < 3 else (fp, radius)
        p = values[own[rng.integers(len(own))]]
        d_own, d_all = np.bitwise_count(values[own] ^ p).astype("i2"), np.bitwise_count(values[all_] ^ p).astype("i2")
        c = int(np.median(d_own))
        if (d_own <= c).all():
            c -= 1
        left = d_own <= c
        if not left.any() or left.all():
            todo.append((own, all_, failed + 1))
            continue
        # a side that keeps nearly everything is no progress
        worse = failed + 1 if max(left.mean(), 1 - left.mean()) > 0.9 else failed
        todo.append((own[left], all_[d_all - r <= c], worse))
        todo.append((own[~left], all_[d_all + r > c], worse))
    hook(parent, np.arange(len(fp)), parent.copy())
    while True:
        up = parent[parent]
        if (up == parent).all():
            return parent
        parent = up


def links(classes: DataFrame, n: int, segments: int = SEGMENTS, radius: int = RADIUS, shard: int = SHARD) -> DataFrame:
    """Pairs (``a`` > ``b``) of linked classes from one row per fingerprint (``fp``, ``node``).

    Their components are those of all pairs within the radius.
    """
    levels = max(0, math.ceil(math.log2(max(n, 1) / shard)))
    seg_radius = radius // segments
    sample_size = max(SAMPLE, PER_SHARD << levels)
    share = min(0.125, sample_size / max(n, 1))
    # the sample is an eighth of a small input at most
    some = classes.select("fp").where(F.pmod(F.xxhash64(F.lit(3), "fp"), F.lit(1 << 40)) < int(share * (1 << 40)) + 1).limit(2 * sample_size).toPandas()["fp"]
    sample = np.sort(some.to_numpy("i8")).view("u8")
    if not len(sample):
        sample = np.zeros(1, "u8")
    trees = [VantageTree(np.unique(segment(sample, k, segments)), levels) for k in range(segments)]

    def deal(batches):
        for batch in batches:
            fp, node = batch.column(0).to_numpy().view("u8"), batch.column(1).to_numpy()
            for k, tree in enumerate(trees):
                rows, shards, home = tree.route(segment(fp, k, segments), seg_radius)
                yield pa.record_batch([pa.array(shards * segments + k, pa.int32()), pa.array(fp[rows].view("i8")), pa.array(node[rows]), pa.array(home)], ["shard", "fp", "node", "home"])

    def within(key, table):
        fp, node = table["fp"].to_numpy().view("u8"), table["node"].to_numpy()
        order = np.argsort(node, kind="stable")
        fp, node = fp[order], node[order]
        home = table["home"].to_numpy()[order]
        top = link(fp, segment(fp, key[0].as_py() % segments, segments), home, radius, seg_radius)
        linked = node[top] != node
        return pa.table({"a": node[linked], "b": node[top[linked]]})

    dealt = classes.select("fp", "node").mapInArrow(deal, "shard int, fp long, node long, home boolean")
    return dealt.groupBy("shard").applyInArrow(within, "a long, b long").distinct()


def components(edges: DataFrame, rounds: int | None = None) -> DataFrame:
    """``node`` and the least node that it is connected to, for all nodes of ``edges`` (``a``, ``b``).

    Alternates large stars (neighbours that are larger go to the least) and small stars (the
    others do) until a round changes nothing; each round ends in a checkpoint, and nothing but a
    count and a sum reaches the driver. More than ``rounds`` rounds, if given, raise.
    """
    e = cut(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct())
    before, done = None, 0
    while True:
        state = tuple(e.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
        if state[0] == 0 or state == before:
            return e.groupBy("a").agg(F.min("b").alias("root")).withColumnRenamed("a", "node")
        if rounds is not None and done >= rounds:
            raise RuntimeError(f"components still change after {rounds} rounds")
        before, done = state, done + 1
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
        large = large.where("a <> b").distinct()
        small_least = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(small_least, "a")
        small = small.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(small_least.select("a", F.col("m").alias("b")))
        e = cut(small.where("a <> b").distinct())


def rooted(docs: DataFrame, key: str = "doc_id", text: str = "text", segments: int = SEGMENTS, shard: int = SHARD) -> DataFrame:
    """``id``, ``digest`` (a hash of the text), ``fp``, ``root`` (the least fingerprint of the component) and ``component_id`` for every row of ``docs``."""
    marked = cut(docs.select(F.col(key).cast("long").alias("id"), F.xxhash64(F.col(text)).alias("digest"), fingerprint_column(F.col(text)).alias("fp")))
    # one row per fingerprint; its node is the fingerprint itself, so null ids need no care
    classes = marked.groupBy("fp").agg(F.min("id").alias("least")).withColumn("node", F.col("fp"))
    classes = cut(classes)
    roots = components(links(classes, classes.count(), segments=segments, shard=shard))
    joined = classes.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    ids = joined.groupBy("root").agg(F.min("least").alias("component_id"))
    of_fp = joined.select("fp", "root", "least").join(ids, "root").select("fp", "root", "component_id")
    return marked.join(of_fp, "fp").select("id", "digest", "fp", "root", "component_id")


def near_duplicates(docs: DataFrame, key: str = "doc_id", text: str = "text", segments: int = SEGMENTS, shard: int = SHARD) -> DataFrame:
    """``key``, ``fp`` (long) and ``component_id`` for every row of ``docs``."""
    return rooted(docs, key, text, segments, shard).select(F.col("id").alias(key), "fp", "component_id")


def fingerprint_hex(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def keep_first(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One row of each group of near-duplicates: the least id; the first of rows with equal ids and texts.

    Rows with a null id can't be told apart and all stay. The texts are shuffled once; rows whose id
    and text come more than once are few, or the same text, and take a path of their own.
    """
    found = rooted(docs, key, text).where("id is not null")
    texts = found.groupBy("id", "digest").agg(F.first("fp").alias("fp"), F.first("root").alias("root"), F.first("component_id").alias("c"), F.count("*").alias("n"))
    # one id may have unlike texts: of each component whose least id it is, the text of the least fingerprint stays
    stay = texts.where("id = c").groupBy("id", "root").agg(F.min(F.struct("fp", "digest", "n")).alias("s"))
    id_, digest, same = fresh(docs, "id", "digest", "same")
    stay = cut(stay.select(F.col("id").alias(id_), F.col("s.digest").alias(digest), F.col("s.n").alias(same)))
    this = (docs[key].cast("long") == F.col(id_)) & (F.xxhash64(docs[text]) == F.col(digest))
    columns = [docs[f"`{c}`"] for c in docs.columns]
    kept = docs.join(stay.where(F.col(same) == 1), this).select(*columns).unionByName(docs.where(docs[key].isNull()))
    again = stay.where(F.col(same) > 1)
    if again.isEmpty():
        return kept
    return kept.unionByName(docs.join(again, this).dropDuplicates([id_, digest]).select(*columns))
