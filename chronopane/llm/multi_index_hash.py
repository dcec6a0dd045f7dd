"""Approximate nearest neighbours by multi-index hashing.

Rotations are learned on a bounded sample (principal axes, then alternating rounds that bring
rotated vectors close to the corners of a cube); signs of the rotated coordinates are a binary
code of ``CODE_BITS`` bits, from several rotations where vectors have fewer components. A code is
split into ``SUBSTRINGS`` substrings, each with a table of buckets. To find all codes within a Hamming
radius of a query, each table is probed in the buckets whose substring differs in up to
radius // SUBSTRINGS bits: by the pigeonhole principle a code within the radius is in one of them.
The bits to differ in are enumerated, fewest first; after each round all codes within a
known radius are found, and a query stops at the first round that holds ``CANDIDATES`` of them. The
nearest ``CANDIDATES`` (with ties) are ranked again by Euclidean distance in double precision on the
original vectors.

Every vector is indexed. The index is dealt into shards of bounded size by a hash of the vector,
queries into blocks of bounded size; each shard meets each block once and passes on its best.
Equal vectors, however many, are one entry with their ``k + 1`` smallest ids: no other id can be
among the ``k`` nearest.

What probing can save depends on the vectors: near ones must differ in few bits of a substring.
Vectors without any structure (a nearest neighbour at three quarters of the mean distance)
differ in a third of their bits, and then nearly all buckets are probed; the re-ranking, which
reads the long rows, is cut to ``CANDIDATES`` of a shard all the same.

Defined results: vectors that are null, zero, or hold null or non-finite components take no
part, neither do vectors of another length than the most common one (the shortest of those) or with a null id.
Ties go to the smaller id. Fewer than ``k`` candidates give fewer rows. A repeated id is as many
candidates as it has different vectors. Only id and vector are read of the table's columns.
"""

from __future__ import annotations

import functools
import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, thinned

#: Bounds and parameters.
SAMPLE, ROUNDS, SUBSTRINGS, CANDIDATES, SHARD, BLOCK = 4096, 30, 16, 1000, 65_536, 65_536
CODE_BITS = 256
#: Codes are kept as so many 64-bit words.
WORD_BITS = 64


def usable(vector: Column) -> Column:
    finite = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.coalesce(vector.isNotNull() & finite & F.exists(vector, lambda x: x != 0), F.lit(False))


class RotatedCodes:
    """Mean and rotations; ``encode`` gives codes as rows of 64-bit words."""

    def __init__(self, sample: np.ndarray, rounds: int = ROUNDS, bits: int = CODE_BITS):
        rng = np.random.default_rng(5)
        self.mean = sample.mean(0) if len(sample) else np.zeros(sample.shape[1])
        x = sample - self.mean
        _, axes = np.linalg.eigh(x.T @ x)
        axes = axes[:, ::-1][:, :bits]
        v = x @ axes
        maps = []
        for _ in range(-(-bits // axes.shape[1])):
            r = np.linalg.qr(rng.normal(size=(axes.shape[1],) * 2))[0]
            for _ in range(rounds):
                corners = np.where(v @ r >= 0, 1.0, -1.0)
                a, _, b = np.linalg.svd(corners.T @ v)
                r = (a @ b).T
            maps.append(axes @ r)
        self.map = np.concatenate(maps, 1)[:, :bits]

    def encode(self, x: np.ndarray) -> np.ndarray:
        bits = (x - self.mean) @ self.map >= 0
        return np.packbits(bits, axis=1, bitorder="little").view("<u8").reshape(len(x), -1)


@functools.lru_cache(maxsize=64)
def flips(width: int, n: int) -> np.ndarray:
    """All numbers of ``width`` bits of which ``n`` are set."""
    some = itertools.combinations(range(width), n)
    return np.array([sum(1 << b for b in bits) for bits in some], "i4")


def distances(codes: np.ndarray, code: np.ndarray) -> np.ndarray:
    return np.bitwise_count(codes ^ code).sum(1, dtype="i4")


class MultiIndex:
    """Tables of buckets over the codes of one shard, one for each substring of 16 bits at most."""

    def __init__(self, codes: np.ndarray, substrings: int = SUBSTRINGS):
        self.codes = codes = codes.reshape(len(codes), -1)
        bits = codes.shape[1] * WORD_BITS
        self.m, self.width = substrings, bits // substrings
        if self.width * substrings != bits or self.width not in (8, 16):
            raise ValueError("substrings are 8 or 16 bits wide and make up the code")
        self.tables = []
        for s in self.substrings(codes).T:
            starts = np.zeros((1 << self.width) + 1, "i4")
            np.cumsum(np.bincount(s, minlength=1 << self.width), out=starts[1:])
            self.tables.append((np.argsort(s, kind="stable").astype("i4"), starts))

    def substrings(self, codes: np.ndarray) -> np.ndarray:
        return np.ascontiguousarray(codes).view("<u2" if self.width == 16 else "u1").reshape(len(codes), -1)

    def probes(self, code: np.ndarray):
        """Round by round: a radius, and a mark on each code met so far; all codes within the radius are marked."""
        met = np.zeros(len(self.codes), bool)
        own = self.substrings(code.reshape(1, -1))[0]
        for n in range(self.width + 1):
            change = flips(self.width, n)
            for s, (order, starts) in zip(own.tolist(), self.tables):
                buckets = change ^ s
                first, size = starts[buckets], starts[buckets + 1]
                size -= first
                full = np.flatnonzero(size)
                if len(full):
                    first, size = first[full], size[full]
                    ends = np.cumsum(size)
                    met[order[np.arange(ends[-1]) + np.repeat(first - ends + size, size)]] = True
            yield self.m * (n + 1) - 1, met

    def within(self, code: np.ndarray, radius: int) -> np.ndarray:
        """Places of all codes within the radius."""
        for reach, met in self.probes(code):
            if reach >= radius:
                some = np.flatnonzero(met)
                return some[distances(self.codes[some], code) <= radius]
        raise AssertionError("the last round reaches every radius")

    def nearest_codes(self, code: np.ndarray, least: int) -> np.ndarray:
        """The ``least`` codes nearest to a code (or all there are), and those as near as the last."""
        least = min(least, len(self.codes))
        for reach, met in self.probes(code):
            some = np.flatnonzero(met)
            if len(some) < least:
                continue
            d = distances(self.codes[some], code)
            last = np.partition(d, least - 1)[least - 1]
            if last <= reach:  # nothing that isn't met yet is that near
                return some[d <= last]
        return np.arange(len(self.codes))


def matrix(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return flat.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1)


def search(table: DataFrame, is_query: Column, key: str = "vec_id", vector: str = "embedding", k: int = 10, candidates: int = CANDIDATES, shard: int = SHARD, block: int = BLOCK) -> DataFrame:
    """``query_id``, ``rank``, ``vec_id`` and ``score`` (distance) of the k nearest found for each query row."""
    v = table.select(F.col(key).cast("long").alias("id"), F.col(vector).alias("x"), F.coalesce(is_query, F.lit(False)).alias("q")).where(F.col("id").isNotNull() & usable(F.col("x")))
    spark = table.sparkSession
    schema = "query_id long, rank int, vec_id long, score double"
    # one number for each length of vector reaches the driver
    lengths = v.groupBy(F.size("x").alias("width")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "width").first()
    if lengths is None:
        return spark.createDataFrame([], schema)
    width, n_rows = lengths
    v = v.where(F.size("x") == width)
    # bounded: ids of SAMPLE rows are chosen first, and only then their vectors fetched
    near = thinned(v.select("id", "x"), F.col("id"), n_rows, SAMPLE)
    chosen = near.select("id").orderBy(F.xxhash64("id"), "id").limit(SAMPLE).distinct()
    sample = near.join(F.broadcast(chosen), "id", "left_semi").groupBy("id").agg(F.min_by("x", F.xxhash64("x")).alias("x")).orderBy("id").select("x").toPandas()["x"]
    coder = RotatedCodes(np.array(sample.tolist(), "f8"))

    # equal vectors: one entry; each task passes on only k + 1 ids of each
    first = Window.partitionBy("x").orderBy("id")
    entries = v.select("id", "x").withColumn("r", F.row_number().over(first)).where(F.col("r") <= k + 1)
    entries = entries.groupBy("x").agg(F.sort_array(F.collect_list("id")).alias("ids"))
    entries = cut(entries)
    n_entries, n_queries = entries.count(), v.where("q").count()
    shards, blocks = max(1, -(-n_entries // shard)), max(1, -(-n_queries // block))
    # few shards and blocks make few tasks; more blocks only repeat the index
    blocks = max(blocks, min(-(-spark.sparkContext.defaultParallelism // shards), -(-n_queries // 64)))
    all_blocks, all_shards = F.array(*map(F.lit, range(blocks))) if blocks < 100 else F.sequence(F.lit(0), F.lit(blocks - 1)), F.sequence(F.lit(0), F.lit(shards - 1))
    index = entries.select(F.pmod(F.xxhash64("x"), F.lit(shards)).cast("int").alias("s"), F.explode(all_blocks).alias("b"), F.lit(None).cast("long").alias("query"), "ids", "x")
    queries = v.where("q").select(F.explode(all_shards).alias("s"), F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int").alias("b"), F.col("id").alias("query"), F.array().cast("array<long>").alias("ids"), "x")

    def meet(key, t):
        is_q = np.array(t["query"].is_valid())
        own, asked = t.filter(pa.array(~is_q)), t.filter(pa.array(is_q))
        out = ([], [], [])
        if len(own) and len(asked):
            x, ids = matrix(own["x"]).astype("f8"), own["ids"].to_pylist()
            tables = MultiIndex(coder.encode(x))
            y, who = matrix(asked["x"]).astype("f8"), asked["query"].to_pylist()
            for code, vec, q in zip(coder.encode(y), y, who):
                some = tables.nearest_codes(code, max(candidates, k + 1))
                d = np.sqrt(((x[some] - vec) ** 2).sum(1))
                if len(some) > k + 1:  # ties at the last place stay
                    last = np.partition(d, k)[k]
                    some, d = some[d <= last], d[d <= last]
                best = sorted((dist, i) for dist, e in zip(d.tolist(), some.tolist()) for i in ids[e] if i != q)[:k]
                out[0].extend([q] * len(best))
                out[1].extend(i for _, i in best)
                out[2].extend(s for s, _ in best)
        return pa.table({"query_id": pa.array(out[0], pa.int64()), "vec_id": pa.array(out[1], pa.int64()), "score": pa.array(out[2], pa.float64())})

    found = index.unionByName(queries).groupBy("s", "b").applyInArrow(meet, "query_id long, vec_id long, score double").distinct()
    best = Window.partitionBy("query_id").orderBy("score", "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def brute_force(rows: list[tuple[int, list]], queries: set[int], k: int = 10) -> list[tuple[int, int, int, float]]:
    """Exact answer for small tests; rows with unusable vectors are left out."""
    good = [(i, np.array(x, "f8")) for i, x in rows if i is not None and x is not None and None not in x and np.isfinite(np.array(x, "f8")).all() and np.any(np.array(x, "f8"))]
    out = []
    for q, y in good:
        if q in queries:
            best = sorted((float(np.sqrt(((x - y) ** 2).sum())), i) for i, x in good if i != q)[:k]
            out += [(q, r + 1, i, s) for r, (s, i) in enumerate(best)]
    return out
