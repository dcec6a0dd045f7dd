import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from chronopane.llm import multi_index_hash as mih
from chronopane.llm.queries import op9_multi_index_hash


def test_every_code_within_the_radius_is_found():
    rng = np.random.default_rng(0)
    for words, substrings in ((1, 4), (1, 8), (4, 16)):
        codes = rng.integers(0, 2**63, (3000, words)).astype("u8")
        codes[::3] = codes[0]
        codes[::3, 0] ^= np.uint64(1) << rng.integers(0, 63, 1000).astype("u8")
        index = mih.MultiIndex(codes, substrings)
        for q in (0, 5, 77):
            d = mih.distances(codes, codes[q])
            for radius in (3, 7, 11, 20, 31):
                assert index.within(codes[q], radius).tolist() == np.flatnonzero(d <= radius).tolist()
            for least in (1, 10, 1000, 5000):
                last = np.sort(d)[min(least, len(d)) - 1]
                assert index.nearest_codes(codes[q], least).tolist() == np.flatnonzero(d <= last).tolist()


def test_probing_stays_small_where_neighbours_are_near():
    """Clustered codes: the probed part of the shard is small, and no code within the radius is missed."""
    rng = np.random.default_rng(1)
    centres = rng.integers(0, 2**63, (600, 4)).astype("u8")
    codes = np.repeat(centres, 40, 0)
    codes ^= (rng.random((len(codes), 4)) < 0.8) * (np.uint64(1) << rng.integers(0, 63, (len(codes), 4)).astype("u8"))
    index = mih.MultiIndex(codes)
    for q in range(0, len(codes), 1000):
        d = mih.distances(codes, codes[q])
        for reach, met in index.probes(codes[q]):
            if reach >= 15:
                assert met[d <= reach].all() and met.sum() < 0.02 * len(codes)
                break


def test_odd_vectors_ties_and_copies(spark):
    rng = random.Random(1)
    v = lambda: [rng.gauss(0, 1) for _ in range(8)]
    hot = v()
    rows = [(i, v()) for i in range(1, 60)] + [(100 + i, hot) for i in range(40)] + [(0, hot), (200, None), (201, [0.0] * 8), (202, [1.0, None] + [0.0] * 6), (203, [float("nan")] * 8), (204, [float("inf")] + [0.0] * 7), (205, [1.0, 2.0]), (None, v()), (300, [-x for x in hot])]
    table = spark.createDataFrame([(i, x, 1) for i, x in rows], "vec_id long, embedding array<double>, rank int").repartition(4)
    got = sorted(map(tuple, mih.search(table, F.col("vec_id") % 100 == 0, shard=1000).collect()))
    good = [(i, x) for i, x in rows if x is None or len(x) == 8]
    want = sorted(mih.brute_force(good, {0, 100, 200, 300}))
    assert [g[:3] for g in got] == [w[:3] for w in want]
    assert [g[3] for g in got] == pytest.approx([w[3] for w in want])
    few = mih.search(table.where("vec_id in (0, 1, 2)"), F.col("vec_id") % 100 == 0).collect()
    assert len(few) == 2
    assert mih.search(table.limit(0), F.col("vec_id") % 100 == 0).count() == 0


@pytest.mark.parametrize("shard", [300, 16_384])
def test_recall(spark, shard):
    sf = "/root/testdata/sf0.1"
    table = spark.read.parquet(f"{sf}/embeddings.parquet")
    want = {(q, i) for q, _, i, _ in mih.brute_force([(r["vec_id"], r["embedding"]) for r in table.collect()], set(range(0, 10**6, 100)))}
    found = {(r["query_id"], r["vec_id"]) for r in (op9_multi_index_hash(spark, sf) if shard == 16_384 else mih.search(table, F.col("vec_id") % 100 == 0, shard=shard, candidates=150)).collect()}
    assert len(want & found) >= 0.9 * len(want)
