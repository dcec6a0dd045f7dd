import random
import re

import numpy as np
import pytest
import xxhash

from chronopane.llm import simhash_vp as sv
from chronopane.llm.queries import op7_simhash_vp


def brute_fingerprint(text):
    t = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    w = re.findall(r"[^\x20\x09-\x0D]+", t)
    if not w:
        return 0
    grams = [" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))]
    h = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(fps):
    """fps: list of (id, fingerprint); least id of each row's component."""
    x = np.array([f for _, f in fps], "u8")
    parent = list(range(len(fps)))

    def root(i):
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    for i in range(len(fps)):
        for j in np.flatnonzero(np.bitwise_count(x ^ x[i]) <= 3):
            a, b = root(i), root(int(j))
            parent[max(a, b)] = min(a, b)
    least = {}
    for i, (d, _) in enumerate(fps):
        if d is not None:
            least[root(i)] = min(d, least.get(root(i), d))
    return [least.get(root(i)) for i in range(len(fps))]


def test_fingerprint():
    rng = random.Random(3)
    for t in [None, "", " \t", "One", "one two", "A É b C", *(" ".join(rng.choice(["The", "é", "b", "C,"]) for _ in range(n)) for n in range(3, 60))]:
        assert sv.fingerprint(t) == brute_fingerprint(t)
        assert sv.fingerprint(t, at_once=4) == brute_fingerprint(t)


def clouds(seed, n=3000):
    """Random fingerprints, near copies in chains, and one dense group."""
    rng = random.Random(seed)
    out = [rng.getrandbits(64) for _ in range(n)]
    for _ in range(n // 3):
        out.append(rng.choice(out) ^ sum(1 << b for b in rng.sample(range(64), rng.randrange(1, 5))))
    c = rng.getrandbits(64)
    out += [c ^ sum(1 << b for b in rng.sample(range(64), rng.randrange(4))) for _ in range(n // 4)]
    return out + [0, 0, 1, 2**64 - 1]


def test_trees_lose_no_neighbour():
    x = np.array(clouds(1), "u8")
    for segments, r in ((1, 3), (2, 1), (4, 0)):
        seg = sv.segment(x, 0, segments)
        rows, shards, home = sv.VantageTree(np.unique(seg[:500]), 5).route(seg, r)
        lives = np.full(len(x), -1)
        lives[rows[home]] = shards[home]
        assert (lives >= 0).all() and home.sum() == len(x)
        visits = set(zip(rows.tolist(), shards.tolist()))
        for i in range(0, len(x), 37):
            for j in np.flatnonzero(np.bitwise_count(seg ^ seg[i]) <= r):
                assert (i, lives[j]) in visits


@pytest.mark.parametrize("segments, shard", [(1, 200), (2, 200), (4, 200), (2, 100_000)])
def test_components_as_brute_force(spark, segments, shard):
    fps = list(enumerate(clouds(2)))
    random.Random(0).shuffle(fps)
    rows = spark.createDataFrame([(d, f - (1 << 64) if f >> 63 else f) for d, f in fps], "least long, fp long").repartition(5)
    classes = rows.groupBy("fp").agg({"least": "min"}).withColumnRenamed("min(least)", "least").selectExpr("fp", "fp as node", "least")
    roots = {r["node"]: r["root"] for r in sv.components(sv.links(classes, classes.count(), segments=segments, shard=shard)).collect()}
    least = {}
    signed = lambda f: f - (1 << 64) if f >> 63 else f
    for d, f in fps:
        k = roots.get(signed(f), signed(f))
        least[k] = min(d, least.get(k, d))
    assert [least[roots.get(signed(f), signed(f))] for _, f in fps] == brute_components(fps)


def test_long_chain(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(300)] + [(1000, 1001)], "a long, b long")
    got = {r["node"]: r["root"] for r in sv.components(edges).collect()}
    assert all(got[i] == 0 for i in range(1, 301)) and got[1001] == 1000


def test_odd_rows(spark):
    rows = [(None, "same text here ok", 1), (5, "same text here ok", 2), (5, "same text here ok", 3), (9, None, 4), (7, "", 5), (8, "   ", 6), (3, "other words in this text", 7)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, fp int")
    got = sorted((r["doc_id"] or 0, r["component_id"]) for r in sv.near_duplicates(docs).collect())
    assert got == [(0, 5), (3, 3), (5, 5), (5, 5), (7, 7), (8, 7), (9, 7)]
    kept = sv.keep_first(docs)
    assert kept.columns == docs.columns
    assert sorted(r["doc_id"] or 0 for r in kept.collect()) == [0, 3, 5, 7]
    assert sv.near_duplicates(docs.limit(0)).count() == 0
    assert sv.keep_first(docs.limit(0)).count() == 0


def test_query(spark):
    sf = "/root/testdata/sf0.01"
    docs = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    fps = [(d, brute_fingerprint(t)) for d, t in docs]
    want = {d: (f"{f:016x}", c) for (d, f), c in zip(fps, brute_components(fps))}
    assert {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in op7_simhash_vp(spark, sf).collect()} == want
