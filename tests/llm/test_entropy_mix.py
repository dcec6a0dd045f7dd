import re
from collections import defaultdict

import pytest

from chronopane.llm import entropy_mix as em
from chronopane.llm.queries import op6_entropy_mix


def targets(sizes):
    """By rounds: what is above a limit stops there, and the rest shares what is left by weight."""
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: em.WEIGHTS[i % 3] for i, s in enumerate(names)}
    stopped, total = {}, sum(sizes.values())
    while True:
        free = [s for s in names if s not in stopped]
        left, all_w = total - sum(stopped.values()), sum(weight[s] for s in free)
        share = {s: left * weight[s] / all_w for s in free}
        over = [s for s in free if share[s] > 3 * sizes[s]]
        if not over:
            return stopped | share
        stopped |= {s: 3.0 * sizes[s] for s in over}


def test_odd_rows(spark):
    rows = [(1, None, "a", 1), (2, "x y z " * 50, None, 2), (3, "p q", "b", 3), (None, "u v w", "c", 4), (4, "p " * 30, "b", 5), (4, "p " * 30, "b", 5), (5, "", "", 6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, size int")
    got = em.mix(docs).collect()
    sizes = defaultdict(int)
    for _, t, s, _ in rows:
        sizes[s] += len((t or "").split())
    want = targets(sizes)
    by = {}
    for r in got:
        by[r["source"]] = r["target"]
        assert r["taken"] <= 3 * r["size"]
    for s, t in by.items():
        assert t == pytest.approx(want[s])
    assert len(got) == len(rows)
    assert em.take(docs).columns == docs.columns
    assert em.mix(docs.limit(0)).count() == 0
    assert all(r["target"] == 0 for r in em.mix(docs.where("doc_id in (1, 5)")).collect())


def test_dual_against_a_plain_solver(spark):
    """Tilts, by source, against bisection in numpy; the gradient is near zero."""
    import numpy as np

    rng = np.random.default_rng(4)
    rows, targets_, sizes = [], [], {}
    for s, ratio in (("up", 2.7), ("little", 1.05), ("down", 0.02), ("same", 1.0), ("full", 3.0), ("one", 0.4)):
        size = rng.lognormal(4, 1.5, 1 if s == "one" else 400).astype(int) + 1
        sizes[s] = size
        values, n = np.unique(size, return_counts=True)
        rows += [(False, s, int(v), int(k)) for v, k in zip(values, n)]
        targets_.append((False, s, int(size.sum()), float(size.sum() * ratio)))
    table = spark.createDataFrame(rows, "no_source boolean, source string, size long, n long")
    plan = em.solve(table, spark.createDataFrame(targets_, "no_source boolean, source string, source_size long, target double"))
    for r in plan.collect():
        x = sizes[r["source"]]
        assert r["mean"] == pytest.approx(x.mean())
        if r["stopped"]:
            assert r["source"] == "full"
            continue
        given = lambda t: float((x * np.minimum(3, np.exp(np.minimum(t * x / x.mean(), 50)))).sum())
        assert given(r["tilt"]) == pytest.approx(r["target"], rel=1e-8)
        low, high = -1e6, 1e6
        for _ in range(200):
            mid = (low + high) / 2
            low, high = (mid, high) if given(mid) < r["target"] else (low, mid)
        assert r["tilt"] == pytest.approx(low, rel=1e-5, abs=1e-7)


def test_rates_tilt_by_size_and_null_keys_differ(spark):
    rows = [(None, "w " * (1 + i % 40) + str(i), "a") for i in range(400)] + [(i, "v " * 4000, "b") for i in range(4)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = em.mix(docs).where("source = 'a'").collect()
    assert {r["copies"] for r in got} >= {1, 2} or {r["copies"] for r in got} >= {2, 3}
    assert sum(r["taken"] for r in got) == pytest.approx(got[0]["target"], abs=42)
    # a longer text has no lower rate where the source is to grow
    by = lambda part: sum(r["copies"] for r in part) / len(part)
    assert by([r for r in got if r["size"] > 30]) >= by([r for r in got if r["size"] < 10])


def test_query_meets_targets_without_python(spark):
    sf = "/root/testdata/sf0.1"
    df = op6_entropy_mix(spark, sf)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
    rows = df.collect()
    docs = {r["doc_id"]: r for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    sizes, taken, target, most = defaultdict(int), defaultdict(int), {}, defaultdict(int)
    for r in rows:
        d = docs[r["doc_id"]]
        assert r["size"] == len(re.findall(r"[^\x20\x09-\x0D]+", d["text"] or ""))
        assert r["taken"] <= 3 * r["size"]
        s = d["source"]
        sizes[s] += r["size"]
        taken[s] += r["taken"]
        target[s] = r["target"]
        most[s] = max(most[s], r["size"])
    assert {s: r for s, r in target.items()} == pytest.approx(targets(sizes))
    for s in sizes:
        assert abs(taken[s] - target[s]) <= most[s] + 1
    assert sorted(map(tuple, rows)) == sorted(map(tuple, op6_entropy_mix(spark, sf).collect()))
