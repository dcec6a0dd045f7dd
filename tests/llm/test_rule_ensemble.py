import numpy as np

from chronopane.llm import rule_ensemble as re_
from chronopane.llm.queries import op3_rule_ensemble


def test_fit_finds_conjunctions():
    rng = np.random.default_rng(0)
    x = rng.random((4000, len(re_.FEATURES)))
    y = ((x[:, 2] > 0.6) & (x[:, 5] <= 0.5)).astype("f8")
    model = re_.fit_matrix(x, y)
    z = np.full(len(y), model.bias) + sum(w * re_.holds(r, x) for w, r in model.rules)
    assert ((z >= 0) == (y == 1)).mean() > 0.97
    assert 0 < len(model.rules) < 200  # the lasso leaves few


def test_one_class_and_none():
    assert re_.fit_matrix(np.zeros((5, 15)), np.ones(5)).bias > 5
    assert re_.fit_matrix(np.zeros((0, 15)), np.zeros(0)).bias == 0


def test_odd_rows(spark):
    docs = spark.createDataFrame([(None, None, 1), (1, "", 2), (1, "a\n\nb", 3), (2, "x" * 5000, 4)], "doc_id long, text string, score int")
    labels = spark.createDataFrame([(1, 1, 0), (1, 0, 0), (None, 1, 0), (2, None, 0)], "doc_id long, quality int, toxic int")
    model = re_.fit(docs, labels)
    got = re_.score(docs, model).collect()
    assert len(got) == 4 and all(0 <= r["score"] <= 1 for r in got)
    assert re_.score(docs.limit(0), model).count() == 0


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.1"
    rows = op3_rule_ensemble(spark, sf).join(spark.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out").collect()
    for q in (0, 1):
        part = [r["predicted"] == q for r in rows if r["quality"] == q]
        assert sum(part) >= 0.9 * len(part), (q, sum(part), len(part))
