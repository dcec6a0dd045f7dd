"""Ids that come twice with unlike texts."""

from chronopane.llm import simhash_vp as sv


def test_each_component_keeps_a_row(spark):
    a, b, c = "the quick brown fox jumps over the lazy dog today", "seven ships sailed out of the old harbour at dawn", "prices of grain rose sharply after the dry summer"
    rows = [(1, a), (2, a), (1, b), (3, b), (1, a), (0, c), (4, c), (4, a + " and never again in this long life of ours")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    fps = {r["fp"] for r in sv.near_duplicates(docs).select("fp").collect()}
    assert len(fps) == 4
    got = sorted((r["doc_id"], r["text"]) for r in sv.keep_first(docs).collect())
    assert got == sorted([(1, a), (1, b), (0, c), rows[-1]])
