"""Queries over whole tables: no row is left out by its id."""

import pytest

from chronopane import registry

QUERIES = registry.queries()


@pytest.fixture(scope="module")
def planted(spark, tmp_path_factory):
    """Documents and labels with ids of every kind, some on one side only."""
    folder = str(tmp_path_factory.mktemp("planted"))
    spark.createDataFrame([(i,) for i in range(0, 20)], "doc_id long").write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(i, i % 2) for i in range(12, 32)], "doc_id long, quality int").write.parquet(f"{folder}/labels.parquet")
    return folder


@pytest.mark.parametrize("how, ids", [("left", range(0, 20)), ("right", range(12, 32)), ("full", range(0, 32))])
def test_outer_joins_keep_all_ids(spark, planted, how, ids):
    got = QUERIES[f"op_join_{how}"](spark, planted).collect()
    want = [(i if i < 20 else None, i if i >= 12 else None, i % 2 if i >= 12 else None) for i in ids]
    assert sorted(((r["left_id"], r["right_id"], r["quality"]) for r in got), key=str) == sorted(want, key=str)


@pytest.mark.parametrize("name", ["op_dedup", "s_dedup"])
def test_dedup_drops_no_event(spark, sf, name):
    got = [r["event_id"] for r in QUERIES[name](spark, sf).collect()]
    want = [r["event_id"] for r in spark.read.parquet(f"{sf}/events.parquet").select("event_id").collect()]
    assert sorted(got) == sorted(want)


def test_scan_and_filter_read_all_ids(spark, sf):
    got = {r["event_id"] for r in QUERIES["op_scan"](spark, sf).collect()}
    assert got == {r["event_id"] for r in spark.read.parquet(f"{sf}/events.parquet").where("event_type = 'purchase'").collect()}
    assert any(k < 500 for k in got)
    assert any(r["o_orderkey"] % 7 == 3 for r in QUERIES["op_filter"](spark, sf).collect())
