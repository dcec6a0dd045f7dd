import hashlib
from collections import Counter

import sentencepiece

import corpus_pipeline as cp
from chronopane.llm import entropy_mix, pii_spans, simhash_vp
from chronopane.llm.sentencepiece_codec import DEFAULT_MODEL, model_path


def test_run_as_stage_by_stage(spark):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = cp.quality(spark, docs, sf).cache()
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    good = [r["doc_id"] for r in docs.collect() if labels.get(r["doc_id"]) == 1]
    stay = {r["doc_id"] for r in kept.collect()}
    assert sum(d in stay for d in good) >= 0.97 * len(good)

    comp = {r["doc_id"]: r["component_id"] for r in simhash_vp.near_duplicates(kept).collect()}
    first = cp.near_duplicates(spark, kept, sf).cache()
    assert sorted(r["doc_id"] for r in first.collect()) == sorted(d for d, c in comp.items() if d == c)

    clean = cp.personal_data(spark, first, sf).cache()
    for a, b in zip(first.orderBy("doc_id").collect(), clean.orderBy("doc_id").collect()):
        assert b["text"] == pii_spans.redacted(a["text"]) and b["n_chars"] == len(b["text"] or "")

    copies = {r["doc_id"]: r["copies"] for r in entropy_mix.mix(clean).collect()}
    mixed = cp.mixing(spark, clean, sf)
    assert mixed.columns == docs.columns
    assert Counter(r["doc_id"] for r in mixed.collect()) == Counter({d: n for d, n in copies.items() if n})

    sp = sentencepiece.SentencePieceProcessor(model_file=model_path(DEFAULT_MODEL))
    want = Counter()
    for r in clean.collect():
        ids = sp.encode(r["text"] or "")
        want[r["doc_id"], len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(sp.decode(ids).encode()).hexdigest()] += copies[r["doc_id"]]
    assert Counter(map(tuple, cp.run(spark, sf).collect())) == +want


def test_stages_with_odd_rows(spark, sf):
    rows = [(1, None, None, None, None), (1, None, "en", "a", 0), (2, "word " * 60, "en", None, 300), (None, "", "de", "b", 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for d in (docs, docs.limit(0)):
        for name, stage in cp.STAGES[:-1]:
            out = stage(spark, d, sf)
            assert out.columns == d.columns, name
            out.collect()
        cp.tokens(spark, d, sf).collect()
