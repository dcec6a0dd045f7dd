"""The queries compare their batches with the library."""

from chronopane.llm import sentencepiece_codec as sp
from chronopane.llm.queries import op1_sentencepiece


def test_op1_and_pipeline_pass_check(monkeypatch):
    import corpus_pipeline

    seen = []
    monkeypatch.setattr(sp, "digests", lambda df: df)
    monkeypatch.setattr(sp, "encode_decode", lambda docs, **kw: seen.append(kw.get("check")))
    monkeypatch.setattr("chronopane.llm.queries.documents", lambda spark, sf_dir: type("D", (), {"select": lambda self, *c: self})())
    op1_sentencepiece(None, "")
    corpus_pipeline.tokens(None, None, "")
    assert seen == [True, True]
