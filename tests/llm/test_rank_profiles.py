from collections import Counter

from chronopane.llm import rank_profiles as rp
from chronopane.llm.queries import op5_rank_profiles


def brute(text):
    t = " " + "".join(chr(rp.letter_table()[ord(c)]) for c in text) + " "
    n = Counter(c for c in t if c != " ")
    n.update(t[i : i + 2] for i in range(len(t) - 1) if t[i : i + 2] != "  ")
    n.update(t[i : i + 3] for i in range(len(t) - 2) if t[i + 1] != " ")
    return n


def code(g):
    out = 0
    for c in g:
        out = out << 21 | ord(c)
    return out


def test_gram_counts(monkeypatch):
    for size in (1 << 20, 5):
        monkeypatch.setattr(rp, "AT_ONCE", size)
        for t in ("Hello, Wörld! ÉTÉ", "a", "ab", " ", "1 2", "日本語 text", "abcdefghij klm"):
            codes, counts = rp.gram_counts(t)
            assert dict(zip(codes.tolist(), counts.tolist())) == {code(g): n for g, n in brute(t).items()}, (t, size)


def test_odd_rows(spark):
    rows = [(1, None, "en", 1), (2, "", "en", 2), (3, "123 !!", "de", 3), (4, "the cat and the dog", "en", 4), (5, "der hund und die katze", "de", 5), (None, "null id", None, 6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, score int")
    got = {r["doc_id"]: r for r in rp.identify(docs, {"en": rp.top_ranked(*rp.gram_counts("the and that with")), "de": rp.top_ranked(*rp.gram_counts("der und die ist"))}).collect()}
    assert [got[i]["lang_pred"] for i in (1, 2, 3)] == ["und"] * 3
    assert got[4]["lang_pred"] == "en" and got[5]["lang_pred"] == "de"
    assert rp.learn(docs.limit(0)) == {}
    assert {r["lang_pred"] for r in rp.identify(docs, {}).collect()} == {"und"}
    assert set(rp.learn(docs)) <= {"en", "de"}


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.1"
    rows = op5_rank_profiles(spark, sf).join(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in rows) >= 0.97 * len(rows)
