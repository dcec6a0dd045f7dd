import random

import sentencepiece

from chronopane.llm import trie_counts as tc
from chronopane.llm.queries import op10_trie_counts
from chronopane.llm.sentencepiece_codec import DEFAULT_MODEL, SPACE, model_path

PATH = model_path(DEFAULT_MODEL)


def plain(t, word):
    """Forward scores of one pre-token, without sharing."""
    best = [(0.0, 0)]
    for d in range(1, len(word) + 1):
        options = []
        for s in range(d):
            p = word[s:d]
            if p in t.score:
                options.append((best[s][0] + t.score[p], best[s][1] + 1))
            elif d - s == 1:
                options.append((best[s][0] + t.unknown, best[s][1] + len(p.encode())))
        best.append(max(options, key=lambda o: o[0]))
    return best[-1][1], best[-1][0]


def test_shared_prefixes_change_nothing():
    t = tc.UnigramTrie(PATH)
    rng = random.Random(4)
    words = {SPACE + "".join(rng.choice("thearionsé日\t😀") for _ in range(rng.randrange(12))) for _ in range(3000)} | {SPACE * 5, SPACE + "x" * 500}
    assert t.count_all(list(words)) == {w: plain(t, w) for w in words}


def unigram_library():
    """The library on the same pieces, as a unigram model: its model type (field 3 of the trainer spec) is changed from 2 to 1."""
    raw = open(PATH, "rb").read()
    at = raw.rindex(b"\x18\x02")
    return sentencepiece.SentencePieceProcessor(model_proto=raw[:at] + b"\x18\x01" + raw[at + 2 :])


def test_scores_not_below_the_library():
    """The library's unigram search gives up a few points of score on some words; where scores agree, counts do."""
    sp, t = unigram_library(), tc.UnigramTrie(PATH)
    rng = random.Random(5)
    words = ["".join(rng.choice("thearionsédlu") for _ in range(rng.randrange(1, 12))) for _ in range(2000)]
    equal = 0
    for w, ids in zip(words, sp.encode(words)):
        (_, n, score), theirs = t.documents([w])[0], sum(sp.get_score(i) for i in ids)
        assert score >= theirs, w
        if score == theirs:
            equal += 1
            assert n == len(ids), w
    assert equal >= 0.99 * len(words)


def test_odd_rows(spark):
    docs = spark.createDataFrame([(1, None, 9), (2, "", 9), (3, " ", 9), (4, "a\nb", 9), (None, "the the", 9)], "doc_id long, text string, n_tokens int")
    got = {r["doc_id"]: r for r in tc.token_counts(docs).collect()}
    assert [got[i]["n_tokens"] for i in (1, 2, 3)] == [0, 0, 1]
    assert got[None]["n_pretokens"] == 2 and got[4]["n_pretokens"] == 2
    assert tc.token_counts(docs.limit(0)).count() == 0


def test_query(spark, sf):
    t = tc.UnigramTrie(PATH)
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").limit(40).collect()}
    got = {r["doc_id"]: r for r in op10_trie_counts(spark, sf).collect()}
    for d, text in docs.items():
        words = [t.vocab.escaped(p) for p in t.vocab.split(text)] if text else []
        assert got[d]["n_tokens"] == sum(plain(t, w)[0] for w in words)
