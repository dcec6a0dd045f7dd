"""Plain versions of what the operators compute, names that clash, repeated ids, and no silent stops."""

import math
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from chronopane.llm import line_rules, rank_profiles, rule_ensemble, sentencepiece_codec, simhash_vp


def plain_features(text):
    t = text or ""
    words, lines = re.findall(r"[^\x20\x09-\x0D]+", t), t.split("\n")
    letters = sum(c.isalpha() for c in t)
    chars = sum(len(w) for w in words)
    count = lambda p: len(re.findall(p, t))
    share = lambda a, b: a / b if b > 0 else 0.0
    n, m = len(words), len(lines)
    return [
        math.log1p(n), share(chars, n), share(count(r"[#*$%&<>_=~^\\]"), chars), share(count("[|›»•→]"), n), share(sum(c.isupper() for c in t), letters), share(count("[0-9]"), chars),
        share(count("!"), n), share(count("[.?!]"), n), share(len(set(words)), n), share(sum(a == b for a, b in zip(words, words[1:])), n), share(len(set(lines)), m), share(n, m),
        share(sum(len(w) <= 3 for w in words), n), share(sum(ord(c) > 127 for c in t), chars), float(max(map(len, words), default=0)),
    ]


TEXTS = [None, "", " ", "a a a b", "Übung macht\nden Meister.\n\nden Meister.", "# | x › y\n!!! 12 €", "word " * 3000, "x" * 20000, "los años • dos\\tres ^ ~"]


def test_statistics_and_scores(spark):
    docs = spark.createDataFrame([(i, t, 5.0, 7) for i, t in enumerate(TEXTS)], "doc_id long, text string, __n double, features int")
    got = {r["doc_id"]: list(r["found"]) for r in rule_ensemble.statistics(docs, into="found").collect()}
    for i, t in enumerate(TEXTS):
        assert got[i] == pytest.approx(plain_features(t)), t
    model = rule_ensemble.RuleEnsemble(0.3, [(1.5, ((0, True, 2.0), (8, False, 0.9))), (-2.0, ((1, False, 3.0),))])
    scored = {r["doc_id"]: r for r in rule_ensemble.score(docs, model).collect()}
    kept = {r["doc_id"] for r in rule_ensemble.accepted(docs, model).collect()}
    for i, t in enumerate(TEXTS):
        f = plain_features(t)
        total = 0.3 + (1.5 if f[0] > 2 and f[8] <= 0.9 else 0) - (2.0 if f[1] <= 3 else 0)
        assert scored[i]["score"] == pytest.approx(1 / (1 + math.exp(-total)))
        assert (i in kept) == (scored[i]["score"] >= 0.5) == (scored[i]["predicted"] == 1)
        assert (scored[i]["__n"], scored[i]["features"]) == (5.0, 7)


def test_fit_is_the_same_for_any_order_of_repeated_ids(spark):
    rows = [(i, ("good words here. " if i % 2 else "# # | bad ") * (1 + (i * 7 + k) % 30)) for i in range(300) for k in range(6)]
    labels = spark.createDataFrame([(i, i % 2) for i in range(300)], "doc_id long, quality int")
    models = [rule_ensemble.fit(spark.createDataFrame(r, "doc_id long, text string").repartition(n), labels) for r, n in ((rows, 3), (rows[::-1], 7))]
    assert str(models[0]) == str(models[1]) and models[0].rules


def test_line_rules_leave_other_columns_alone(spark):
    docs = spark.createDataFrame([(1, "a b\nc d.", "mine", 3)], "doc_id long, text string, __words string, __lines int")
    r = line_rules.clean_lines(docs).first()
    assert (r["__words"], r["__lines"], r["n_words"]) == ("mine", 3, 4)


def plain_grams(text):
    """n-grams of one to three letters, words padded with a blank."""
    out = Counter()
    low = "".join((c.lower() if len(c.lower()) == 1 else c) if c.isalpha() else " " for c in text)
    for w in low.split():
        p = f" {w} "
        for n in (1, 2, 3):
            out.update(p[i : i + n] for i in range(len(p) - n + 1) if p[i : i + n].strip())
    return out


def test_out_of_place_distance():
    code = lambda g: sum(ord(c) << 21 * (len(g) - 1 - i) for i, c in enumerate(g))
    ranked = lambda t: [code(g) for g, _ in sorted(plain_grams(t).items(), key=lambda x: (-x[1], code(x[0])))][: rank_profiles.RANKS]
    samples = {"en": "the cat and the dog sat on the mat with their hats", "de": "der Hund und die Katze saßen auf der Matte", "es": "el perro y el gato en la alfombra"}
    profiles = {k: np.array(ranked(v), "i8") for k, v in samples.items()}
    table = rank_profiles.Profiles(profiles)
    for text in (*samples.values(), "the hat", "die Matte und der Hut", "Zebra", "el año"):
        own = ranked(text)
        far = {}
        for name, p in profiles.items():
            place = {g: i for i, g in enumerate(p.tolist())}
            far[name] = sum(abs(place[g] - i) if g in place else rank_profiles.RANKS for i, g in enumerate(own))
        best = min(sorted(far), key=far.get)
        lang, score = table.nearest(text)
        assert lang == best and score == pytest.approx(1 - far[best] / (rank_profiles.RANKS * len(own)))


def test_components_go_on_to_the_end_or_raise(spark):
    chain = spark.createDataFrame([(i + 1, i) for i in range(200)], "a long, b long")
    assert {r["root"] for r in simhash_vp.components(chain).collect()} == {0}
    with pytest.raises(RuntimeError):
        simhash_vp.components(chain, rounds=1)


def test_keep_first_with_clashing_names(spark):
    docs = spark.createDataFrame([(2, "one two three", 1, "k"), (1, "one two three", 2, "l"), (None, "x", 3, "m")], "doc_id long, text string, __id int, root string")
    assert sorted(map(repr, (tuple(r) for r in simhash_vp.keep_first(docs).collect()))) == sorted([repr((1, "one two three", 2, "l")), repr((None, "x", 3, "m"))])


def test_codec_finds_a_difference(monkeypatch):
    known = sentencepiece_codec.Remembered(sentencepiece_codec.vocabulary(sentencepiece_codec.model_path(sentencepiece_codec.DEFAULT_MODEL)))
    texts = ["some plain words\nand lines  with spaces ", "▁", ""]
    known.encode(texts, check=True)
    known = sentencepiece_codec.Remembered(known.vocab)
    merged = known.vocab.merge_all
    monkeypatch.setattr(known.vocab, "merge_all", lambda parts: merged(parts) | {parts[0]: b"\x05\x00\x00\x00"})
    with pytest.raises(ValueError):
        known.encode(texts, check=True)


def test_digests_of_columns_that_clash(spark):
    docs = spark.createDataFrame([(1, "a b", 9)], "doc_id long, text string, decoded int")
    r = sentencepiece_codec.encode_decode(docs, check="texts").first()
    assert r["decoded"] == "a b"
    d = docs.withColumnRenamed("text", "ids")
    assert sentencepiece_codec.encode_decode(d, text="ids").select(F.size("ids")).first()[0] == 2
