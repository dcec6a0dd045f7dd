import random
import re

import pytest

from chronopane.llm import pii_spans as pii
from chronopane.llm.queries import op4_pii_spans

EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def brute(t):
    digits = lambda s: re.sub("[^0-9]", "", s)
    out = [("email", *m.span()) for m in EMAIL.finditer(t)]
    out += [("ip", *m.span()) for m in IP.finditer(t) if all(int(p) <= 255 for p in m[0].split("."))]
    out += [("card", *m.span()) for m in CARD.finditer(t) if 13 <= len(digits(m[0])) <= 19 and pii.luhn(digits(m[0]))]
    return out + [("phone", *m.span()) for m in PHONE.finditer(t) if 9 <= len(digits(m[0])) <= 15]


def test_base_spans_as_the_patterns():
    rng = random.Random(2)
    for _ in range(30_000):
        t = "".join(rng.choice("ab1.2@.9-+ 0() @.%é") for _ in range(rng.randrange(40)))
        assert brute(t) == pii.base_spans(t), t


@pytest.mark.parametrize(
    "text, kind, found",
    [
        ("write john dot doe at example dot com now", "email", "john dot doe at example dot com"),
        ("j.doe (at) example [dot] org.", "email", "j.doe (at) example [dot] org"),
        ("an jоhn@example.com, ja", "email", "jоhn@example.com"),
        ("call plus one five five five one two three four five six seven ok", "phone", "plus one five five five one two three four five six seven"),
        ("host 192 dot 168 dot 1 dot 10!", "ip", "192 dot 168 dot 1 dot 10"),
        ("ｊｏｅ@ｅｘａｍｐｌｅ.ｃｏｍ", "email", "ｊｏｅ@ｅｘａｍｐｌｅ.ｃｏｍ"),
        ("a 4111​111111111111 b", "card", "4111​111111111111"),
        ("😀 +49 30 １２３４５６７", "phone", "+49 30 １２３４５６７"),
    ],
)
def test_disguises_map_back_to_the_source(text, kind, found):
    assert (kind, found, False) in [(k, text[a:b], base) for k, a, b, base in pii.spans(text)]
    assert found not in pii.redacted(text)


@pytest.mark.parametrize("text", ["he was at home dot and then", "почта@пример.рф", "one two three four people", "look at the site", "él está en casa – sí", ""])
def test_clean_text_stays(text):
    assert pii.spans(text) == [] and pii.redacted(text) == text


def test_linear_on_long_texts():
    for t in ("a" * 400_000, "1" * 400_000, "a@" * 100_000, "1." * 100_000, "+1 " * 100_000, "one " * 50_000, "a.at " * 50_000):
        pii.spans(t)


def test_columns_with_nulls_and_extra_names(spark):
    docs = spark.createDataFrame([(1, None, 5), (2, "", 6), (2, "x@y.com", 7)], "doc_id long, text string, spans int")
    got = pii.find_spans(docs).orderBy("doc_id", "text").collect()
    assert [len(r["spans"]) for r in got] == [0, 0, 1]
    assert [r["text"] for r in pii.redact(docs).orderBy("doc_id", "text").collect()] == [None, "", "<EMAIL>"]
    assert pii.digest(pii.find_spans(docs.limit(0))).count() == 0


def test_query(spark, sf):
    import hashlib

    docs = {r["doc_id"]: r["text"] or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    for r in op4_pii_spans(spark, sf).collect():
        want = brute(docs[r["doc_id"]])
        assert r["base_sha256"] == hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in want).encode()).hexdigest()
        assert [r[f"n_{k}"] for k in pii.KINDS] == [sum(x[0] == k for x in want) for k in pii.KINDS]
