import random

import numpy as np
import sentencepiece
from pyspark.sql import functions as F

from chronopane.llm import sentencepiece_codec as codec

PATH = codec.model_path(codec.DEFAULT_MODEL)
LIBRARY = sentencepiece.SentencePieceProcessor(model_file=PATH)


def texts():
    rng = random.Random(1)
    alphabet = [*"abcdefghij  ▁\n\t éß日本😀0123.,<>/s\x00", " ", "​"]
    out = ["".join(rng.choice(alphabet) for _ in range(rng.randrange(70))) for _ in range(1500)]
    return [*out, "", " ", "  ", "\n", " \n ", "▁", "a\n\nb", " a", "a ", "x" * 3000 + " y", "<s></s><unk>", "ab \ncd", "of the " * 9000]


def test_encode_and_decode_as_the_library():
    known = codec.Remembered(codec.vocabulary(PATH), most=50)
    ids = [np.frombuffer(x, "i4").tolist() for x in known.encode(texts())]
    assert ids == LIBRARY.encode(texts())
    vocab = codec.vocabulary(PATH)
    assert [vocab.decode(x) for x in ids] == [LIBRARY.decode(x) for x in ids]


def test_decode_of_any_ids():
    rng = random.Random(2)
    vocab = codec.vocabulary(PATH)
    for _ in range(3000):
        ids = [rng.randrange(300) if rng.random() < 0.7 else rng.randrange(32000) for _ in range(rng.randrange(12))]
        assert vocab.decode(ids) == LIBRARY.decode(ids), ids


def test_heap_and_rows_agree():
    vocab = codec.vocabulary(PATH)
    parts = [codec.SPACE + w for w in ("the", "thertion", "Straßenbahn", "a" * 30, "hello,world", "x")] + ["▁▁▁▁▁▁▁▁▁", "▁" * 17]
    assert vocab.merge_all(parts) == {p: np.array(vocab.merge(p), "i4").tobytes() for p in parts}


def test_column_with_check_nulls_and_clashing_names(spark):
    rows = [(1, None, "x"), (2, "", "y"), (3, "a b", "z"), (3, "a b", "z")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, ids string")
    got = codec.encode_decode(docs, check=True).orderBy("doc_id").collect()
    assert [r["ids"] for r in got] == [[], [], LIBRARY.encode("a b"), LIBRARY.encode("a b")]
    assert [r["decoded"] for r in got] == ["", "", "a b", "a b"]
    assert codec.encode_decode(docs.limit(0)).count() == 0


def test_query(spark, sf):
    import hashlib

    from chronopane.llm.queries import op1_sentencepiece

    got = {r["doc_id"]: r for r in op1_sentencepiece(spark, sf).collect()}
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", F.coalesce("text", F.lit("")).alias("t")).collect()
    assert len(got) == len(docs)
    for d in docs:
        ids = LIBRARY.encode(d["t"])
        r = got[d["doc_id"]]
        assert r["n_tokens"] == len(ids)
        assert r["ids_sha256"] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(LIBRARY.decode(ids).encode()).hexdigest()
