"""Language identification by rank-order profiles.

A profile holds the most frequent n-grams (one to three letters, words padded with a blank) of a
language, in order. A document's own most frequent n-grams are ranked likewise, and the
language whose profile is least out of place wins.

The profiles are learned from a bounded sample: at most ``most_rows`` documents per language,
those with the smallest hash of doc_id, counted in a distributed aggregate. Prediction covers
every whole text.

Defined results: null texts and texts without a letter are ``und`` with score 0. Equal
distances go to the language that comes first by code point; equal counts to the n-gram that
does. Without labelled documents every text is ``und``. Rows with equal ids are chosen together;
repeated rows get equal results. Extra columns pass through whatever their names; ``identify``
replaces columns of the names that it adds.
"""

from __future__ import annotations


import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import fresh
from .rule_ensemble import held_out

#: n-grams of a profile and of a document.
RANKS = 300
LONGEST = 3
#: Keys that are sent to all tasks; more are joined by shuffling.
MOST_BROADCAST = 500_000
#: Characters counted at once, so that very long texts need bounded memory.
AT_ONCE = 1 << 20

_letters = None


def letter_table() -> np.ndarray:
    """Letters by code point as their (single) lower-case code point, everything else as a blank."""
    global _letters
    if _letters is None:
        t = np.full(0x110000, 32, "i8")
        for c in range(0x110000):
            if chr(c).isalpha():
                low = chr(c).lower()
                t[c] = ord(low) if len(low) == 1 else c
        _letters = t
    return _letters


def gram_counts(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Codes of the n-grams of a text and how often each occurs; a code is up to three code points of 21 bits."""
    codes, counts = np.zeros(0, "i8"), np.zeros(0, "i8")
    table = letter_table()
    for k in range(0, len(text), AT_ONCE):
        # two characters more on either side give the n-grams across the border once
        part = text[max(0, k - 2) : k + AT_ONCE]
        x = table[np.frombuffer(part.encode("utf-32-le", "surrogatepass"), "u4")]
        first = k == 0
        x = np.concatenate([[32] if first else [], x, [32] if k + AT_ONCE >= len(text) else []]).astype("i8")
        skip = 0 if first else 2
        grams = []
        one = x[skip:]
        grams.append(one[one != 32])
        two = x[:-1] << 21 | x[1:]
        grams.append(two[max(0, skip - 1) :][((x[:-1] != 32) | (x[1:] != 32))[max(0, skip - 1) :]])
        if len(x) > 2:
            # a blank may open or close three characters, not stand between or beside another
            good = x[1:-1] != 32
            grams.append((x[:-2] << 42 | x[1:-1] << 21 | x[2:])[good])
        c, n = np.unique(np.concatenate(grams), return_counts=True)
        if len(codes):
            both, at = np.unique(np.concatenate([codes, c]), return_inverse=True)
            counts, codes = np.bincount(at, np.concatenate([counts, n]), len(both)).astype("i8"), both
        else:
            codes, counts = c, n
    return codes, counts


def top_ranked(codes: np.ndarray, counts: np.ndarray, ranks: int = RANKS) -> np.ndarray:
    return codes[np.lexsort((codes, -counts))[:ranks]]


def learn(docs: DataFrame, key: str = "doc_id", text: str = "text", lang: str = "lang", most_rows: int = 1500, ranks: int = RANKS) -> dict[str, np.ndarray]:
    """Profiles by language from rows with a language that aren't held out (CRC-32 of the key as text, modulo 4, is 2)."""
    usable = docs.where(F.col(lang).isNotNull() & F.col(text).isNotNull() & ~held_out(key, 4, 2)).select(F.col(key).alias("k"), F.col(lang).alias("lang"), F.col(text).alias("text"))
    # one number per language reaches the driver; of a frequent language only rows whose hash falls in a
    # share that holds about twice as many as wanted go further, and they are told before any shuffle
    sizes = {r["lang"]: r["n"] for r in usable.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    many = {x: n for x, n in sizes.items() if n > 4 * most_rows}
    near = usable
    if many:
        limit = F.element_at(F.create_map(*[F.lit(v) for x, n in sorted(many.items()) for v in (x, int(2.0 * most_rows * (1 << 40) / n))]), F.col("lang"))
        near = usable.where(F.pmod(F.xxhash64(F.lit(1), "k"), F.lit(1 << 40)) < F.coalesce(limit, F.lit(1 << 40)))
    first = Window.partitionBy("lang").orderBy(F.xxhash64("k"), "k")
    chosen = near.select("k", "lang").withColumn("r", F.row_number().over(first)).where(F.col("r") <= most_rows).select("k", "lang").distinct()

    def count(batches):
        for batch in batches:
            for name in set(batch.column(0).to_pylist()):
                rows = batch.filter(pc.equal(batch.column(0), name)).column(1)
                sums: dict[int, int] = {}
                for t in rows:
                    for c, n in zip(*(a.tolist() for a in gram_counts(t.as_py()))):
                        sums[c] = sums.get(c, 0) + n
                yield pa.record_batch([pa.array([name] * len(sums)), pa.array(list(sums), pa.int64()), pa.array(list(sums.values()), pa.int64())], ["lang", "code", "n"])

    # bounded: most_rows keys per language; a broadcast only while languages are few
    chosen = F.broadcast(chosen) if len(sizes) * most_rows <= MOST_BROADCAST else chosen
    texts = near.join(chosen, ["k", "lang"], "left_semi").select("lang", "text")
    sums = texts.mapInArrow(count, "lang string, code long, n long").groupBy("lang", "code").agg(F.sum("n").alias("n"))
    order = Window.partitionBy("lang").orderBy(F.col("n").desc(), "code")
    top = sums.withColumn("r", F.row_number().over(order)).where(F.col("r") <= ranks).toPandas()  # ranks rows per language
    return {name: rows.sort_values("r")["code"].to_numpy("i8") for name, rows in sorted(top.groupby("lang"))}


class Profiles:
    """Ranks of all profiles in one sorted table."""

    def __init__(self, profiles: dict[str, np.ndarray], ranks: int = RANKS):
        self.names, self.ranks = sorted(profiles), ranks
        self.codes = np.unique(np.concatenate([np.zeros(0, "i8"), *profiles.values()]))
        self.place = np.full((len(self.names), len(self.codes) + 1), -1, "i8")
        for k, name in enumerate(self.names):
            self.place[k, np.searchsorted(self.codes, profiles[name])] = np.arange(len(profiles[name]))

    def nearest(self, text: str | None) -> tuple[str, float]:
        """Language and score: 1 for a document in the profile's order, 0 for nothing in common."""
        if not text or not self.names:
            return "und", 0.0
        codes, counts = gram_counts(text)
        if not len(codes):
            return "und", 0.0
        own = top_ranked(codes, counts, self.ranks)
        at = np.searchsorted(self.codes, own)
        at[at == len(self.codes)] = 0
        at = np.where(self.codes[at] == own, at, len(self.codes))
        place = self.place[:, at]
        out = np.where(place < 0, self.ranks, np.abs(place - np.arange(len(own)))).sum(1)
        k = int(out.argmin())
        return self.names[k], float(1 - out[k] / (self.ranks * len(own)))


def identify(docs: DataFrame, profiles: dict[str, np.ndarray], text: str = "text") -> DataFrame:
    """Adds ``lang_pred`` and ``score``, replacing columns of these names."""
    table = Profiles(profiles)

    @F.arrow_udf("lang_pred string, score double")
    def predict(texts: pa.Array) -> pa.Array:
        found = [table.nearest(t.as_py()) for t in texts]
        return pa.StructArray.from_arrays([pa.array([x[0] for x in found], pa.string()), pa.array([x[1] for x in found], pa.float64())], ["lang_pred", "score"])

    (found,) = fresh(docs, "found")
    marked = docs.withColumn(found, predict(F.col(text)))
    return marked.withColumns({"lang_pred": F.col(found)["lang_pred"], "score": F.col(found)["score"]}).drop(found)
