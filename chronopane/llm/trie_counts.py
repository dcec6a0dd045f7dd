"""Token counts of a unigram vocabulary by dynamic programming on a trie of pre-tokens.

The distinct pre-tokens of a batch are inserted in a trie. Its nodes are visited with their
depth; the forward score of a node (the best sum of piece scores over all cuts of the prefix
that it stands for) depends on the scores of the nodes above it only, so each shared prefix is
scored once. Nodes where a pre-token ends store its count of tokens; a document's count is the
sum over its pre-tokens.

The vocabulary is a public SentencePiece file, its scores read as those of a unigram model:
best score wins, of equal ones the one whose last piece begins first. A character without a
piece costs ``UNKNOWN_PENALTY`` below the lowest score and counts one token per byte.

Defined results: null and empty texts have no tokens and score 0. Very long pre-tokens take
time in proportion to their length.
"""

from __future__ import annotations

import functools

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .sentencepiece_codec import DEFAULT_MODEL, groups, model_path, vocabulary

UNKNOWN_PENALTY = 10.0
#: Pre-tokens remembered by a worker, in each of two generations.
REMEMBERED = 250_000


class UnigramTrie:
    def __init__(self, path: str):
        vocab = self.vocab = vocabulary(path)
        sp = vocab.library
        self.score = {p: sp.get_score(i) for p, i in vocab.ids.items()}
        self.longest = max(map(len, self.score))
        self.unknown = min(self.score.values()) - UNKNOWN_PENALTY
        #: Lengths of pieces by last character: no other suffixes can be pieces.
        ends: dict[str, set[int]] = {}
        for p in self.score:
            ends.setdefault(p[-1], set()).add(len(p))
        self.ends = {c: sorted(n, reverse=True) for c, n in ends.items()}
        self.young: dict[str, tuple[int, float]] = {}
        self.old: dict[str, tuple[int, float]] = {}

    def count_all(self, words: list[str]) -> dict[str, tuple[int, float]]:
        """Tokens and score of each distinct pre-token.

        In sorted order the path from the root to the last word is the part of the trie that the
        next word shares, so only that path of nodes (their scores and counts) is kept.
        """
        out, last = {}, ""
        scores, counts = [0.0], [0]
        score, ends, unknown = self.score, self.ends, self.unknown
        for w in sorted(words):
            shared, most = 0, min(len(last), len(w))
            while shared < most and last[shared] == w[shared]:
                shared += 1
            del scores[shared + 1 :], counts[shared + 1 :]
            for d in range(shared + 1, len(w) + 1):
                best, tokens = None, 0
                c = w[d - 1]
                lengths = ends.get(c, ())
                for n in lengths:
                    if n <= d:
                        s = score.get(w[d - n : d])
                        if s is not None and (best is None or scores[d - n] + s > best):
                            best, tokens = scores[d - n] + s, counts[d - n] + 1
                if best is None or 1 not in lengths or c not in score:
                    s = scores[d - 1] + unknown
                    if best is None or s > best:
                        best, tokens = s, counts[d - 1] + len(c.encode())
                scores.append(best)
                counts.append(tokens)
            out[w] = (counts[-1], scores[-1])
            last = w
        return out

    def documents(self, texts: list[str]) -> list[tuple[int, int, float]]:
        """Pre-tokens, tokens and score of each text."""
        vocab = self.vocab
        parts = [vocab.split(t) if t else () for t in texts]
        if len(self.young) >= REMEMBERED:
            self.old, self.young = self.young, {}
        young, old = self.young, self.old
        new = set().union(*parts).difference(young)
        again = new.intersection(old)
        young.update(zip(again, map(old.__getitem__, again)))
        new -= again
        whole = {vocab.escaped(p): p for p in new}
        for e, found in self.count_all(list(whole)).items():
            young[whole[e]] = found
        out = []
        for ps in parts:
            found = [young[p] for p in ps]
            out.append((len(found), sum(n for n, _ in found), sum(s for _, s in found)))
        return out


@functools.lru_cache(maxsize=4)
def trie(path: str) -> UnigramTrie:
    return UnigramTrie(path)


def counts_column(text: Column | str, model: str = DEFAULT_MODEL) -> Column:
    """Struct of ``n_pretokens``, ``n_tokens`` and ``score`` of each text."""

    @F.arrow_udf("n_pretokens long, n_tokens long, score double")
    def count(texts: pa.Array) -> pa.Array:
        t = trie(model_path(model))
        rows = [r for g in groups(texts) for r in t.documents(g)]
        cols = list(zip(*rows)) or [(), (), ()]
        return pa.StructArray.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.int64(), pa.int64(), pa.float64()))], ["n_pretokens", "n_tokens", "score"])

    return count(text)


def token_counts(docs: DataFrame, text: str = "text", model: str = DEFAULT_MODEL) -> DataFrame:
    """Adds ``n_pretokens``, ``n_tokens`` and ``score``, replacing columns of these names."""
    out = docs.withColumn("__c", counts_column(F.coalesce(F.col(text), F.lit("")), model))
    return out.withColumns({c: F.col(f"__c.{c}") for c in ("n_pretokens", "n_tokens", "score")}).drop("__c")
