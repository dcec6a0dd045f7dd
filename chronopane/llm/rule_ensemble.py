"""Quality classifier: a sparse ensemble of rules over text statistics.

Boosted trees over a bounded sample of labelled rows give paths; each path is a conjunction of
comparisons. An L1 (lasso) logistic regression weighs the conjunctions, and what keeps a weight
is compiled into one Spark column expression, so scoring is a narrow scan in the JVM.

Only the fit is bounded: at most ``most_rows`` labelled rows, those with the smallest hash of
doc_id, are gathered as a matrix of ``len(FEATURES)`` numbers each. Scoring covers every row.

Defined results: null texts count as empty, and empty texts have statistics of zero and so a
score. Documents with labels that disagree, null labels or a null doc_id teach nothing; of a
repeated doc_id the text with the smallest hash teaches. With no usable labels or one class
only, the score is the share of label 1 (0.5 without labels). Rows aren't merged: repeated rows
have equal scores. Extra columns pass through whatever their names; ``score`` replaces those it adds.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import col, fresh, let, text_of
from .line_rules import word_array

FEATURES = ("log_words", "word_length", "symbols", "separators", "capitals", "digits", "bangs", "endings", "distinct_words", "repeats", "distinct_lines", "line_words", "short_words", "beyond_ascii", "longest_word")


def statistics(docs: DataFrame, text: str = "text", into: str = "features") -> DataFrame:
    """Adds the column ``into``, a struct of the features of each whole text, replacing a column of this name."""
    t = text_of(text)
    count = lambda pattern: F.regexp_count(t, F.lit(pattern)).cast("double")
    left = lambda drop: F.length(F.regexp_replace(t, F.lit(drop), F.lit(""))).cast("double")  # noqa: E731  cheaper where most characters match
    names = ("words", "lines", "n", "letters", "chars", "symbols", "bars", "capitals", "digits", "bangs", "ends", "beyond", "distinct", "repeats", "short", "longest", "m", "dm")
    to = dict(zip(names, fresh(docs, *names)))
    d = docs.withColumns({to["words"]: word_array(t), to["lines"]: F.split(t, "\n")})
    words, lines = F.col(to["words"]), F.col(to["lines"])
    found = {
        "n": F.size(words),
        "letters": left(r"\P{L}+"),
        "chars": left(r"[\x20\x09-\x0D]+"),
        "symbols": count(r"[#*$%&<>_=~^\\]"),
        "bars": count(r"[|›»•→]"),
        "capitals": count(r"\p{Lu}"),
        "digits": count(r"[0-9]"),
        "bangs": count("!"),
        "ends": count(r"[.?!]"),
        "beyond": left(r"[\x00-\x7F]+"),
        "distinct": F.size(F.array_distinct(words)),
        "repeats": let(words, lambda a: F.size(F.filter(a, lambda w, i: F.coalesce(F.get(a, i - 1) == w, F.lit(False))))),
        "short": F.size(F.filter(words, lambda w: F.length(w) <= 3)),
        "longest": F.coalesce(F.array_max(F.transform(words, F.length)), F.lit(0)),
        "m": F.size(lines),
        "dm": F.size(F.array_distinct(lines)),
    }
    d = d.withColumns({to[k]: v.cast("double") for k, v in found.items()})
    c = lambda name: F.col(to[name])
    share = lambda a, b: F.when(c(b) > 0, c(a) / c(b)).otherwise(F.lit(0.0))
    values = {
        "log_words": F.log1p(c("n")),
        "word_length": share("chars", "n"),
        "symbols": share("symbols", "chars"),
        "separators": share("bars", "n"),
        "capitals": share("capitals", "letters"),
        "digits": share("digits", "chars"),
        "bangs": share("bangs", "n"),
        "endings": share("ends", "n"),
        "distinct_words": share("distinct", "n"),
        "repeats": share("repeats", "n"),
        "distinct_lines": share("dm", "m"),
        "line_words": share("n", "m"),
        "short_words": share("short", "n"),
        "beyond_ascii": share("beyond", "chars"),
        "longest_word": c("longest"),
    }
    return d.withColumn(into, F.struct(*[values[f].alias(f) for f in FEATURES])).drop(*to.values())


Rule = tuple[tuple[int, bool, float], ...]  # feature, above, threshold


@dataclass
class RuleEnsemble:
    """Weighted conjunctions; compile with ``score``."""

    bias: float = 0.0
    rules: list[tuple[float, Rule]] = field(default_factory=list)

    def score(self, features: Column) -> Column:
        total = F.lit(self.bias)
        for weight, rule in self.rules:
            cond = F.lit(True)
            for f, above, cutoff in rule:
                x = features[FEATURES[f]]
                cond = cond & ((x > F.lit(cutoff)) if above else (x <= F.lit(cutoff)))
            total = total + F.when(cond, F.lit(weight)).otherwise(F.lit(0.0))
        return 1.0 / (1.0 + F.exp(-total))

    def __str__(self) -> str:
        return "\n".join(f"{w:+.3f}  " + " and ".join(f"{FEATURES[f]} {'>' if a else '<='} {c:.4g}" for f, a, c in r) for w, r in self.rules)


def holds(rule: Rule, x: np.ndarray) -> np.ndarray:
    out = np.ones(len(x), bool)
    for f, above, cutoff in rule:
        out &= (x[:, f] > cutoff) if above else (x[:, f] <= cutoff)
    return out


def tree_paths(x: np.ndarray, y: np.ndarray, trees: int, depth: int, rate: float = 0.3, bins: int = 48) -> list[Rule]:
    """Paths to all nodes of boosted trees on the logistic loss."""
    edges = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1])) for f in range(x.shape[1])]
    # thresholds between values, so that rounding in another engine can't move a row
    cuts = []
    for f, e in enumerate(edges):
        v = np.unique(x[:, f])
        k = np.searchsorted(v, e, side="right")
        cuts.append(np.unique([(v[i - 1] + v[i]) / 2 for i in k if 0 < i < len(v)]))
    binned = np.stack([np.searchsorted(cuts[f], x[:, f], side="left") for f in range(x.shape[1])], 1)
    margin, found = np.zeros(len(y)), {}
    for _ in range(trees):
        p = 1 / (1 + np.exp(-margin))
        g, h = p - y, np.maximum(p * (1 - p), 1e-6)
        nodes: list[tuple[np.ndarray, Rule]] = [(np.arange(len(y)), ())]
        for level in range(depth + 1):
            below = []
            for rows, path in nodes:
                best = (1e-6, None)
                if level < depth and len(rows) >= 20:
                    gt, ht = g[rows].sum(), h[rows].sum()
                    for f in range(x.shape[1]):
                        if len(cuts[f]):
                            gl = np.cumsum(np.bincount(binned[rows, f], g[rows], len(cuts[f]) + 1))[:-1]
                            hl = np.cumsum(np.bincount(binned[rows, f], h[rows], len(cuts[f]) + 1))[:-1]
                            gain = gl**2 / (hl + 1) + (gt - gl) ** 2 / (ht - hl + 1) - gt**2 / (ht + 1)
                            gain[(hl < 0.05) | (ht - hl < 0.05)] = 0
                            k = int(gain.argmax())
                            if gain[k] > best[0]:
                                best = (gain[k], (f, k))
                if best[1] is None:
                    margin[rows] -= rate * g[rows].sum() / (h[rows].sum() + 1)
                    continue
                f, k = best[1]
                left = binned[rows, f] <= k
                for part, above in ((rows[left], False), (rows[~left], True)):
                    rule = (*path, (f, above, float(cuts[f][k])))
                    found[rule] = None
                    below.append((part, rule))
            nodes = below
    return list(found)


def lasso_logistic(z: np.ndarray, y: np.ndarray, penalty: float, steps: int) -> tuple[float, np.ndarray]:
    """Accelerated proximal gradient; the bias isn't penalised."""
    n, k = z.shape
    w, b, mom_w, mom_b, t = np.zeros(k), 0.0, np.zeros(k), 0.0, 1.0
    v = np.ones(k + 1)
    for _ in range(30):  # largest curvature by power iteration
        u = z @ v[:k] + v[k]
        v = np.append(z.T @ u, u.sum())
        size = np.linalg.norm(v)
        v /= size
    step = 4 * n / size
    for _ in range(steps):
        r = 1 / (1 + np.exp(-(z @ mom_w + mom_b))) - y
        nw = mom_w - step * (z.T @ r) / n
        nw = np.sign(nw) * np.maximum(np.abs(nw) - step * penalty, 0)
        nb = mom_b - step * r.mean()
        nt = (1 + np.sqrt(1 + 4 * t * t)) / 2
        mom_w, mom_b = nw + (t - 1) / nt * (nw - w), nb + (t - 1) / nt * (nb - b)
        w, b, t = nw, nb, nt
    return b, w


def fit_matrix(x: np.ndarray, y: np.ndarray, trees: int = 24, depth: int = 3, penalty: float = 0.0015, steps: int = 400) -> RuleEnsemble:
    if not len(y) or y.min() == y.max():
        p = float(np.clip(y.mean() if len(y) else 0.5, 1e-6, 1 - 1e-6))
        return RuleEnsemble(float(np.log(p / (1 - p))))
    paths = tree_paths(x, y, trees, depth)
    z, kept, seen = [], [], set()
    for r in paths:
        col = holds(r, x)
        key = np.packbits(col).tobytes()
        if 0 < col.sum() < len(y) and key not in seen:
            seen.add(key)
            z.append(col)
            kept.append(r)
    b, w = lasso_logistic(np.array(z, "f8").T if z else np.zeros((len(y), 0)), y, penalty, steps)
    return RuleEnsemble(float(b), [(float(a), r) for a, r in zip(w, kept) if abs(a) > 1e-4])


def held_out(key: str, modulus: int, rest: int) -> Column:
    """Whether a row is kept out of learning; a null key counts as held out."""
    return F.coalesce(F.crc32(F.col(key).cast("string").cast("binary")) % modulus == rest, F.lit(True))


def fit(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "quality", most_rows: int = 12_000) -> RuleEnsemble:
    """Learns from rows that aren't held out (CRC-32 of the key as text, modulo 3, is 1)."""
    marked = labels.select(F.col(key).alias("key"), F.col(label).alias("y")).where(F.col("y").isin(0, 1) & F.col("key").isNotNull() & ~held_out("key", 3, 1))
    usable = marked.groupBy("key").agg(F.min("y").alias("y"), F.max("y").alias("most")).where("y = most")
    # bounded: at most most_rows keys and labels
    chosen = usable.select("key", "y").orderBy(F.xxhash64("key"), "key").limit(most_rows)
    texts = docs.select(F.col(key).alias("key"), F.col(text).alias("text")).join(F.broadcast(chosen), "key")
    # one row per key: of repeated ids the text with the smallest hash
    rows = statistics(texts).groupBy("key").agg(F.min("y").alias("y"), F.min_by("features", F.xxhash64("text")).alias("features")).select("key", "y", "features.*").toPandas().sort_values("key")
    return fit_matrix(rows[list(FEATURES)].to_numpy("f8"), rows["y"].to_numpy("f8"))


def score(docs: DataFrame, model: RuleEnsemble, text: str = "text") -> DataFrame:
    """Adds ``score`` and ``predicted``, replacing columns of these names."""
    (features,) = fresh(docs, "features")
    scored = statistics(docs, text, features).withColumn("score", model.score(F.col(features))).drop(features)
    return scored.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))


def accepted(docs: DataFrame, model: RuleEnsemble, text: str = "text", least: float = 0.5) -> DataFrame:
    """The rows with a score of ``least`` or more, with the columns of ``docs``.

    The score goes through a generator: a filter on a plain column would be pushed below it, and the
    statistics would be written out again for every rule that looks at them.
    """
    features, found = fresh(docs, "features", "score")
    scored = statistics(docs, text, features)
    scored = scored.select("*", F.explode(F.array(model.score(F.col(features)))).alias(found))
    return scored.where(F.col(found) >= least).select(*[col(c) for c in docs.columns])
