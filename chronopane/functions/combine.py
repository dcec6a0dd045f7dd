"""Combiners: how values of a window become a result, in parts that merge.

A combiner is a set of partial aggregates (over elements), a merge for each (over partials) and a
finish. Partials are native aggregates, so they combine on the map side, and what a window keeps is
a few numbers in place of its elements. ``inverse`` says that partials of retracted elements can be
taken away by their sign (``refine.regroup``). Exact distinct counts and ``collect_`` keep what they are
about: all different values, or all.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Combiner:
    """``partial``: name of a part, aggregate over elements, merge over parts (an aggregate, and what is
    done to its outcome); ``finish`` maps parts to the result."""

    name: str
    partial: tuple[tuple[str, Callable[[], Column], Callable[[Column], Column], Callable[[Column], Column]], ...]
    finish: Callable[[dict[str, Column]], Column]
    inverse: bool = False
    #: What a sum or count is of: a column's name, or ``count``.
    of: str | None = None

    def parts(self) -> list[str]:
        return [f"{self.name}__{p}" for p, *_ in self.partial]

    def aggregates(self) -> list[Column]:
        """Partial aggregates over elements."""
        return [a().alias(f"{self.name}__{p}") for p, a, *_ in self.partial]

    def merged(self, over=None) -> dict[str, Column]:
        """Merges of the parts, as aggregates or over a window specification."""
        out = {}
        for p, _, m, after in self.partial:
            c = m(F.col(f"{self.name}__{p}"))
            out[p] = after(c.over(over) if over is not None else c)
        return out

    def result(self, parts: dict[str, Column] | None = None) -> Column:
        return self.finish(parts or {p: F.col(f"{self.name}__{p}") for p, *_ in self.partial}).alias(self.name)


def _same(c: Column) -> Column:
    return c


def _one(name: str, aggregate: Callable[[], Column], merge: Callable[[Column], Column], finish=_same, inverse=False, after=_same, of=None) -> Combiner:
    return Combiner(name, (("v", aggregate, merge, after),), lambda p: finish(p["v"]), inverse, of)


def sum_(column: str, name: str = "total") -> Combiner:
    return _one(name, lambda: F.sum(column), F.sum, inverse=True, of=column if isinstance(column, str) else None)


def count_(name: str = "n") -> Combiner:
    return _one(name, lambda: F.count(F.lit(1)), F.sum, inverse=True, of="count")


def min_(column: str, name: str = "least") -> Combiner:
    return _one(name, lambda: F.min(column), F.min)


def max_(column: str, name: str = "most") -> Combiner:
    return _one(name, lambda: F.max(column), F.max)


def mean_(column: str, name: str = "mean") -> Combiner:
    return Combiner(name, (("s", lambda: F.sum(column), F.sum, _same), ("n", lambda: F.count(column), F.sum, _same)), lambda p: p["s"] / p["n"], True)


def variance_(column: str, name: str = "variance") -> Combiner:
    """Sample variance from sums of whole numbers, exact until the last division."""
    x = lambda: F.col(column).cast("decimal(38,0)")
    parts = (("s", lambda: F.sum(column), F.sum, _same), ("q", lambda: F.sum((x() * x()).cast("decimal(38,0)")), F.sum, _same), ("n", lambda: F.count(column), F.sum, _same))
    return Combiner(name, parts, lambda p: F.when(p["n"] > 1, (p["q"].cast("double") - p["s"].cast("double") * p["s"].cast("double") / p["n"]) / (p["n"] - 1)), True)


def distinct_(column: str, name: str = "distinct") -> Combiner:
    """Exact; a window keeps its set of values."""
    return _one(name, lambda: F.collect_set(column), F.collect_list, lambda c: F.size(c).cast("long"), after=lambda c: F.array_distinct(F.flatten(c)))


def approx_distinct_(column: str, name: str = "distinct") -> Combiner:
    """A sketch of fixed size."""
    return _one(name, lambda: F.hll_sketch_agg(column), F.hll_union_agg, F.hll_sketch_estimate)


def top_(column: str, k: int, name: str = "top") -> Combiner:
    """The k largest values; a pane keeps k of them."""
    cut = lambda c: F.slice(F.sort_array(c, asc=False), 1, k)
    return _one(name, lambda: cut(F.collect_list(column)), F.collect_list, after=lambda c: cut(F.flatten(c)))


def quantile_(column: str, q: float, name: str = "quantile") -> Combiner:
    """The exact discrete quantile; a window keeps its values, as an array."""
    pick = lambda c: F.element_at(F.sort_array(c), F.greatest(F.ceil(F.size(c) * q), F.lit(1)).cast("int"))
    return _one(name, lambda: F.collect_list(column), F.collect_list, pick, after=F.flatten)


def sketched_quantile_(column: str, q: float, name: str = "quantile") -> Combiner:
    """A quantile from a sketch of fixed size, for windows of any number of values."""
    return _one(name, lambda: F.call_function("kll_sketch_agg_bigint", F.col(column)), lambda c: F.call_function("kll_merge_agg_bigint", c), lambda c: F.call_function("kll_sketch_get_quantile_bigint", c, F.lit(float(q))))


def first_(column: str, order: str = "event_time", name: str = "first") -> Combiner:
    return _one(name, lambda: F.min(F.struct(order, column)), F.min, lambda c: c[column])


def last_(column: str, order: str = "event_time", name: str = "last") -> Combiner:
    return _one(name, lambda: F.max(F.struct(order, column)), F.max, lambda c: c[column])


def collect_(column: str, order: str = "event_time", name: str = "values") -> Combiner:
    """All values in event-time order; the only combiner whose state is its input."""
    return _one(name, lambda: F.collect_list(F.struct(order, column)), F.collect_list, after=F.flatten, finish=lambda c: F.transform(F.sort_array(c), lambda x: x[column]))
