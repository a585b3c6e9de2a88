"""Measures as mergeable states: how a state starts from facts, merges with its like, and becomes a value."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Measure:
    """A measure `name` with states named name__0, name__1, ...

    init: make the aggregates over fact rows, one for each state (called once there is a session). merge: for a state's column name, the aggregate that merges
    it. finish: the value from the states' column names.
    """

    name: str
    init: tuple[Callable[[], Column], ...]
    merge: tuple[Callable[[str], Column], ...]
    finish: Callable[..., Column]
    holistic: bool = False

    @property
    def states(self) -> list[str]:
        return [f"{self.name}__{i}" for i in range(len(self.init))]

    def start(self) -> list[Column]:
        return [c().alias(s) for c, s in zip(self.init, self.states, strict=True)]

    def merged(self) -> list[Column]:
        return [m(s).alias(s) for m, s in zip(self.merge, self.states, strict=True)]

    def value(self) -> Column:
        return self.finish(*self.states).alias(self.name)


def _col(x: str | Column) -> Column:
    return F.expr(x) if isinstance(x, str) else x


def sum_of(name: str, x: str | Column, kind: str = "bigint", out: str | None = None) -> Measure:
    """Exact sums of integers or decimals; `out` casts the value only."""
    return Measure(name, (lambda: F.sum(_col(x).cast(kind)),), (lambda s: F.sum(s),), lambda s: F.col(s).cast(out or kind))


def money(name: str, x: str | Column) -> Measure:
    """Sums of amounts with two decimals, given back as a double."""
    return sum_of(name, x, "decimal(15,2)", "double")


def count(name: str = "n") -> Measure:
    return Measure(name, (lambda: F.count(F.lit(1)),), (lambda s: F.sum(s),), lambda s: F.col(s).cast("bigint"))


def count_if(name: str, condition: str | Column) -> Measure:
    return Measure(name, (lambda: F.count_if(_col(condition)),), (lambda s: F.sum(s),), lambda s: F.col(s).cast("bigint"))


def least(name: str, x: str | Column) -> Measure:
    return Measure(name, (lambda: F.min(_col(x)),), (lambda s: F.min(s),), lambda s: F.col(s))


def greatest(name: str, x: str | Column) -> Measure:
    return Measure(name, (lambda: F.max(_col(x)),), (lambda s: F.max(s),), lambda s: F.col(s))


def value_at_greatest(name: str, x: str | Column, by: str | Column) -> Measure:
    """The value of `x` where `by` is greatest (ties: the greatest x)."""
    return Measure(name, (lambda: F.max(F.struct(_col(by).alias("by"), _col(x).alias("x"))),), (lambda s: F.max(s),), lambda s: F.col(s)["x"])


def average(name: str, x: str | Column, kind: str = "bigint") -> Measure:
    """Mean of an integer or decimal column, from its exact sum and count."""
    return Measure(name, (lambda: F.sum(_col(x).cast(kind)), lambda: F.count(_col(x))), (lambda s: F.sum(s),) * 2, lambda s, n: F.col(s).cast("double") / F.col(n).cast("double"))


def variance(name: str, x: str | Column) -> Measure:
    """Population variance of an integer column from exact sums of values and squares."""

    def v() -> Column:
        return _col(x).cast("bigint")

    return Measure(name, (lambda: F.sum(v()), lambda: F.sum(v() * v()), lambda: F.count(v())), (lambda s: F.sum(s),) * 3, lambda s, q, n: (F.col(q).cast("double") - F.col(s).cast("double") * F.col(s).cast("double") / F.col(n)) / F.col(n))


def approx_distinct(name: str, x: str | Column, lg_k: int = 12) -> Measure:
    """Distinct count by a HyperLogLog sketch of 2^lg_k registers."""
    return Measure(name, (lambda: F.hll_sketch_agg(_col(x), F.lit(lg_k)),), (lambda s: F.hll_union_agg(s),), lambda s: F.hll_sketch_estimate(s).cast("bigint"))


def approx_percentile(name: str, x: str | Column, q: float = 0.5) -> Measure:
    """A quantile by a KLL sketch of doubles."""
    return Measure(name, (lambda: F.call_function("kll_sketch_agg_double", _col(x).cast("double")),), (lambda s: F.call_function("kll_merge_agg_double", F.col(s)),), lambda s: F.call_function("kll_sketch_get_quantile_double", F.col(s), F.lit(q)))


def exact_distinct(name: str, x: str | Column) -> Measure:
    """Exact distinct count. Holistic: only builders that go back to the facts take it."""
    return Measure(name, (lambda: F.countDistinct(_col(x)),), (), lambda s: F.col(s).cast("bigint"), holistic=True)
