"""Semirings with difference, as operations on columns and, for tests and text kernels, on Python values.

x minus y is x if y is zero and zero otherwise, in all of them: it satisfies the four axioms, which truncated subtraction of bags doesn't.
"""

from __future__ import annotations

import itertools
from collections.abc import Callable, Iterable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from . import poly


@dataclass(frozen=True)
class Semiring:
    """``of_source`` makes a value from the source column when no valuation is given; ``total`` aggregates a group."""

    name: str
    zero: Column
    one: Column
    plus: Callable[[Column, Column], Column]
    times: Callable[[Column, Column], Column]
    minus: Callable[[Column, Column], Column]
    total: Callable[[Column], Column]
    is_zero: Callable[[Column], Column]
    of_source: Callable[[Column], Column]
    delta: Callable[[Column], Column] = staticmethod(lambda x: x)


def _guarded(is_zero: Callable[[Column], Column], zero: Column) -> Callable[[Column, Column], Column]:
    return lambda x, y: F.when(is_zero(y), x).otherwise(zero)


def boolean() -> Semiring:
    f = F.lit(False)
    return Semiring("boolean", f, F.lit(True), lambda x, y: x | y, lambda x, y: x & y, lambda x, y: x & ~y, F.bool_or, lambda x: ~x, lambda s: F.lit(True), lambda x: x)


def bag() -> Semiring:
    zero, empty = F.lit(0).cast("long"), lambda x: x == 0
    return Semiring("bag", zero, F.lit(1).cast("long"), lambda x, y: x + y, lambda x, y: x * y, _guarded(empty, zero), F.sum, empty, lambda s: F.lit(1).cast("long"), lambda x: F.when(x == 0, zero).otherwise(1))


def _float(name: str, zero: float, one: float, plus, times, total) -> Semiring:
    z, empty = F.lit(zero), lambda x: x == zero
    return Semiring(name, z, F.lit(one), plus, times, _guarded(empty, z), total, empty, lambda s: F.lit(one))


def cost() -> Semiring:
    return _float("cost", float("inf"), 0.0, F.least, lambda x, y: x + y, F.min)


def trust() -> Semiring:
    return _float("trust", 0.0, 1.0, F.greatest, lambda x, y: x * y, F.max)


def confidence() -> Semiring:
    return _float("confidence", 0.0, 1.0, F.greatest, F.least, F.max)


def how() -> Semiring:
    return Semiring("how", poly.constant("0"), poly.constant("1"), poly.plus, poly.times, poly.minus, poly.plus_agg, lambda x: (x["kind"] == "a") & (F.get(x["parts"], F.lit(0)) == "0"), poly.atom, poly.delta)


def how_text() -> Semiring:
    """For one last product or difference: takes polynomials ``with_texts`` and gives texts, which nothing more is made of."""
    k = how()
    return Semiring("how text", F.lit("0"), k.one, k.plus, poly.product_text, poly.difference_text, poly.operand_agg, k.is_zero, k.of_source, k.delta)


def lineage(include_negative: bool = False) -> Semiring:
    """Sets of sources; null is zero. A difference keeps the left sources, with ``include_negative`` the right ones too."""
    none = F.lit(None).cast("array<string>")
    both = lambda x, y: F.array_sort(F.array_union(x, y))
    plus = lambda x, y: F.coalesce(both(x, y), x, y)
    minus = (lambda x, y: F.when(x.isNotNull(), plus(x, y))) if include_negative else (lambda x, y: x)
    return Semiring("lineage", none, F.array().cast("array<string>"), plus, both, minus, lambda x: F.when(F.count(x) > 0, F.array_sort(F.array_distinct(F.flatten(F.collect_list(x))))), lambda x: x.isNull(), lambda s: F.array(s))


def why() -> Semiring:
    """Sets of sets of sources; differences keep the left side."""
    empty = F.array().cast("array<array<string>>")
    plus = lambda x, y: F.array_sort(F.array_union(x, y))
    times = lambda x, y: F.array_sort(F.array_distinct(F.flatten(F.transform(x, lambda a: F.transform(y, lambda b: F.array_sort(F.array_union(a, b)))))))
    return Semiring("why", empty, F.array(F.array().cast("array<string>")), plus, times, lambda x, y: x, lambda x: F.array_sort(F.array_distinct(F.flatten(F.collect_list(x)))), lambda x: F.size(x) == 0, lambda s: F.array(F.array(s)))


ALL: dict[str, Callable[[], Semiring]] = {"boolean": boolean, "bag": bag, "cost": cost, "trust": trust, "confidence": confidence, "how": how, "lineage": lineage, "why": why}


@dataclass(frozen=True)
class PyRing:
    zero: object
    one: object
    plus: Callable
    times: Callable

    def minus(self, x, y):
        return x if y == self.zero else self.zero

    def delta(self, x):
        return self.zero if x == self.zero else self.one if isinstance(x, int) and not isinstance(x, bool) else x


PYTHON = {
    "boolean": PyRing(False, True, lambda x, y: bool(x or y), lambda x, y: bool(x and y)),
    "bag": PyRing(0, 1, lambda x, y: x + y, lambda x, y: x * y),
    "cost": PyRing(float("inf"), 0.0, min, lambda x, y: x + y),
    "trust": PyRing(0.0, 1.0, max, lambda x, y: x * y),
    "confidence": PyRing(0.0, 1.0, max, min),
}


def broken_axioms(k: PyRing, samples: Iterable, minus: Callable | None = None) -> list[tuple[str, tuple]]:
    """Violations of the axioms of difference among the samples (none for a fit semiring)."""
    sub, values, out = minus or k.minus, list(samples), []
    for x, y, z in itertools.product(values, repeat=3):
        checks = {
            "x-x=0": sub(x, x) == k.zero,
            "x-(y+z)=(x-y)-z": sub(x, k.plus(y, z)) == sub(sub(x, y), z),
            "x(y-z)=xy-z": k.times(x, sub(y, z)) == sub(k.times(x, y), z),
            "(x-(x-y))+(x-y)=x": k.plus(sub(x, sub(x, y)), sub(x, y)) == x,
        }
        out += [(name, (x, y, z)) for name, good in checks.items() if not good]
    return out
