"""Commutative groups whose elements can be synchronised by differences."""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass

from pyspark.sql import Column, functions as F


@dataclass(frozen=True)
class Group:
    """``plus`` and ``minus`` combine two columns, ``total`` aggregates one, ``zero`` is the neutral element."""

    name: str
    plus: Callable[[Column, Column], Column]
    minus: Callable[[Column, Column], Column]
    total: Callable[[Column], Column]
    zero: Callable[[], Column]


def additive() -> Group:
    return Group("additive", lambda a, b: a + b, lambda a, b: a - b, F.sum, lambda: F.lit(0.0))


def counting() -> Group:
    return Group("counting", lambda a, b: a + b, lambda a, b: a - b, F.sum, lambda: F.lit(0).cast("long"))


def multiplicative() -> Group:
    """Positive reals; the difference is a ratio and the aggregate a product."""
    return Group("multiplicative", lambda a, b: a * b, lambda a, b: a / b, F.product, lambda: F.lit(1.0))


def vector(width: int) -> Group:
    """Fixed-width arrays: vectors, count rows, or sufficient statistics laid out flat."""
    total = lambda c: F.array(*[F.sum(F.get(c, F.lit(i))) for i in range(width)])
    return Group(f"vector{width}", lambda a, b: F.zip_with(a, b, lambda x, y: x + y), lambda a, b: F.zip_with(a, b, lambda x, y: x - y), total, lambda: F.array_repeat(F.lit(0.0), width))


def statistics(width: int) -> Group:
    """(n, sums, sums of squares) of points with ``width`` coordinates as one flat vector."""
    return vector(1 + 2 * width)


def sparse_diff(cur: Column, base: Column) -> Column:
    """Changed coordinates of two maps, as a map of differences."""
    return F.map_filter(F.map_zip_with(cur, base, lambda k, a, b: F.coalesce(a, F.lit(0)) - F.coalesce(b, F.lit(0))), lambda k, v: v != 0)


def check_group(plus: Callable, inverse: Callable, zero, samples: Iterable, close: Callable = lambda a, b: a == b) -> bool:
    """Whether an operation is a commutative group on the samples; max, min and averages are not."""
    items = list(samples)
    for a in items:
        if not close(plus(a, zero), a):
            return False
        try:
            if not close(plus(a, inverse(a)), zero):
                return False
        except (TypeError, ZeroDivisionError, ValueError):
            return False
        for b in items:
            if not close(plus(a, b), plus(b, a)):
                return False
            for c in items:
                if not close(plus(plus(a, b), c), plus(a, plus(b, c))):
                    return False
    return True
