"""Column expressions for dominance between points, cells and boxes."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


def every(conditions) -> Column:
    return reduce(lambda a, b: a & b, conditions, F.lit(True))


def some(conditions) -> Column:
    return reduce(lambda a, b: a | b, conditions, F.lit(False))


def _pairs(a, b, dims):
    """Columns of both sides; a side is an alias or an array column."""
    side = lambda s, d, i: F.col(f"{s}.{d}") if isinstance(s, str) else F.element_at(s, i + 1)
    return [(side(a, d, i), side(b, d, i)) for i, d in enumerate(dims)]


def dominates(a, b, dims, strict: bool = False) -> Column:
    """``a`` is at least as good as ``b`` everywhere (smaller is better); strictly, and better somewhere."""
    pairs = _pairs(a, b, dims)
    weak = every(x <= y for x, y in pairs)
    return weak & some(x < y for x, y in pairs) if strict else weak


def compare(a: Column, b: Column) -> Column:
    """-1 if ``a`` is better, 0 if equal, 1 if worse."""
    return F.signum(a.cast("double") - b.cast("double")).cast("int")


def equal(a, b, dims) -> Column:
    return every(x == y for x, y in _pairs(a, b, dims))


def contains(point: str, box: str, n: int) -> Column:
    """The box with corners u and l holds the point d."""
    return every((F.col(f"{box}.u{i}") <= F.col(f"{point}.d{i}")) & (F.col(f"{point}.d{i}") <= F.col(f"{box}.l{i}")) for i in range(1, n + 1))


def weighted(weights: list[int] | Column, cols: list) -> Column:
    """The sum of weight times coordinate; weights may be an array column."""
    cols = [F.col(c) if isinstance(c, str) else c for c in cols]
    w = [F.element_at(weights, i + 1) if isinstance(weights, Column) else F.lit(weights[i]) for i in range(len(cols))]
    return reduce(lambda a, b: a + b, [(x * c).cast("long") for x, c in zip(w, cols, strict=True)])


def lub(a: list[Column], b: list[Column]) -> list[Column]:
    """The nearest point that is at least as good as both."""
    return [F.least(x, y) for x, y in zip(a, b, strict=True)]


def glb(a: list[Column], b: list[Column]) -> list[Column]:
    """The nearest point that both are at least as good as."""
    return [F.greatest(x, y) for x, y in zip(a, b, strict=True)]


def bit_set(mask: Column, i: int) -> Column:
    return F.shiftright(mask, i).bitwiseAND(F.lit(1)) == 1
