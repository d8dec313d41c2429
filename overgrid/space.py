"""The declared grid: dimensions with order, direction and binning, and cell numbers in mixed radix."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


#: Different values of a dimension whose ranks are kept as breaks in the space.
MOST_RANKS = 10_000


@dataclass(frozen=True)
class Dimension:
    """One ordered attribute mapped to 1..card, 1 best.

    binning: ``width`` (equal integer widths between lo and hi), ``identity`` (value - lo + 1), ``breaks``
    (1 + how many of the sorted breaks are below the value; ranks and quantiles are given this way).
    direction ``max`` mirrors the bins, so that larger values are better.
    """

    name: str
    lo: int = 0
    hi: int = 0
    card: int = 1
    direction: str = "min"
    binning: str = "width"
    breaks: tuple = field(default=())

    def bin(self) -> Column:
        v = F.col(self.name)
        if self.binning == "identity":
            raw = v - F.lit(self.lo) + 1
        elif self.binning == "breaks":
            marks = F.array(*[F.lit(b) for b in self.breaks]) if self.breaks else F.array().cast("array<bigint>")
            raw = F.size(F.filter(marks, lambda b: b < v)) + 1
        else:
            raw = F.expr(f"1 + ((CAST(`{self.name}` AS BIGINT) - {self.lo}L) * {self.card}L) div {self.hi - self.lo + 1}L")
        kept = F.when(v.isNotNull(), F.greatest(F.lit(1), F.least(F.lit(self.card), raw))).cast("int")
        return F.lit(self.card + 1).cast("int") - kept if self.direction == "max" else kept


class Space:
    """Dimensions in order, the first most significant. Cells are (d1..dN) or one long ``cell_id`` from 0."""

    def __init__(self, dims: list[Dimension], nulls: str = "drop"):
        if not dims:
            raise ValueError("a space needs a dimension")
        if nulls not in ("drop", "worst", "error"):
            raise ValueError(f"nulls must be drop, worst or error, not {nulls}")
        self.dims, self.nulls = list(dims), nulls
        self.cards = [d.card for d in dims]
        self.n = len(dims)
        self.size = 1
        for c in self.cards:
            self.size *= c
        if self.size >= 1 << 63:
            raise ValueError("cell numbers would not fit in 64 bits; use fewer or coarser dimensions")
        self.cols = [f"d{i + 1}" for i in range(self.n)]

    @classmethod
    def of(cls, cards: list[int]) -> Space:
        """A space whose objects already carry d1..dN."""
        return cls([Dimension(f"d{i + 1}", 1, c, c, binning="identity") for i, c in enumerate(cards)])

    @classmethod
    def fit(cls, df: DataFrame, names: list[str], card: int | list[int], binning: str = "width", directions: dict | None = None, nulls: str = "drop") -> Space:
        """Bounds, ranks or quantiles from the data, in one aggregation."""
        cards = [card] * len(names) if isinstance(card, int) else list(card)
        way = directions or {}
        if binning == "rank":
            if max(df.agg(*[F.approx_count_distinct(n).alias(n) for n in names]).first()) > MOST_RANKS:
                raise ValueError(f"over {MOST_RANKS} different values; rank them with points.ranked and bin the ranks")
            got = df.agg(*[F.sort_array(F.collect_set(n)).alias(n) for n in names]).first()
            made = [Dimension(n, 0, 0, len(got[n]) or 1, way.get(n, "min"), "breaks", tuple(got[n][:-1])) for n in names]
        elif binning == "quantile":
            shares = lambda c: [i / c for i in range(1, c)] or [0.5]
            got = df.agg(*[F.percentile_approx(n, shares(c), 1_000_000).alias(n) for n, c in zip(names, cards, strict=True)]).first()
            made = []
            for n, c in zip(names, cards, strict=True):
                marks = tuple(sorted(set(got[n] or ()))) if c > 1 else ()
                made.append(Dimension(n, 0, 0, len(marks) + 1, way.get(n, "min"), "breaks", marks))
        else:
            row = df.agg(*[f(n).cast("long").alias(f"{a}{n}") for n in names for a, f in (("lo", F.min), ("hi", F.max))]).first()
            made = []
            for n, c in zip(names, cards, strict=True):
                lo, hi = row[f"lo{n}"] or 0, row[f"hi{n}"] or 0
                made.append(Dimension(n, lo, hi, hi - lo + 1 if binning == "identity" else c, way.get(n, "min"), binning))
        return cls(made, nulls)

    def stride(self, i: int) -> int:
        out = 1
        for c in self.cards[i + 1 :]:
            out *= c
        return out

    def encode(self, cols: list | None = None) -> Column:
        cols = [F.col(c) if isinstance(c, str) else c for c in (cols or self.cols)]
        out = F.lit(0).cast("long")
        for i, c in enumerate(cols):
            out = out + (c.cast("long") - 1) * self.stride(i)
        return out

    def decode(self, cell_id: str = "cell_id") -> list[Column]:
        """d1..dN of a column of cell numbers, in exact integer arithmetic."""
        return [F.expr(f"CAST(`{cell_id}` div {self.stride(i)}L % {c}L + 1 AS INT)").alias(f"d{i + 1}") for i, c in enumerate(self.cards)]

    def subspace(self, keep: list[int]) -> Space:
        return Space.of([self.cards[i] for i in keep])
