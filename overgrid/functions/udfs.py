"""User-defined functions, for contrast with the built-in expressions, and table functions for SQL."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.relation import skyline_size


@F.udf(T.BooleanType())
def dominates_row(a1, a2, b1, b2):
    return a1 <= b1 and a2 <= b2


@F.pandas_udf(T.BooleanType())
def dominates_batch(a1: pd.Series, a2: pd.Series, b1: pd.Series, b2: pd.Series) -> pd.Series:
    return (a1 <= b1) & (a2 <= b2)


@F.pandas_udf(T.LongType())
def skyline_agg(a: pd.Series, b: pd.Series) -> int:
    """Size of the skyline of a group's points."""
    return int(skyline_size(pd.DataFrame({"a": a, "b": b})))


def arrow_dominates():
    import pyarrow.compute as pc

    @F.arrow_udf(T.BooleanType())
    def dominates_arrow(a1, a2, b1, b2):
        return pc.and_(pc.less_equal(a1, b1), pc.less_equal(a2, b2))

    return dominates_arrow


class PlaneCells:
    """Cells d1, d2 of a two-dimensional plane: SELECT * FROM plane_cells(w1, w2, rhs, card1, card2)."""

    def eval(self, w1: int, w2: int, rhs: int, card1: int, card2: int):
        for d1 in range(1, card1 + 1):
            rest = rhs - w1 * d1
            if rest > 0 and rest % w2 == 0 and rest // w2 <= card2:
                yield d1, rest // w2


class Subspaces:
    """mask and size of every non-empty subset of n dimensions: SELECT * FROM subspaces(n)."""

    def eval(self, n: int):
        for mask in range(1, 1 << n):
            yield mask, mask.bit_count()


def register(spark: SparkSession) -> None:
    """The table functions, and SQL functions for cell numbers and padding, for this session."""
    spark.udtf.register("plane_cells", F.udtf(PlaneCells, returnType="d1: int, d2: int"))
    spark.udtf.register("subspaces", F.udtf(Subspaces, returnType="mask: int, size: int"))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cell_number(d ARRAY<INT>, cards ARRAY<INT>) RETURNS BIGINT RETURN "
              "aggregate(zip_with(d, cards, (x, c) -> struct(x, c)), 0L, (a, p) -> a * p.c + p.x - 1)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION pad_point(d ARRAY<INT>, mask INT, fill ARRAY<INT>) RETURNS ARRAY<INT> RETURN "
              "transform(d, (x, i) -> IF((shiftright(mask, i) & 1) = 1, x, element_at(fill, i + 1)))")
