"""Checks that return failing rows; empty means passed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.classes import expand
from ..space import Space


def same(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that only one side has, counted."""
    cols = sorted(a.columns)
    return a.select(*cols).exceptAll(b.select(*cols)).unionByName(b.select(*cols).exceptAll(a.select(*cols)))


def invariants(cube: DataFrame, classes: DataFrame, space: Space) -> DataFrame:
    """Cells that no class or two classes hold, or with another count than their class."""
    cells = expand(classes, space).groupBy("cell_id").agg(F.count("*").alias("times"), F.first("dn").alias("dn_class"))
    met = cube.join(cells, "cell_id", "full")
    return met.where("times IS NULL OR times != 1 OR dn IS NULL OR dn != dn_class")
