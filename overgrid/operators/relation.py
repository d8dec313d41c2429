"""Dominance between objects: counts, kinds of customers, skylines, covers, what-if."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.dominance import compare, every, some
from ..plans.stages import ship
from .theta import counted, pairs


def forward(points: DataFrame, objects: DataFrame, dims: list[str], key: str = "qid", strict: bool = False, weight: str | None = None) -> DataFrame:
    """Per point, how many objects it is at least as good as. Objects may be cells with a ``weight`` column."""
    return counted(points, objects, dims, "forward", strict, F.col(weight) if weight else None).select(key, "n")


def backward(points: DataFrame, objects: DataFrame, dims: list[str], key: str = "qid", strict: bool = False, weight: str | None = None) -> DataFrame:
    """Per point, how many objects are at least as good as it."""
    return counted(points, objects, dims, "backward", strict, F.col(weight) if weight else None).select(key, "n")


def members(points: DataFrame, objects: DataFrame, dims: list[str], strict: bool = False) -> DataFrame:
    """The pairs themselves: point columns as p_*, object columns as c_*."""
    p = points.select(*[F.col(c).alias(f"p_{c}") for c in points.columns])
    c = objects.select(*[F.col(x).alias(f"c_{x}") for x in objects.columns])
    weak = every(F.col(f"p_{d}") <= F.col(f"c_{d}") for d in dims)
    return pairs(p, c, dims, weak & some(F.col(f"p_{d}") < F.col(f"c_{d}") for d in dims) if strict else weak)


def customer_kinds(products: DataFrame, wishes: DataFrame, dims: list[str], key: str = "qid", weight: str | None = None) -> DataFrame:
    """Per product: wishes it is strictly better than (dominated), that are strictly better than it
    (dominating), equal ones and incomparable ones; they add up to all wishes. Both strict counts are taken by
    aggregation; the equal ones are what the weak count has beyond the strict one."""
    w = F.col(weight) if weight else None
    total = wishes.agg(F.sum(w if weight else F.lit(1)).alias("t"))
    out = products.select(key, *dims)
    for side, strict, name in (("forward", False, "__weak"), ("forward", True, "dominated"), ("backward", True, "dominating")):
        out = counted(out, wishes, dims, side, strict, w, name)
    same = F.col("__weak") - F.col("dominated")
    rest = F.coalesce(total.scalar(), F.lit(0)) - F.col("dominated") - F.col("dominating") - same
    return out.select(key, "dominated", "dominating", same.alias("same"), rest.cast("long").alias("incomparable"))


def compared(pairs_: DataFrame, dims: list[str], a: str, b: str) -> DataFrame:
    """``pairs_`` with cmp_<dim> (-1 where ``a`` is better, 0, 1) and verdict: a, b, same or incomparable."""
    out = pairs_.withColumns({f"cmp_{d}": compare(F.col(f"{a}_{d}"), F.col(f"{b}_{d}")) for d in dims})
    low, high = F.least(*[f"cmp_{d}" for d in dims], F.lit(0)), F.greatest(*[f"cmp_{d}" for d in dims], F.lit(0))
    verdict = F.when((low == 0) & (high == 0), "same").when(high <= 0, a).when(low >= 0, b).otherwise("incomparable")
    return out.withColumn("verdict", verdict)


def skyline(df: DataFrame, dims: list[str]) -> DataFrame:
    """Rows that no row is strictly better than. Rows are reduced to distinct points first, then each task's
    points to its local skyline, which is what the final count of better points sees."""
    best = local_skyline(df.select(*dims).na.drop().distinct(), dims)
    kept = counted(best, best, dims, "backward", strict=True).where("n = 0")
    return df.join(kept.select(*dims), dims, "left_semi")


def local_skyline(points: DataFrame, dims: list[str], most: int = 4_096) -> DataFrame:
    """Per task, the points that no point of the same task is strictly better than. A window of at most ``most``
    candidates is held; points beyond it pass on, so memory is bounded and no skyline point is lost."""
    ship(points.sparkSession)

    def run(batches):
        kept = np.zeros((0, len(dims)))
        for batch in batches:
            rows = batch[dims].to_numpy(float)
            order = np.argsort(rows.sum(1), kind="stable")
            alive = np.ones(len(rows), bool)
            for i in order:
                row = rows[i]
                if len(kept) and ((kept <= row).all(1) & (kept < row).any(1)).any():
                    alive[i] = False
                elif len(kept) < most:
                    kept = np.vstack([kept[~((row <= kept).all(1) & (row < kept).any(1))], row])
            yield batch[alive]

    return points.mapInPandas(run, points.schema)


def skyline_size(values: pd.DataFrame) -> int:
    rows = np.unique(values.to_numpy(float), axis=0)
    return sum(not ((rows <= r).all(1) & (rows < r).any(1)).any() for r in rows)


def what_if(points: DataFrame, changes: dict[str, int], objects: DataFrame, dims: list[str], key: str = "qid", weight: str | None = None) -> DataFrame:
    """Both counts of each point before and after adding ``changes`` to its dimensions (never below 1)."""
    w = F.col(weight) if weight else None
    cols = {"old": {d: d for d in dims}, "new": {d: f"__new_{d}" if d in changes else d for d in dims}}
    out = points.select(key, *dims, *[F.greatest(F.lit(1), F.col(d) + by).cast("int").alias(f"__new_{d}") for d, by in changes.items()])
    for which, names in cols.items():
        there = objects.withColumnsRenamed({d: x for d, x in names.items()})
        for side, short in (("forward", "fwd"), ("backward", "bwd")):
            out = counted(out, there, list(names.values()), side, weight=w, name=f"{short}_{which}")
    return out.select(key, "fwd_old", "bwd_old", "fwd_new", "bwd_new")


def covered_by(group: DataFrame, objects: DataFrame, dims: list[str], strict: bool = False) -> DataFrame:
    """Objects that some member of the group is at least as good as."""
    return counted(objects, group, dims, "backward", strict, name="__covers").where("__covers > 0").drop("__covers")


def bounds_of(df: DataFrame, dims: list[str], by: list[str]) -> DataFrame:
    """Lattice bounds of each group of cells: least (lub) and greatest (glb) coordinates."""
    return df.groupBy(*by).agg(*[F.min(d).alias(f"lub_{d}") for d in dims], *[F.max(d).alias(f"glb_{d}") for d in dims])
