"""Dominance cubes: for every cell, how many objects it is at least as good as (forward), or that are at
least as good as it (backward). All builders return the same rows: d1..dN, cell_id, num, dn."""

from __future__ import annotations

import itertools
from functools import partial

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.dominance import every
from ..plans.stages import cut, ship, small
from ..space import Space
from .points import grid

#: Cells in a block of a one-dimensional running sum; no window ever spans an unpartitioned table.
BLOCK = 4_096
#: Values that a task of the blocked builder's second half holds.
STRETCH = 500_000


def _running(df: DataFrame, value: str, out: str, others: list[str], dim: str, side: str) -> DataFrame:
    """``out``: the sum of ``value`` over cells at or beyond this one along ``dim``, all other coordinates equal."""
    down = side == "forward"
    order = F.col(dim).desc() if down else F.col(dim)
    if others:
        frame = Window.partitionBy(*others).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
        return df.withColumn(out, F.sum(value).over(frame))
    df = df.withColumn("__block", F.expr(f"{dim} div {BLOCK}"))
    totals = df.groupBy("__block").agg(F.sum(value).alias("__t")).withColumnRenamed("__block", "__other")
    beyond = F.col("__other") > F.col("__block") if down else F.col("__other") < F.col("__block")
    before = df.select("__block").distinct().join(small(totals), beyond).groupBy("__block").agg(F.sum("__t").alias("__before"))
    frame = Window.partitionBy("__block").orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    df = df.join(small(before), "__block", "left")
    return df.withColumn(out, F.sum(value).over(frame) + F.coalesce("__before", F.lit(0))).drop("__block", "__before")


def on_grid(counts: DataFrame, space: Space) -> DataFrame:
    """Every cell with its count of objects, 0 where none is."""
    cells = grid(counts.sparkSession, space)
    return cells.join(counts.select("cell_id", "num"), "cell_id", "left").withColumn("num", F.coalesce("num", F.lit(0)).cast("long"))


def full_passes(cells: DataFrame, space: Space, side: str = "forward", keep_partials: bool = False) -> DataFrame:
    """One running sum for each dimension from last to first over the dense grid; dn_k is the count in
    dimensions k..N among objects that agree with the cell before k."""
    value = "num"
    for i in reversed(range(space.n)):
        others = [c for j, c in enumerate(space.cols) if j != i]
        cells = _running(cells, value, f"dn_{i + 1}", others, space.cols[i], side)
        value = f"dn_{i + 1}"
    partials = [f"dn_{i + 1}" for i in range(space.n)] if keep_partials else []
    return cells.select(*space.cols, "cell_id", "num", F.col("dn_1").alias("dn"), *partials)


def pruned_passes(counts: DataFrame, space: Space, side: str = "forward") -> DataFrame:
    """The same, but pass k is made only for cells whose first k - 1 coordinates some object has; for all other
    prefixes that partial count is zero. Only the first pass covers the whole grid."""
    counts = cut(counts.select(*space.cols, "num"))
    below, value = counts.withColumnRenamed("num", "dn_last"), "dn_last"
    for k in range(space.n, 0, -1):
        prefix, rest = space.cols[: k - 1], space.cols[k - 1 :]
        rows = counts.select(*prefix).distinct() if prefix else counts.sparkSession.range(1).select()
        for c, card in zip(rest, space.cards[k - 1 :], strict=True):
            rows = rows.withColumn(c, F.explode(F.sequence(F.lit(1), F.lit(card))))
        rows = rows.join(below, space.cols, "left").withColumn(value, F.coalesce(value, F.lit(0)))
        others = [c for c in space.cols if c != space.cols[k - 1]]
        below = _running(rows, value, f"dn_{k}", others, space.cols[k - 1], side).select(*space.cols, f"dn_{k}")
        value = f"dn_{k}"
    out = below.join(counts, space.cols, "left").withColumn("cell_id", space.encode())
    return out.select(*space.cols, "cell_id", F.coalesce("num", F.lit(0)).cast("long").alias("num"), F.col("dn_1").cast("long").alias("dn"))


def compressed(counts: DataFrame, space: Space, side: str = "forward", expand: bool = True) -> DataFrame:
    """The full builder on the coordinates that occur. Any other cell has the count of the next occurring
    coordinate at or above it in each dimension (below it on the backward side), or none beyond the last."""
    spark = counts.sparkSession
    counts = cut(counts.select(*space.cols, "num"))
    used = [sorted(r[0] for r in counts.select(c).distinct().collect()) for c in space.cols]  # at most card each
    if not all(used):
        return full_passes(on_grid(counts.withColumn("cell_id", space.encode()), space), space, side)
    inner = Space.of([len(u) for u in used])
    ranked = counts
    for c, u in zip(space.cols, used, strict=True):
        ranked = ranked.withColumn(c, F.array_position(F.array(*[F.lit(x) for x in u]), F.col(c)).cast("int"))
    small_cube = full_passes(on_grid(ranked.withColumn("cell_id", inner.encode()), inner), inner, side)
    if not expand:
        for c, u in zip(space.cols, used, strict=True):
            small_cube = small_cube.withColumn(c, F.element_at(F.array(*[F.lit(x) for x in u]), F.col(c)))
        return small_cube.withColumn("cell_id", space.encode()).select(*space.cols, "cell_id", "num", "dn")
    cells = grid(spark, space)
    for i, (c, u) in enumerate(zip(space.cols, used, strict=True)):
        values = np.array(u)
        if side == "forward":
            to = [int(np.searchsorted(values, x)) + 1 for x in range(1, space.cards[i] + 1)]
            to = [t if t <= len(u) else None for t in to]
        else:
            to = [int(np.searchsorted(values, x, side="right")) or None for x in range(1, space.cards[i] + 1)]
        cells = cells.withColumn(f"r{i + 1}", F.element_at(F.array(*[F.lit(t).cast("int") for t in to]), F.col(c)))
    inner_cols = small_cube.select(*[F.col(c).alias(f"r{i + 1}") for i, c in enumerate(space.cols)], "dn")
    out = cells.join(inner_cols, [f"r{i + 1}" for i in range(space.n)], "left").join(counts, space.cols, "left")
    return out.select(*space.cols, "cell_id", F.coalesce("num", F.lit(0)).cast("long").alias("num"), F.coalesce("dn", F.lit(0)).cast("long").alias("dn"))


def blocked(counts: DataFrame, space: Space, side: str = "forward", lead: int | None = None, prune: bool = True) -> DataFrame:
    """Two exchanges whatever the dimensions. First the cells of each prefix (the ``lead`` first coordinates) meet in
    one task, which sums all trailing dimensions in one array, the prefix's block; then the same stretch of all
    blocks meets and is summed along the leading dimensions in place. A block has as many values as its dimensions
    have cells, a stretch as many places as keep all prefixes together near STRETCH values.

    With ``prune`` only prefixes that some object has make a block, and within it only rows that hold something are
    summed; without it every prefix makes one, as if the cube were dense."""
    if space.n == 1:
        return full_passes(on_grid(counts, space), space, side)
    spark = counts.sparkSession
    ship(spark)
    lead = lead or max(1, space.n // 2)
    flip = slice(None, None, -1) if side == "forward" else slice(None)
    front, back = space.cards[:lead], space.cards[lead:]
    heads, tails = int(np.prod(front)), int(np.prod(back))
    places = max(1, min(tails, STRETCH // heads))
    stretches = -(-tails // places)
    cols = space.cols

    def along(block: np.ndarray, axis: int) -> np.ndarray:
        index = tuple(flip if a == axis else slice(None) for a in range(block.ndim))
        return np.cumsum(block[index], axis=axis)[index]

    def summed(at: np.ndarray, num: np.ndarray) -> np.ndarray:
        """The block of one prefix. Last dimension first; pruned, only the rows that objects are in."""
        block = np.bincount(at, weights=None if (num == 1).all() else num, minlength=tails).astype(np.int64).reshape(back)
        for axis in reversed(range(len(back))):
            if prune and axis:
                lines = block.reshape(int(np.prod(back[:axis])), -1)
                some = np.flatnonzero(lines.any(1))
                lines[some] = along(lines[some].reshape(len(some), *back[axis:]), 1).reshape(len(some), -1)
            else:
                block = along(block, axis)
        return block.ravel()

    def blocks(group: pd.DataFrame) -> pd.DataFrame:
        block = summed(group["tail"].to_numpy(), group["num"].to_numpy())
        parts = [block[k * places : (k + 1) * places].tobytes() for k in range(stretches)]
        return pd.DataFrame({"stretch": np.arange(stretches), "head": group["head"].iloc[0], "tail": -1, "num": 0, "sums": parts})

    def stretch(group: pd.DataFrame) -> pd.DataFrame:
        k = int(group["stretch"].iloc[0])
        begin, size = k * places, min(places, tails - k * places)
        both = np.zeros((heads, size), np.int64)
        made = (group["tail"] < 0).to_numpy() & group["sums"].notna().to_numpy()
        for head, raw in zip(group["head"][made], group["sums"][made], strict=True):
            both[head] = np.frombuffer(raw, np.int64)
        both = both.reshape(*front, size)
        for axis in range(lead):
            both = along(both, axis)
        num = np.zeros(heads * size, np.int64)
        own = group[(group["tail"] >= 0).to_numpy()]
        num[own["head"].to_numpy() * size + own["tail"].to_numpy() - begin] = own["num"].to_numpy()
        h, t = np.divmod(np.arange(heads * size), size)
        spots = [*np.unravel_index(h, front), *np.unravel_index(t + begin, back)]
        out = {c: x.astype(np.int32) + np.int32(1) for c, x in zip(cols, spots, strict=True)}
        return pd.DataFrame({**out, "cell_id": h * tails + t + begin, "num": num, "dn": both.ravel()})

    rows = counts.select(F.expr(f"cell_id div {tails}L").alias("head"), F.expr(f"cell_id % {tails}L").alias("tail"), "num")
    asked = rows if prune else rows.unionByName(spark.range(heads).select(F.col("id").alias("head"), F.lit(0).cast("long").alias("tail"), F.lit(0).cast("long").alias("num")))
    schema = "stretch long, head long, tail long, num long, sums binary"
    first = asked.groupBy("head").applyInPandas(blocks, schema)
    own = rows.select(F.expr(f"tail div {places}").alias("stretch"), "head", "tail", "num", F.lit(None).cast("binary").alias("sums"))
    every_ = spark.range(stretches).select(F.col("id").alias("stretch"), *[F.lit(x).cast(t).alias(c) for c, x, t in (("head", 0, "long"), ("tail", -1, "long"), ("num", 0, "long"), ("sums", None, "binary"))])
    out = ", ".join(f"{c} int" for c in cols) + ", cell_id long, num long, dn long"
    return first.unionByName(own).unionByName(every_).groupBy("stretch").applyInPandas(stretch, out)


def iceberg(counts: DataFrame, space: Space, min_count: int, side: str = "forward") -> DataFrame:
    """Cells with a count of at least ``min_count``. Counts fall along every dimension, so a cell can only be among
    them where each single-dimension count is; the passes run on that corner, objects beyond it moved to its rim."""
    counts = cut(counts)
    low, high = [], []
    for c, card in zip(space.cols, space.cards, strict=True):
        one = {r[0]: r[1] for r in counts.groupBy(c).agg(F.sum("num")).collect()}  # at most card rows
        steps = range(card, 0, -1) if side == "forward" else range(1, card + 1)
        total, first = 0, None
        for x in steps:
            total += one.get(x, 0)
            if total >= min_count and first is None:
                first = x
        if first is None:
            return grid(counts.sparkSession, space).limit(0).select(*space.cols, "cell_id", F.lit(0).cast("long").alias("num"), F.lit(0).cast("long").alias("dn"))
        low.append(1 if side == "forward" else first)
        high.append(first if side == "forward" else card)
    inner = Space.of([h - lo + 1 for lo, h in zip(low, high, strict=True)])
    moved = counts
    for c, lo, h in zip(space.cols, low, high, strict=True):
        moved = moved.withColumn(c, (F.greatest(F.lit(lo), F.least(F.lit(h), F.col(c))) - lo + 1).cast("int"))
    moved = moved.groupBy(*space.cols).agg(F.sum("num").alias("num")).withColumn("cell_id", inner.encode())
    cube = full_passes(on_grid(moved, inner), inner, side).where(F.col("dn") >= min_count)
    for c, lo in zip(space.cols, low, strict=True):
        cube = cube.withColumn(c, (F.col(c) + (lo - 1)).cast("int"))
    out = cube.select(*space.cols, space.encode().alias("cell_id"), "dn").join(counts.select("cell_id", "num"), "cell_id", "left")
    return out.select(*space.cols, "cell_id", F.coalesce("num", F.lit(0)).cast("long").alias("num"), "dn")


def build(counts: DataFrame, space: Space, side: str = "forward", builder: str = "full", keep_partials: bool = False, min_count: int | None = None) -> DataFrame:
    """The cube from occupied cells ``d1..dN, cell_id, num`` (num may be a sum of weights)."""
    if side not in ("forward", "backward"):
        raise ValueError(f"no side {side}")
    if min_count is not None:
        return iceberg(counts, space, min_count, side)
    if builder == "full":
        return full_passes(on_grid(counts, space), space, side, keep_partials)
    if keep_partials:
        raise ValueError("only the full builder keeps partial counts")
    makers = {"pruned": blocked, "blocked": partial(blocked, prune=False), "pruned_passes": pruned_passes, "compressed": compressed}
    return makers[builder](counts, space, side)


def merge(cube: DataFrame, delta: DataFrame, space: Space) -> DataFrame:
    """The cube of both sets of objects: counts are additive."""
    both = cube.select(*space.cols, "cell_id", "num", "dn").unionByName(delta.select(*space.cols, "cell_id", "num", "dn"))
    return both.groupBy(*space.cols, "cell_id").agg(F.sum("num").alias("num"), F.sum("dn").alias("dn"))


def enumeration(spark: SparkSession, space: Space) -> DataFrame:
    """The tree in which cells are visited: the parent takes one from the last coordinate above 1 (the root has
    none), and the deepest cells come first."""
    cells = grid(spark, space)
    parent = F.lit(None).cast("long")
    for i in range(space.n):
        parent = F.when(F.col(space.cols[i]) > 1, F.col("cell_id") - space.stride(i)).otherwise(parent)
    return cells.select(*space.cols, "cell_id", parent.alias("parent_id"), (space.size - F.col("cell_id")).alias("visit"))


def child_identity(cube: DataFrame, space: Space) -> DataFrame:
    """Cells of a cube with partials where the count is not num plus each child's count in the dimensions from
    the child's own on (no row if all is well)."""
    out = cube.select("cell_id", "num", "dn", *space.cols)
    for i in range(space.n):
        child = cube.select((F.col("cell_id") - space.stride(i)).alias("cell_id"), F.col(space.cols[i]).alias("__c"), F.col(f"dn_{i + 1}").alias(f"c{i + 1}"))
        out = out.join(child.where("__c > 1").drop("__c"), "cell_id", "left")
    total = F.col("num")
    for i in range(space.n):
        total = total + F.coalesce(f"c{i + 1}", F.lit(0))
    return out.withColumn("expected", total).where("dn != expected")


def bottom_up_groupby(objects: DataFrame, dims: list[str]) -> DataFrame:
    """The plain group-by cube: a count for every subset of the dimensions."""
    return objects.cube(*dims).agg(F.count("*").alias("num"), F.grouping_id().alias("mask"))


def set_cube(objects: DataFrame, space: Space, key: str = "key") -> DataFrame:
    """The sorted keys themselves for each cell, instead of counts; for small inputs."""
    cells = grid(objects.sparkSession, space).alias("g")
    met = cells.join(small(objects.select(key, *space.cols)).alias("o"), every(F.col(f"g.{c}") <= F.col(f"o.{c}") for c in space.cols), "left")
    return met.groupBy(*[F.col(f"g.{c}") for c in space.cols], "g.cell_id").agg(F.sort_array(F.collect_list(f"o.{key}")).alias("members"))


def prefixes(counts: DataFrame, space: Space) -> list[int]:
    """How many different prefixes of each length 0..N the occupied cells have, in one rollup."""
    rows = counts.rollup(*space.cols).agg(F.grouping_id().alias("g"))
    got = {r["g"]: r["count"] for r in rows.groupBy("g").count().collect()}
    return [got.get((1 << (space.n - k)) - 1, 1 if k == 0 else 0) for k in range(space.n + 1)]


def subsets(n: int) -> list[tuple[int, ...]]:
    return [s for k in range(n + 1) for s in itertools.combinations(range(n), k)]
