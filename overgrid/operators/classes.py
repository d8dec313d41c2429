"""Lossless compression of a cube into boxes of cells with one count, kept as upper and lower corners."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.dominance import every
from ..plans.stages import cut
from ..space import Space
from .theta import aggregated


def compress(cube: DataFrame, space: Space, merge: str = "box", dim_order: list[int] | None = None) -> DataFrame:
    """class_id, u1..uN, l1..lN, num, dn. ``box`` merges neighbours as far as they go; ``sweep`` only along edges
    of the enumeration tree (all later coordinates of the upper corner are 1). ``dim_order`` lists dimensions
    from most to least significant; the last is merged first.

    Along one dimension, boxes that agree in everything else and touch form an island; one window and one
    aggregation per dimension, on ever fewer rows."""
    if merge not in ("box", "sweep"):
        raise ValueError(f"no merge {merge}")
    order = dim_order or list(range(space.n))
    ids = range(1, space.n + 1)
    boxes = cube.select("dn", *[F.col(f"d{i}").alias(f"u{i}") for i in ids], *[F.col(f"d{i}").alias(f"l{i}") for i in ids])
    for k in reversed(range(space.n)):
        d = order[k] + 1
        others = [i for i in ids if i != d]
        w = Window.partitionBy(*[F.col(f"u{i}") for i in others]).orderBy(f"u{d}") if others else Window.partitionBy(F.lit(0)).orderBy(f"u{d}")
        joins = (F.lag("dn").over(w) == F.col("dn")) & (F.lag(f"l{d}").over(w) + 1 == F.col(f"u{d}"))
        for i in others:
            joins = joins & (F.lag(f"l{i}").over(w) == F.col(f"l{i}"))
        if merge == "sweep":
            joins = joins & every(F.col(f"u{order[j] + 1}") == 1 for j in range(k + 1, space.n))
        boxes = boxes.withColumn("__new", F.when(F.coalesce(joins, F.lit(False)), 0).otherwise(1))
        boxes = boxes.withColumn("__island", F.sum("__new").over(w.rowsBetween(Window.unboundedPreceding, 0)))
        boxes = boxes.groupBy(*[f"u{i}" for i in others], "__island").agg(
            F.min(f"u{d}").alias(f"u{d}"), F.max(f"l{d}").alias(f"l{d}"), F.first("dn").alias("dn"), *[F.first(f"l{i}").alias(f"l{i}") for i in others]).drop("__island")
    # only the lower corner of a class can hold objects: all its cells cover the same ones
    counts = cube.where("num > 0").select(*[F.col(f"d{i}").alias(f"l{i}") for i in ids], "num")
    boxes = boxes.join(counts, [f"l{i}" for i in ids], "left")
    return boxes.select(space.encode([f"u{i}" for i in ids]).alias("class_id"), *[f"u{i}" for i in ids], *[f"l{i}" for i in ids],
                        F.coalesce("num", F.lit(0)).cast("long").alias("num"), F.col("dn").cast("long").alias("dn"))


def ordered(classes: DataFrame, desc: bool = True) -> DataFrame:
    """In reverse lexicographic order of the upper corner."""
    return classes.orderBy(F.col("class_id").desc() if desc else "class_id")


def expand(classes: DataFrame, space: Space) -> DataFrame:
    """The cells again: d1..dN, cell_id, dn, class_id."""
    out = classes
    for i in range(1, space.n + 1):
        out = out.withColumn(f"d{i}", F.explode(F.sequence(f"u{i}", f"l{i}")))
    return out.select(*space.cols, space.encode().alias("cell_id"), "dn", "class_id")


def closure_low(cells: DataFrame, counts: DataFrame, space: Space) -> DataFrame:
    """For each cell, the lowest cell that still covers the same objects: the least coordinates among them; the
    far corner of the space where there are none."""
    lows = {f"low{i + 1}": (F.col(c), "min") for i, c in enumerate(space.cols)}
    met = aggregated(cells.select("cell_id", *space.cols), counts, space.cols, lows)
    return met.select("cell_id", *[F.coalesce(name, F.lit(k)).cast("int").alias(name) for name, k in zip(lows, space.cards, strict=True)])


def components(cube: DataFrame, space: Space) -> DataFrame:
    """Largest connected sets of cells with one count, not bound to boxes: cell_id, component (its least cell).
    Labels move to neighbours until none changes; for small grids, as a contrast to boxes."""
    cells = cut(cube.select("cell_id", "dn", *space.cols))
    edges = None
    for i in range(space.n):
        step = cells.where(F.col(space.cols[i]) < space.cards[i]).select("cell_id", "dn", (F.col("cell_id") + space.stride(i)).alias("to"))
        edges = step if edges is None else edges.unionByName(step)
    far = cells.select(F.col("cell_id").alias("to"), F.col("dn").alias("dn_to"))
    edges = edges.join(far, "to").where("dn = dn_to").select(F.col("cell_id").alias("a"), F.col("to").alias("b"))
    edges = cut(edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))))
    labels = cells.select("cell_id", F.col("cell_id").alias("component"))
    while True:
        near = edges.join(labels, F.col("b") == F.col("cell_id")).groupBy("a").agg(F.min("component").alias("near"))
        step = labels.join(near, F.col("cell_id") == F.col("a"), "left").select("cell_id", F.col("component").alias("was"), F.least("component", "near").alias("now"))
        jump = labels.select(F.col("cell_id").alias("now"), F.col("component").alias("far"))
        step = cut(step.join(jump, "now", "left").select("cell_id", "was", F.least("now", "far").alias("component")))
        labels = step.select("cell_id", "component")
        if step.where("component != was").isEmpty():
            return labels
