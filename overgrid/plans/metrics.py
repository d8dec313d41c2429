"""Measures: compression, work of the builders and of queries, density, binning bounds, wall clock."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.dominance import every
from ..operators.cube import prefixes
from ..operators.plane import cells_on, cut_classes
from ..operators.tree_index import TreeIndex
from ..operators.tree_index import planes as walk_planes
from ..space import Space


def timed(action: Callable[[], DataFrame], repeat: int = 3, warm: int = 1) -> float:
    """Median seconds of writing the result nowhere."""
    took = []
    for i in range(warm + repeat):
        start = time.perf_counter()
        action().write.format("noop").mode("overwrite").save()
        if i >= warm:
            took.append(time.perf_counter() - start)
    return statistics.median(took)


def compression(cube: DataFrame, classes: DataFrame, n: int) -> DataFrame:
    """Classes over cells, and the same in values stored: two corners, num and dn against a cell and its count."""
    k = classes.agg(F.count("*").alias("k"))
    return cube.agg(F.count("*").alias("cells")).select(k.scalar().alias("classes"), "cells", (k.scalar() / F.col("cells")).alias("ratio"),
                                                        (k.scalar() * (2 * n + 2) / (F.col("cells") * (n + 1))).alias("stored_ratio"))


def build_work(counts: DataFrame, space: Space) -> dict[str, int]:
    """Partial-count updates of the full and of the pruned builder, and the difference."""
    p, pruned, tail = prefixes(counts, space), 0, 1
    for k in range(space.n, 0, -1):
        tail *= space.cards[k - 1]
        pruned += p[k - 1] * tail
    full = space.n * space.size
    return {"full": full, "pruned": pruned, "skipped": full - pruned}


def sizes(classes: DataFrame, edges: DataFrame) -> DataFrame:
    """Classes, leaves, and depth of the tree."""
    return edges.agg(F.count("*").alias("nodes"), F.count_if(F.col("n_children") == 0).alias("leaves"), F.max("depth").alias("depth"))


def density(counts: DataFrame, space: Space) -> DataFrame:
    return counts.agg(F.count("*").alias("occupied")).select("occupied", F.lit(space.size).cast("long").alias("cells"))


def query_work(cells: int, classes: int, objects: int, queries: int) -> list[tuple[str, int]]:
    """Comparisons that a batch makes on each store."""
    return [("cells", cells * queries), ("classes", classes * queries), ("scan", objects * queries)]


def plane_work(counts: DataFrame, classes: DataFrame, edges: DataFrame, planes: DataFrame, space: Space) -> DataFrame:
    """What each store really examines for a batch of planes: store, examined (cells on planes, classes cut, nodes of
    the tree visited, objects compared)."""
    on = cells_on(planes, space).agg(F.count("*").alias("x"))
    total = counts.agg(F.coalesce(F.sum("num"), F.lit(0)).alias("x"))
    parts = [("cells", on.select("x")), ("classes", cut_classes(classes, planes, space).agg(F.count("*").alias("x"))), ("scan", on.select(F.col("x") * total.scalar()))]
    index = TreeIndex.of(classes, edges, space)
    if index is not None:
        parts.append(("tree", walk_planes(index, planes, space, work=True).agg(F.coalesce(F.sum("visited"), F.lit(0)).alias("x"))))
    out = [df.toDF("examined").select(F.lit(store).alias("store"), F.col("examined").cast("long").alias("examined")) for store, df in parts]
    return reduce(DataFrame.unionByName, out)


def plan_cost(df: DataFrame) -> dict[str, int]:
    """Run ``df`` and read its final plan: exchanges, their bytes, bytes broadcast, bytes spilled."""
    run = df._jdf.queryExecution()
    run.toRdd().count()
    out = {"exchanges": 0, "shuffle_bytes": 0, "broadcast_bytes": 0, "spilled_bytes": 0}

    def value(node, name: str) -> int:
        return node.metrics().apply(name).value() if node.metrics().contains(name) else 0

    def walk(node) -> None:
        kind = node.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            return walk(node.executedPlan())
        if kind.endswith("QueryStageExec"):
            return walk(node.plan())
        if kind == "ShuffleExchangeExec":
            out["exchanges"] += 1
            out["shuffle_bytes"] += value(node, "shuffleBytesWritten")
        elif kind == "BroadcastExchangeExec":
            out["broadcast_bytes"] += value(node, "dataSize")
        out["spilled_bytes"] += value(node, "spillSize")
        for i in range(node.children().size()):
            walk(node.children().apply(i))

    walk(run.executedPlan())
    return out


def binning_bounds(points: DataFrame, cube: DataFrame, raw: DataFrame, space: Space) -> DataFrame:
    """points(qid, v, d) with raw(qid, n): the count of the cell one step worse in every dimension is at most the
    raw count, which is at most the cell's own: qid, low, raw, high."""
    inner = every(F.col(c) < k for c, k in zip(space.cols, space.cards, strict=True))
    nxt = F.when(inner, space.encode([F.col(c) + 1 for c in space.cols]))
    asked = points.select("qid", space.encode().alias("own"), nxt.alias("next")).join(raw, "qid")
    out = asked.join(cube.select(F.col("cell_id").alias("own"), F.col("dn").alias("high")), "own")
    out = out.join(cube.select(F.col("cell_id").alias("next"), F.col("dn").alias("low")), "next", "left")
    return out.select("qid", F.coalesce("low", F.lit(0)).cast("long").alias("low"), F.col("n").alias("raw"), "high")
