"""What two groups of points cover: objects that only A is at least as good as, or both A and B."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.dominance import every
from ..plans.stages import small
from ..space import Space
from .theta import aggregated, counted
from .tree_index import TreeIndex
from .tree_index import groups as walk_groups


def sides(queries: DataFrame, space: Space, reduce: bool = True) -> DataFrame:
    """queries(qid, side, d1..dN) -> qid, a, b: arrays of points. ``reduce`` drops points that another point of the
    same side dominates, which changes no cover."""
    points = queries.select("qid", "side", F.struct(*space.cols).alias("p")).distinct()
    made = points.groupBy("qid").agg(F.collect_list(F.when(F.col("side") == "A", F.col("p"))).alias("a"), F.collect_list(F.when(F.col("side") == "B", F.col("p"))).alias("b"))
    return made.select("qid", *[_reduced(F.col(s), space).alias(s) if reduce else F.col(s) for s in ("a", "b")])


def _better(x: Column, y: Column, space: Space) -> Column:
    return every(x[c] <= y[c] for c in space.cols)


def _reduced(points: Column, space: Space) -> Column:
    return F.filter(points, lambda y: ~F.exists(points, lambda x: _better(x, y, space) & (x != y)))


def covers(points: Column, cols: list[str], space: Space, side: str = "forward") -> Column:
    """Some point of the array is at least as good as the row's cell (backward: the cell is, as some point)."""
    if side == "forward":
        return F.exists(points, lambda p: every(p[c] <= F.col(x) for c, x in zip(space.cols, cols, strict=True)))
    return F.exists(points, lambda p: every(F.col(x) <= p[c] for c, x in zip(space.cols, cols, strict=True)))


def batch(cells: DataFrame, queries: DataFrame, space: Space, side: str = "forward", reduce: bool = True, cols: list[str] | None = None) -> DataFrame:
    """qid, only_a, both, total_a. The queries' arrays are the broadcast side behind a check of their count; the
    cells stream past, B is tested only where A covers, and partial sums leave each task."""
    asked = small(sides(queries, space, reduce))
    met = cells.where("num > 0").crossJoin(asked)
    in_a = covers(F.col("a"), cols or space.cols, space, side)
    in_b = F.when(F.col("__a"), covers(F.col("b"), cols or space.cols, space, side)).otherwise(False)
    met = met.withColumn("__a", in_a).withColumn("__b", in_b)
    sums = lambda when: F.coalesce(F.sum(F.when(when, F.col("num"))), F.lit(0)).cast("long")
    out = met.groupBy("qid").agg(sums(F.col("__a") & ~F.col("__b")).alias("only_a"), sums(F.col("__b")).alias("both"))
    out = asked.select("qid").join(out, "qid", "left").na.fill(0)
    return out.select("qid", "only_a", "both", (F.col("only_a") + F.col("both")).alias("total_a"))


def by_classes(classes: DataFrame, queries: DataFrame, space: Space) -> DataFrame:
    """The same from the class store: only lower corners of classes hold objects."""
    corners = classes.select(*[F.col(f"l{i + 1}").alias(c) for i, c in enumerate(space.cols)], "num")
    return batch(corners, queries, space)


def by_tree(classes: DataFrame, edges: DataFrame, queries: DataFrame, space: Space, index: TreeIndex | None = None) -> DataFrame:
    """Descent of the class tree: where a class's lower corner is covered by A, its whole subtree is, as far as
    objects go, and counts as one range of numbers; then the same for B inside it. Each task walks a broadcast index
    for its queries; a tree that is too large to be sent leaves the flat test of the lower corners."""
    index = index or TreeIndex.of(classes, edges, space)
    if index is None:
        return by_classes(classes, queries, space)
    return walk_groups(index, sides(queries, space), space).drop("visited")


def naive(objects: DataFrame, queries: DataFrame, space: Space, weight: str | None = None) -> DataFrame:
    """The scan baseline: every object is tested against the points of A, and only those that A covers against the
    points of B; no cube and no shrinking of the sides."""
    rows = objects.select(*space.cols, (F.col(weight) if weight else F.lit(1).cast("long")).alias("num"))
    return batch(rows, queries, space, reduce=False)


def signature(cells: DataFrame, points: DataFrame, space: Space) -> DataFrame:
    """points(set, d1..dN) -> mask, n_sets, num: objects by exactly which sets (0 to 62) cover them (bit = set
    number)."""
    bit = F.expr("shiftleft(1L, CAST(set AS INT))")
    each = aggregated(cells.select(*space.cols, "num"), points, space.cols, {"mask": (bit, "bit_or")}, "backward")
    each = each.select("num", F.coalesce("mask", F.lit(0).cast("long")).alias("mask"))
    return each.groupBy("mask").agg(F.sum("num").alias("num")).withColumn("n_sets", F.bit_count("mask"))


def members(objects: DataFrame, a: DataFrame, b: DataFrame, space: Space, which: str = "only_a") -> DataFrame:
    """The covered objects themselves, by counts of the points of A and B that are at least as good."""
    met = counted(counted(objects, a, space.cols, "backward", name="__a"), b, space.cols, "backward", name="__b")
    return met.where(F.col("__a") > 0).where("__b = 0" if which == "only_a" else "__b > 0").drop("__a", "__b")
