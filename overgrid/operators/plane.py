"""The best cell on a linear trade-off plane: sum of weight times coordinate equals a right-hand side."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.dominance import every, weighted
from ..plans.stages import cut, small
from ..space import Space
from .scan import scanned
from .tree_index import TreeIndex
from .tree_index import planes as walk_planes


@dataclass(frozen=True)
class Plane:
    """Weights are positive: getting better in one dimension costs another."""

    weights: tuple[int, ...]
    rhs: int

    def __post_init__(self):
        if not self.weights or any(w <= 0 for w in self.weights):
            raise ValueError("a plane needs positive weights")


def one(spark: SparkSession, plane: Plane) -> DataFrame:
    """A batch of one plane."""
    return spark.range(1).select(F.col("id").alias("qid"), F.array(*[F.lit(w) for w in plane.weights]).alias("weights"), F.lit(plane.rhs).alias("rhs"))


def on_plane(cols: list, weights: Column, rhs: Column, semantics: str = "lattice") -> Column:
    """``lattice``: the cell lies on the plane; ``touch``: its unit box is cut; ``frontier``: on or above."""
    value = weighted(weights, cols)
    total = F.aggregate(weights, F.lit(0), lambda a, w: a + w)
    if semantics == "lattice":
        return value == rhs
    if semantics == "touch":
        return (value <= rhs) & (rhs < value + total)
    if semantics == "frontier":
        return value >= rhs
    raise ValueError(f"no semantics {semantics}")


def _top(met: DataFrame, space: Space, side: str) -> DataFrame:
    """Per plane, all cells with the best count."""
    best = (F.max if side == "forward" else F.min)("dn").over(Window.partitionBy("qid"))
    return met.withColumn("best", best).where("dn = best").select("qid", *space.cols, "best")


def by_cells(cube: DataFrame, planes: DataFrame, space: Space, semantics: str = "lattice", side: str = "forward") -> DataFrame:
    """From the cube's cells: qid, d1..dN, best. Cells and planes meet once; partial maxima come before the ranking,
    so only the best cells are moved."""
    met = cut(cube.crossJoin(small(planes)).where(on_plane(space.cols, F.col("weights"), F.col("rhs"), semantics)).select("qid", *space.cols, F.col("dn").alias("best")))
    top = met.groupBy("qid").agg((F.max if side == "forward" else F.min)("best").alias("best"))
    return met.join(small(top), ["qid", "best"]).select("qid", *space.cols, "best")


def cells_on(planes: DataFrame, space: Space, box: bool = False) -> DataFrame:
    """All cells on each plane by solving for the last coordinate. With ``box`` the rows carry corners u, l and
    only their cells are made."""
    out, rest = planes, F.col("rhs").cast("long")
    for i in range(1, space.n):
        low, high = (F.col(f"u{i}"), F.col(f"l{i}")) if box else (F.lit(1), F.lit(space.cards[i - 1]))
        out = out.withColumn(f"d{i}", F.explode(F.sequence(low, high)))
        rest = rest - F.element_at("weights", i) * F.col(f"d{i}")
    n = space.n
    out = out.withColumn("__rest", rest).where(F.col("__rest") % F.element_at("weights", n) == 0)
    out = out.withColumn(f"d{n}", F.expr(f"CAST(__rest div element_at(weights, {n}) AS INT)")).drop("__rest")
    low, high = (F.col(f"u{n}"), F.col(f"l{n}")) if box else (F.lit(1), F.lit(space.cards[n - 1]))
    return out.where((F.col(f"d{n}") >= low) & (F.col(f"d{n}") <= high))


def by_solving(cube: DataFrame, planes: DataFrame, space: Space) -> DataFrame:
    """From the cube's cells, for large batches: the cells of each plane are made by solving for the last
    coordinate and looked up by number, so no cell is tried on a plane that it does not lie on."""
    made = cells_on(planes, space).select("qid", *space.cols).withColumn("cell_id", space.encode())
    return _top(made.join(cube.select("cell_id", "dn"), "cell_id"), space, "forward")


def batch(cube: DataFrame, planes: DataFrame, space: Space, outer: bool = True) -> DataFrame:
    """One row per plane: qid and the best count, without the cells. A plane that no cell lies on has a null
    best, or no row if not ``outer``."""
    best_ = by_solving(cube, planes, space).groupBy("qid").agg(F.max("best").alias("best"))
    return planes.select("qid").join(best_, "qid", "left" if outer else "inner")


def cut_classes(classes: DataFrame, planes: DataFrame, space: Space) -> DataFrame:
    """Classes whose box meets each plane's half-spaces on both sides: weighted upper corner at or below, lower
    corner at or above. The box need not hold a cell of the plane."""
    ids = range(1, space.n + 1)
    upper, lower = weighted(F.col("weights"), [f"u{i}" for i in ids]), weighted(F.col("weights"), [f"l{i}" for i in ids])
    return classes.crossJoin(small(planes)).where((upper <= F.col("rhs")) & (F.col("rhs") <= lower))


def by_classes(classes: DataFrame, planes: DataFrame, space: Space, step: int = 8, candidates: DataFrame | None = None) -> DataFrame:
    """From the classes: candidates by falling count, a few counts of each open plane at a time, until a cell of
    the box really lies on the plane; all cells with the best count are returned."""
    ids = range(1, space.n + 1)
    met = candidates if candidates is not None else cut_classes(classes, planes, space)
    rank = F.dense_rank().over(Window.partitionBy("qid").orderBy(F.col("dn").desc()))
    met = cut(met.select("qid", "weights", "rhs", "dn", *[f"u{i}" for i in ids], *[f"l{i}" for i in ids]).withColumn("rank", rank))
    last = met.agg(F.max("rank")).first()[0] or 0
    done, low = None, 0
    open_ = met
    while low < last:
        block = open_.where((F.col("rank") > low) & (F.col("rank") <= low + step))
        hits = cut(_top(cells_on(block, space, box=True), space, "forward"))
        done = hits if done is None else done.unionByName(hits)
        open_ = open_.join(small(hits.select("qid").distinct()), "qid", "left_anti")
        low, step = low + step, step * 4
        if open_.where(F.col("rank") > low).isEmpty():
            break
    if done is None:
        return cells_on(planes, space).limit(0).select("qid", *space.cols, F.lit(0).cast("long").alias("best"))
    return done


def by_tree(classes: DataFrame, edges: DataFrame, planes: DataFrame, space: Space, printed_tail: bool | None = None) -> DataFrame:
    """Candidate classes by a descent made of joins, one round a level, for trees of any size: qid, class_id and the
    class's columns. Children are visited while a node's upper corner is below the plane; a visited class that the
    plane cuts is a candidate. Upper corners only grow downwards, so none is passed over.

    With ``printed_tail`` given, the published child test instead: a child on the plane, or a node one of whose
    children is above it, is a candidate; nodes with fewer children than dimensions are too if their lower corner
    reaches the plane, or, if True, only where they already are in the result, which can miss classes."""
    ids = range(1, space.n + 1)
    nodes = cut(classes.join(edges, "class_id"))
    value = lambda prefix: weighted(F.col("weights"), [f"{prefix}{i}" for i in ids])
    front = cut(nodes.where("parent_id IS NULL").crossJoin(small(planes)))
    if printed_tail is None:
        found = None
        while not front.isEmpty():
            hit = front.where((value("u") <= F.col("rhs")) & (F.col("rhs") <= value("l"))).drop("parent_id", "depth", "n_children")
            found = hit if found is None else found.unionByName(hit)
            below = front.where(value("u") < F.col("rhs")).select("qid", "weights", "rhs", F.col("class_id").alias("parent_id"))
            front = cut(below.join(nodes, "parent_id"))
        return front.drop("parent_id", "depth", "n_children") if found is None else found
    found = front.where(value("u") == F.col("rhs")).select("qid", "class_id")
    front = front.where(value("u") < F.col("rhs"))
    while not front.isEmpty():
        kids = front.select("qid", "weights", "rhs", F.col("class_id").alias("parent_id")).join(nodes, "parent_id")
        kids = cut(kids.withColumn("at", F.signum((value("u") - F.col("rhs")).cast("double"))))
        on = kids.where("at = 0").select("qid", "class_id")
        of_parent = kids.where("at > 0").select("qid", F.col("parent_id").alias("class_id"))
        tail = front.where((F.col("n_children") < space.n) & (value("l") >= F.col("rhs"))).select("qid", "class_id")
        if printed_tail:
            tail = tail.join(of_parent.distinct(), ["qid", "class_id"], "left_semi")
        found = cut(found.unionByName(on).unionByName(of_parent).unionByName(tail).distinct())
        front = cut(kids.where("at < 0").drop("at"))
    return found


def by_tree_best(classes: DataFrame, edges: DataFrame, planes: DataFrame, space: Space, index: TreeIndex | None = None) -> DataFrame:
    """qid, d1..dN, best through the class tree: each task walks a broadcast index for its planes, or, where the tree
    is too large to be sent, the descent goes by joins."""
    index = index or TreeIndex.of(classes, edges, space)
    if index is not None:
        return walk_planes(index, planes, space)
    return by_classes(classes, planes, space, candidates=by_tree(classes, edges, planes, space))


def naive(planes: DataFrame, objects: DataFrame, space: Space, weight: str | None = None) -> DataFrame:
    """The scan baseline, no cube: a counter for each cell of a plane, and every object compared with every counter."""
    made = cut(cells_on(planes, space).select("qid", *space.cols))
    counted = scanned(made.select(*space.cols).distinct(), objects, space.cols, F.col(weight) if weight else None)
    return _top(made.join(counted, space.cols), space, "forward")


def bounds(plane: Plane, space: Space) -> list[Column]:
    """Ranges of each coordinate on the plane, as plain filters that a scan can push down."""
    out = []
    for i, w in enumerate(plane.weights):
        others = [(v, c) for j, (v, c) in enumerate(zip(plane.weights, space.cards, strict=True)) if j != i]
        low = -(-(plane.rhs - sum(v * c for v, c in others)) // w)
        high = (plane.rhs - sum(v for v, _ in others)) // w
        out += [F.col(f"d{i + 1}") >= max(1, low), F.col(f"d{i + 1}") <= min(space.cards[i], high)]
    return out


def best(cube: DataFrame, plane: Plane, space: Space, side: str = "forward") -> DataFrame:
    """One plane on a stored cube: one scan with pushed ranges, no iteration; d1..dN and best."""
    return by_cells(cube.where(every(bounds(plane, space))), one(cube.sparkSession, plane), space, side=side).drop("qid")
