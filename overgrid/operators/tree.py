"""An index over classes: each class hangs below the lexicographically nearest upper corner that dominates its own."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.dominance import contains, every
from ..plans.stages import cut, small
from ..space import Space
from .classes import expand
from .theta import aggregated
from .tree_index import TreeIndex, located


def build(classes: DataFrame, space: Space) -> DataFrame:
    """class_id, parent_id (null at the root), depth, n_children. The nearest dominating corner is the one with
    the largest number below the node's own, since numbers follow the lexicographic order."""
    corners = [f"u{i}" for i in range(1, space.n + 1)]
    corner = classes.select("class_id", *corners)
    found = aggregated(corner, corner, corners, {"parent_id": (F.col("class_id"), "max")}, "backward", strict=True)
    edges = cut(found.select("class_id", "parent_id"))
    down = depths(edges)
    kids = edges.where("parent_id IS NOT NULL").groupBy(F.col("parent_id").alias("class_id")).agg(F.count("*").cast("int").alias("n_children"))
    return edges.join(down, "class_id").join(kids, "class_id", "left").select("class_id", "parent_id", "depth", F.coalesce("n_children", F.lit(0)).alias("n_children"))


def depths(edges: DataFrame) -> DataFrame:
    """Distance from the root, by doubling jumps: the count of steps grows with the logarithm of the depth."""
    hops = cut(edges.select("class_id", F.col("parent_id").alias("to"), F.when(F.col("parent_id").isNull(), 0).otherwise(1).alias("depth")))
    while not hops.where("to IS NOT NULL").isEmpty():
        far = hops.select(F.col("class_id").alias("to"), F.col("to").alias("next"), F.col("depth").alias("more"))
        hops = cut(hops.join(far, "to", "left").select("class_id", F.col("next").alias("to"), (F.col("depth") + F.coalesce("more", F.lit(0))).alias("depth")))
    return hops.select("class_id", "depth")


def closure(edges: DataFrame) -> DataFrame:
    """(ancestor, class_id) for all pairs, each class being its own ancestor; level by level, each level cut."""
    reach = edges.select(F.col("class_id").alias("ancestor"), "class_id")
    level = cut(edges.where("parent_id IS NOT NULL").select(F.col("parent_id").alias("ancestor"), "class_id"))
    while not level.isEmpty():
        reach = reach.unionByName(level)
        up = edges.select(F.col("class_id").alias("ancestor"), F.col("parent_id").alias("next")).where("next IS NOT NULL")
        level = cut(level.join(up, "ancestor").select(F.col("next").alias("ancestor"), "class_id"))
    return reach


def locate(points: DataFrame, classes: DataFrame, space: Space, how: str = "contain", edges: DataFrame | TreeIndex | None = None, key: str = "qid") -> DataFrame:
    """qid, class_id, dn of the class of each point. ``contain``: the box that holds it; ``min``: the least count
    among dominating corners; ``cell``: equi-join with the expanded boxes; ``tree``: descent from the root through
    dominating corners with all branches kept, until a box holds the point, in a broadcast index (``edges`` may be
    one) or, where the tree is too large for that, by joins a level at a time."""
    ids = range(1, space.n + 1)
    pts = points.select(key, *space.cols)
    if how == "contain":
        met = pts.alias("p").join(small(classes).alias("b"), contains("p", "b", space.n))
        return met.select(F.col(f"p.{key}"), "b.class_id", "b.dn")
    if how == "min":
        met = pts.alias("p").join(small(classes).alias("b"), every(F.col(f"b.u{i}") <= F.col(f"p.d{i}") for i in ids))
        best = met.groupBy(F.col(f"p.{key}").alias(key)).agg(F.min(F.struct("b.dn", (-F.col("b.class_id")).alias("c"))).alias("m"))
        return best.select(key, (-F.col("m.c")).alias("class_id"), F.col("m.dn").alias("dn"))
    if how == "cell":
        return pts.withColumn("cell_id", space.encode()).join(expand(classes, space), "cell_id").select(key, "class_id", "dn")
    index = edges if isinstance(edges, TreeIndex) else TreeIndex.of(classes, edges, space)
    if index is not None:
        return located(index, pts, space, key)
    nodes = cut(classes.join(edges.select("class_id", "parent_id"), "class_id"))
    front = cut(pts.crossJoin(F.broadcast(nodes.where("parent_id IS NULL").drop(*space.cols))))  # one root
    found = None
    while not front.isEmpty():
        inside = every(F.col(f"d{i}") <= F.col(f"l{i}") for i in ids)
        hit = front.where(inside).select(key, "class_id", "dn")
        found = hit if found is None else found.unionByName(hit)
        below = front.where(~inside).select(key, *space.cols, F.col("class_id").alias("parent_id"))
        front = cut(below.join(nodes, "parent_id").where(every(F.col(f"u{i}") <= F.col(f"d{i}") for i in ids)))
    return found if found is not None else pts.limit(0).select(key, F.lit(0).cast("long").alias("class_id"), F.lit(0).cast("long").alias("dn"))
