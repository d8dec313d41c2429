"""Both counts of a point in a subset of dimensions, read from the full cubes."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.dominance import bit_set, every
from ..plans.stages import cut, small
from ..space import Space
from .points import cell_counts
from .scan import scanned
from .tree import locate


def pad(space: Space, side: str, mask: Column | None = None) -> list[Column]:
    """The point's coordinates with dimensions outside the mask set to 1 (forward) or the card (backward)."""
    mask = F.col("mask") if mask is None else mask
    return [F.when(bit_set(mask, i), F.col(c)).otherwise(1 if side == "forward" else space.cards[i]).cast("int").alias(c) for i, c in enumerate(space.cols)]


def counts(fwd: DataFrame, bwd: DataFrame, points: DataFrame, space: Space) -> DataFrame:
    """points(qid, d1..dN, mask) -> qid, mask, fwd, bwd, gap by two equi-joins on the cell number."""
    asked = points.select("qid", "mask", space.encode(pad(space, "forward")).alias("f"), space.encode(pad(space, "backward")).alias("b"))
    asked = asked.join(fwd.select(F.col("cell_id").alias("f"), F.col("dn").alias("fwd")), "f").join(bwd.select(F.col("cell_id").alias("b"), F.col("dn").alias("bwd")), "b")
    return asked.select("qid", "mask", "fwd", "bwd", (F.col("fwd") - F.col("bwd")).alias("gap"))


def counts_from_classes(fwd: DataFrame, bwd: DataFrame, points: DataFrame, space: Space, how: str = "contain", fwd_edges=None, bwd_edges=None) -> DataFrame:
    """The same from class stores: the padded point is located in the forward classes, the mirrored padded point
    in the classes of the mirrored backward cube."""
    tagged = points.select(F.struct("qid", "mask").alias("qid"), *space.cols, "mask")
    f = locate(tagged.select("qid", *pad(space, "forward")), fwd, space, how, fwd_edges).select("qid", F.col("dn").alias("fwd"))
    back = tagged.select("qid", *pad(space, "backward"))
    back = back.select("qid", *[(F.lit(k + 1) - F.col(c)).cast("int").alias(c) for c, k in zip(space.cols, space.cards, strict=True)])
    b = locate(back, bwd, space, how, bwd_edges).select("qid", F.col("dn").alias("bwd"))
    return f.join(b, "qid").select("qid.qid", "qid.mask", "fwd", "bwd", (F.col("fwd") - F.col("bwd")).alias("gap"))


def mirrored(counts_: DataFrame, space: Space) -> DataFrame:
    """Occupied cells with every coordinate turned around: its forward cube is the backward cube, mirrored."""
    out = counts_.select(*[(F.lit(k + 1) - F.col(c)).cast("int").alias(c) for c, k in zip(space.cols, space.cards, strict=True)], "num")
    return out.withColumn("cell_id", space.encode())


def all_masks(points: DataFrame, space: Space) -> DataFrame:
    """Every point with every non-empty subset of dimensions."""
    return points.drop("mask").withColumn("mask", F.explode(F.sequence(F.lit(1), F.lit((1 << space.n) - 1))))


def all_subspaces(fwd: DataFrame, bwd: DataFrame, points: DataFrame, space: Space) -> DataFrame:
    return counts(fwd, bwd, all_masks(points, space), space)


def interesting(fwd: DataFrame, bwd: DataFrame, points: DataFrame, space: Space, min_gap: int, prune: bool = False, measure: Column | None = None) -> DataFrame:
    """Subspaces whose gap (or ``measure`` of fwd and bwd) is at least ``min_gap``. With ``prune`` (gap only) sizes
    are asked level by level: dropping dimensions only raises the forward count, and the gap is at most that, so
    a subset with a forward count below the bound rules out all its supersets."""
    if not prune:
        found = all_subspaces(fwd, bwd, points, space)
        return found.where((F.col("gap") if measure is None else measure) >= min_gap)
    points = cut(points.drop("mask"))
    dead, out = None, None
    for size in range(1, space.n + 1):
        masks = [m for m in range(1, 1 << space.n) if m.bit_count() == size]
        asked = points.withColumn("mask", F.explode(F.array(*[F.lit(m) for m in masks])))
        if dead is not None:
            asked = asked.alias("a").join(small(dead).alias("x"), (F.col("a.qid") == F.col("x.qid")) & (F.col("a.mask").bitwiseAND(F.col("x.mask")) == F.col("x.mask")), "left_anti")
        level = cut(counts(fwd, bwd, asked, space))
        gone = level.where(F.col("fwd") < min_gap).select("qid", "mask")
        dead = gone if dead is None else dead.unionByName(gone)
        kept = level.where(F.col("gap") >= min_gap)
        out = kept if out is None else out.unionByName(kept)
    return out


def slice_(cube: DataFrame, space: Space, keep: list[int], side: str = "forward") -> DataFrame:
    """The cube of the kept dimensions alone: the other coordinates fixed at their padding."""
    fixed = every(F.col(c) == (1 if side == "forward" else space.cards[i]) for i, c in enumerate(space.cols) if i not in keep)
    inner = space.subspace(keep)
    rows = cube.where(fixed).select(*[F.col(space.cols[i]).alias(f"d{k + 1}") for k, i in enumerate(keep)], "dn")
    return rows.withColumn("cell_id", inner.encode()).select(*inner.cols, "cell_id", "dn")


def ties(cells: DataFrame, points: DataFrame, space: Space) -> DataFrame:
    """qid, mask, same: objects equal to the point in the masked dimensions."""
    by_mask = None
    for mask in range(1, 1 << space.n):
        kept = [space.cols[i] if mask >> i & 1 else F.lit(None).cast("int").alias(space.cols[i]) for i in range(space.n)]
        part = cells.select(F.lit(mask).alias("mask"), *kept, "num")
        by_mask = part if by_mask is None else by_mask.unionByName(part)
    sums = by_mask.groupBy("mask", *space.cols).agg(F.sum("num").alias("same"))
    asked = points.select("qid", "mask", *[F.when(bit_set(F.col("mask"), i), F.col(c)).alias(c) for i, c in enumerate(space.cols)])
    met = (asked["mask"] == sums["mask"]) & every(asked[c].eqNullSafe(sums[c]) for c in space.cols)
    return asked.join(sums, met, "left").select(asked["qid"], asked["mask"], F.coalesce("same", F.lit(0)).alias("same"))


def strict_counts(fwd: DataFrame, bwd: DataFrame, cells: DataFrame, points: DataFrame, space: Space) -> DataFrame:
    """Counts under strict dominance: the weak ones less the ties on the mask."""
    weak = counts(fwd, bwd, points, space).join(ties(cells, points, space), ["qid", "mask"])
    return weak.select("qid", "mask", (F.col("fwd") - F.col("same")).alias("fwd"), (F.col("bwd") - F.col("same")).alias("bwd"), "gap")


def naive(cells: DataFrame, points: DataFrame, space: Space) -> DataFrame:
    """No cube: each point against all objects, one counter for each direction. A dimension outside the mask is padded,
    so that every object passes in it; the backward counter looks at both sides mirrored."""
    turned = lambda cols: [(F.lit(k + 1) - F.col(c)).cast("int").alias(c) for c, k in zip(cols, space.cards, strict=True)]
    out = points.select("qid", "mask", *[x.alias(f"f{c}") for x, c in zip(pad(space, "forward"), space.cols, strict=True)], *[x.alias(f"b{c}") for x, c in zip(pad(space, "backward"), space.cols, strict=True)])
    out = cut(out.withColumns({f"b{c}": F.lit(k + 1) - F.col(f"b{c}") for c, k in zip(space.cols, space.cards, strict=True)}))
    for side, name, objects in (("f", "fwd", cells.select(*space.cols, "num")), ("b", "bwd", cells.select(*turned(space.cols), "num"))):
        asked = [f"{side}{c}" for c in space.cols]
        corners = out.select(*[F.col(a).alias(c) for a, c in zip(asked, space.cols, strict=True)]).distinct()
        counted = scanned(corners, objects, space.cols, F.col("num")).toDF(*asked, name)
        out = out.join(counted, asked, "left")
    out = out.select("qid", "mask", *[F.coalesce(x, F.lit(0)).cast("long").alias(x) for x in ("fwd", "bwd")])
    return out.select("*", (F.col("fwd") - F.col("bwd")).alias("gap"))


def projected_counts(objects: DataFrame, space: Space, keep: list[int]) -> DataFrame:
    """Occupied cells of the kept dimensions."""
    inner = space.subspace(keep)
    return cell_counts(objects.select(*[F.col(space.cols[i]).alias(f"d{k + 1}") for k, i in enumerate(keep)]), inner)
