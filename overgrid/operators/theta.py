"""Aggregates over all objects that a point dominates, or that dominate it, without comparing all pairs.

Both sides are first reduced to different points. Small object sides are broadcast and compared directly. Otherwise
every dimension is cut into tiles at quantiles of the objects. Objects whose tile is strictly worse in every
dimension are settled by whole tiles: their aggregates run over a coarse grid, which each point looks up by its tile.
What is left shares a tile with the point in some dimension; the pair is met in the first such dimension, by an
equi-join on (dimension, tile), and compared exactly there. With B tiles a dimension that is about N / B of all pairs,
in a join that Spark deals out and, where a tile is hot, splits.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.dominance import every
from ..plans.stages import cut, small
from ..space import Space

#: Objects up to this many are broadcast and compared with every point.
DIRECT = 20_000
#: Cells of the coarse grid at most.
COARSE = 250_000

HOW = {"sum": F.sum, "min": F.min, "max": F.max, "bit_or": F.bit_or}


def _grid_tiles(n: int) -> int:
    tiles = 2
    while (tiles + 1) ** n <= COARSE and tiles < 1_000:
        tiles += 1
    return tiles


def _tiled(df: DataFrame, dims: list[str], marks: list[list]) -> DataFrame:
    """t1..tN: 1 + how many of the ascending marks are below the value, so that equal values share a tile."""
    tile = lambda d, m: F.size(F.filter(F.array(*[F.lit(x) for x in m]), lambda b: b < F.col(d))) + 1 if m else F.lit(1)
    return df.withColumns({f"t{i + 1}": tile(d, m).cast("int") for i, (d, m) in enumerate(zip(dims, marks, strict=True))})


def _coarse(objects: DataFrame, space: Space, tiles: list[str], aggs: dict[str, str], forward: bool) -> DataFrame:
    """Per tile cell, the aggregates of all objects at or beyond it (forward) in every dimension."""
    cells = objects.sparkSession.range(space.size).select(*[c.alias(t) for c, t in zip(space.decode("id"), tiles, strict=True)])
    own = objects.groupBy(*tiles).agg(*[HOW[how](name).alias(name) for name, how in aggs.items()])
    cells = cells.join(own, tiles, "left")
    for t in reversed(tiles):
        order = F.col(t).desc() if forward else F.col(t)
        others = [x for x in tiles if x != t]
        frame = Window.partitionBy(*(others or [F.lit(0)])).orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
        cells = cells.withColumns({name: HOW[how](name).over(frame) for name, how in aggs.items()})
    return cells


def aggregated(points: DataFrame, objects: DataFrame, dims: list[str], aggs: dict[str, tuple[Column, str]], side: str = "forward", strict: bool = False, direct: int | None = None) -> DataFrame:
    """``points`` with one column for each of ``aggs`` (name -> (column of objects, sum, min, max or bit_or)) over the
    objects that the point is at least as good as (``side`` forward) or that are at least as good as it (backward);
    null where there is none. ``strict`` leaves out objects equal in all ``dims``. Points or objects with a null in
    ``dims`` meet nothing."""
    forward, names = side == "forward", list(aggs)
    rows = objects.select(*[F.col(d).alias(f"c{i + 1}") for i, d in enumerate(dims)], *[c.alias(n) for n, (c, _) in aggs.items()])
    c, p = [f"c{i + 1}" for i in range(len(dims))], [f"p{i + 1}" for i in range(len(dims))]
    rows = cut(rows.na.drop(subset=c).groupBy(*c).agg(*[HOW[how](n).alias(n) for n, (_, how) in aggs.items()]))
    asked = points.select(*[F.col(d).alias(x) for d, x in zip(dims, p, strict=True)]).na.drop().distinct()
    weak = every((F.col(x) <= F.col(y)) if forward else (F.col(y) <= F.col(x)) for x, y in zip(p, c, strict=True))
    apart = ~every(F.col(x) == F.col(y) for x, y in zip(p, c, strict=True)) if strict else F.lit(True)
    kinds = {n: how for n, (_, how) in aggs.items()}
    few = rows.limit((DIRECT if direct is None else direct) + 1).count() <= (DIRECT if direct is None else direct)
    if few:
        met = asked.join(F.broadcast(rows), weak & apart).select(*p, *names)
    else:
        met = _by_tiles(asked, rows, p, c, kinds, forward, weak & apart)
    found = met.groupBy(*p).agg(*[HOW[how](n).alias(n) for n, how in kinds.items()])
    same = every(points[d] == found[x] for d, x in zip(dims, p, strict=True))
    return points.join(found, same, "left").select(*[points[x] for x in points.columns], *names)


def _by_tiles(asked: DataFrame, rows: DataFrame, p: list[str], c: list[str], kinds: dict[str, str], forward: bool, test: Column) -> DataFrame:
    n = len(c)
    tiles = _grid_tiles(n)
    marks = rows.agg(*[F.percentile_approx(x, [k / tiles for k in range(1, tiles)], 100 * tiles).alias(x) for x in c]).first()
    marks = [sorted(set(marks[x] or [])) for x in c]
    space = Space.of([len(m) + 1 for m in marks])
    ts, us = [f"t{i + 1}" for i in range(n)], [f"u{i + 1}" for i in range(n)]
    own, far = cut(_tiled(asked, p, marks)), _tiled(rows, c, marks).withColumnsRenamed(dict(zip(ts, us, strict=True)))
    far = cut(far)
    step = 1 if forward else -1
    coarse = _coarse(far.withColumnsRenamed(dict(zip(us, ts, strict=True))), space, ts, kinds, forward)
    whole = own.select(*p, *[(F.col(t) + step).cast("int").alias(t) for t in ts]).join(coarse, ts).select(*p, *kinds)
    key = lambda cols: F.explode(F.array(*[F.struct(F.lit(i).alias("dim"), F.col(x).alias("tile")) for i, x in enumerate(cols)])).alias("k")
    left = own.select("*", key(ts)).select(*p, *ts, "k.dim", "k.tile")
    right = far.select("*", key(us)).select(*c, *us, *kinds, "k.dim", "k.tile")
    beyond = lambda i: F.col(us[i]) > F.col(ts[i]) if forward else F.col(us[i]) < F.col(ts[i])
    first = every((F.col("dim") <= i) | beyond(i) for i in range(n))  # dimensions before the meeting one differ in tile
    rim = left.join(right, ["dim", "tile"]).where(first & test).select(*p, *kinds)
    return whole.unionByName(rim)


def counted(points: DataFrame, objects: DataFrame, dims: list[str], side: str = "forward", strict: bool = False, weight: Column | None = None, name: str = "n") -> DataFrame:
    """``points`` with the count (or sum of ``weight``) of the objects dominated or dominating, 0 where there is none.
    Strict counts are the weak ones less the objects equal in all ``dims``, an equi-join."""
    w = F.lit(1).cast("long") if weight is None else weight.cast("long")
    out = aggregated(points, objects, dims, {"__n": (w, "sum")}, side)
    n = F.coalesce("__n", F.lit(0))
    if strict:
        equal = objects.select(*[F.col(d).alias(f"__e{i}") for i, d in enumerate(dims)], w.alias("__w")).groupBy(*[f"__e{i}" for i in range(len(dims))]).agg(F.sum("__w").alias("__w"))
        out = out.join(equal, every(out[d] == equal[f"__e{i}"] for i, d in enumerate(dims)), "left")
        n = n - F.coalesce("__w", F.lit(0))
    return out.select(*points.columns, n.cast("long").alias(name))


def pairs(points: DataFrame, objects: DataFrame, dims: list[str], test: Column, tiles: int = 64) -> DataFrame:
    """Pairs of a point (columns p_*) and an object (c_*) that fulfil ``test``, which implies that the point is at
    least as good: an equi-join on tiles of the first dimension, each point going to its own tile and all worse ones."""
    small_side = small(objects)
    if small_side is not objects:
        return points.join(small_side, test)
    marks = objects.agg(F.percentile_approx(f"c_{dims[0]}", [k / tiles for k in range(1, tiles)], 100 * tiles)).first()[0] or []
    marks = sorted(set(marks))
    far = _tiled(objects, [f"c_{dims[0]}"], [marks])
    near = _tiled(points, [f"p_{dims[0]}"], [marks]).withColumn("t1", F.explode(F.sequence(F.col("t1"), F.lit(len(marks) + 1))))
    return near.join(far, "t1").where(test).drop("t1")
