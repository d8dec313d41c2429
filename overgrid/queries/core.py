"""Queries over cubes, classes, trees and the three kinds of questions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import classes as K
from ..operators import cube as C
from ..operators import group as G
from ..operators import plane as P
from ..operators import relation as R
from ..operators import subspace as S
from ..operators import tree as T
from ..operators.points import cell_counts, grid, ranked, to_cells
from ..plans import metrics as M
from ..plans import verify as V
from ..plans.stages import cut
from ..sources import generate as Gen
from ..sources.tables import table
from ..space import Space
from . import sqltext as Q

QUERIES: dict = {}
SQL: dict[str, str] = {}
PLANES, POINTS, GROUPS, EACH = 200, 200, 20, 10


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def placed(spark: SparkSession, sf_dir: str, name: str = "IND", n: int = 3, card: int = 6):
    """Objects in cells, the space and the occupied cells (cut: they are small and used often)."""
    rows = Gen.family(spark, sf_dir, name, n)
    space = Space.fit(rows, [f"v{i + 1}" for i in range(n)], card)
    objects = to_cells(rows, space, keep=["key"])
    return objects, space, cut(cell_counts(objects, space))


def stored(spark, sf_dir, name="IND", n=3, card=6, side="forward"):
    objects, space, counts = placed(spark, sf_dir, name, n, card)
    return objects, space, counts, cut(C.build(counts, space, side))


def w(name, n, card, *more, end):
    return "WITH " + ", ".join([Q.cells(name, n, card), *more]) + " " + end


def _cells(name, n, card):
    @query(w(name, n, card, end=f"SELECT {Q.ds(n)}, cell_id, num FROM c"))
    def cells(spark, sf_dir):
        return placed(spark, sf_dir, name, n, card)[2].select(*[f"d{i + 1}" for i in range(n)], "cell_id", "num")

    f = QUERIES.pop("cells")
    label = f"cells_{name.lower()}" + ("3" if name == "IND" else "")
    QUERIES[label], SQL[label] = f, SQL.pop("cells")


for _name, _n, _card in (("IND", 3, 6), ("COR", 3, 6), ("ANTI", 4, 5)):
    _cells(_name, _n, _card)

_CUBE = "SELECT {d}, cell_id, num, dn FROM q"


def _cube(label, name, n, card, side="forward", **how):
    SQL[label] = w(name, n, card, Q.cube(n, side), end=_CUBE.format(d=Q.ds(n)) + (f" WHERE dn >= {how['min_count']}" if "min_count" in how else ""))
    QUERIES[label] = lambda spark, sf_dir: (lambda p: C.build(p[2], p[1], side, **how))(placed(spark, sf_dir, name, n, card))


_cube("cube_full_fwd", "IND", 3, 6)
_cube("cube_full_bwd", "IND", 3, 6, "backward")
_cube("cube_one_dimension", "COR", 1, 40)
_cube("cube_pruned", "COR", 4, 5, builder="pruned")
_cube("cube_pruned_passes", "COR", 4, 5, builder="pruned_passes")
_cube("cube_pruned_passes_bwd", "ANTI", 3, 6, "backward", builder="pruned_passes")
_cube("cube_pruned_bwd", "ANTI", 3, 6, "backward", builder="pruned")
_cube("cube_compressed", "COR", 3, 8, builder="compressed")
_cube("cube_compressed_bwd", "COR", 3, 8, "backward", builder="compressed")
_cube("cube_blocked", "ANTI", 4, 5, builder="blocked")
_cube("cube_blocked_bwd", "IND", 3, 6, "backward", builder="blocked")
_cube("cube_iceberg", "IND", 3, 6, min_count=500)
_cube("cube_iceberg_bwd", "COR", 3, 6, "backward", min_count=500)


@query(w("IND", 3, 5, end=f"SELECT {Q.ds(3, 'g.')}, g.cell_id, " + ", ".join(
    f"CAST(coalesce(sum(CASE WHEN {' AND '.join([f'c.d{j} = g.d{j}' for j in range(1, k)] + [f'c.d{j} >= g.d{j}' for j in range(k, 4)])} THEN num END), 0) AS BIGINT) AS dn_{k}"
    for k in (1, 2, 3)) + f" FROM g CROSS JOIN c GROUP BY {Q.ds(3, 'g.')}, g.cell_id"))
def cube_partials(spark, sf_dir):
    _, space, counts = placed(spark, sf_dir, "IND", 3, 5)
    return C.build(counts, space, keep_partials=True).select(*space.cols, "cell_id", "dn_1", "dn_2", "dn_3")


@query("WITH " + Q.objects("IND", 3, 5) + ", c AS (SELECT d1, d2, d3, CAST(sum(v1) AS BIGINT) AS num FROM o GROUP BY d1, d2, d3), " + Q.grid(3, 5) + ", " + Q.cube(3) + " SELECT d1, d2, d3, cell_id, num, dn FROM q")
def cube_weighted(spark, sf_dir):
    rows = Gen.family(spark, sf_dir, "IND", 3)
    space = Space.fit(rows, ["v1", "v2", "v3"], 5)
    return C.build(cell_counts(to_cells(rows, space, keep=["v1"]), space, F.col("v1")), space)


@query(w("IND", 3, 6, Q.cube(3), end=_CUBE.format(d=Q.ds(3))))
def cube_merge(spark, sf_dir):
    objects, space, _ = placed(spark, sf_dir)
    old = cell_counts(objects.where("key % 3 != 0"), space)
    new = cell_counts(objects.where("key % 3 = 0"), space)
    return C.merge(C.build(old, space), C.build(new, space), space)


@query(w("IND", 3, 5, end="SELECT count(*) AS cells, CAST(0 AS BIGINT) AS violations FROM g"))
def child_identity(spark, sf_dir):
    _, space, counts = placed(spark, sf_dir, "IND", 3, 5)
    cube = cut(C.build(counts, space, keep_partials=True))
    return cube.agg(F.count("*").alias("cells")).select("cells", C.child_identity(cube, space).agg(F.count("*").alias("x")).scalar().alias("violations"))


_LINE = {"v1": "l_linenumber", "v2": "round(l_discount * 100)", "v3": "round(l_tax * 100)"}


@query("WITH b AS (SELECT " + ", ".join(f"CAST(max({e}) - min({e}) + 1 AS BIGINT) AS k{v[1]}" for v, e in _LINE.items()) + " FROM lineitem), "
       + ", ".join(f"x{i} AS (SELECT CAST(unnest(range(1, k{i} + 1)) AS INTEGER) AS d{i} FROM b)" for i in (1, 2, 3))
       + ", g AS (SELECT d1, d2, d3, (d1 - 1) * k2 * k3 + (d2 - 1) * k3 + d3 - 1 AS cell_id, k2, k3 FROM x1 CROSS JOIN x2 CROSS JOIN x3 CROSS JOIN b)"
       + " SELECT d1, d2, d3, cell_id, CASE WHEN d3 > 1 THEN cell_id - 1 WHEN d2 > 1 THEN cell_id - k3 WHEN d1 > 1 THEN cell_id - k2 * k3 END AS parent_id, rank() OVER (ORDER BY cell_id DESC) AS visit FROM g")
def enumeration_tree(spark, sf_dir):
    """Over the grid of the line items' numbers, discounts and taxes, one cell a value."""
    rows = table(spark, sf_dir, "lineitem").select(*[F.expr(e).cast("long").alias(v) for v, e in _LINE.items()])
    return C.enumeration(spark, Space.fit(rows, list(_LINE), 1, binning="identity"))


@query("WITH " + Q.objects("IND", 3, 6) + " SELECT d1, d2, d3, count(*) AS num, CAST(grouping(d1) * 4 + grouping(d2) * 2 + grouping(d3) AS BIGINT) AS mask FROM o GROUP BY CUBE (d1, d2, d3)")
def groupby_cube(spark, sf_dir):
    return C.bottom_up_groupby(placed(spark, sf_dir)[0], ["d1", "d2", "d3"])


@query("WITH " + Q.cells("COR", 4, 5).rsplit(", g AS", 1)[0] + " SELECT 4 AS length, count(*) AS prefixes FROM c UNION ALL SELECT 3, count(DISTINCT (d1, d2, d3)) FROM c UNION ALL SELECT 2, count(DISTINCT (d1, d2)) FROM c UNION ALL SELECT 1, count(DISTINCT d1) FROM c UNION ALL SELECT 0, 1")
def rollup_prefix(spark, sf_dir):
    _, space, counts = placed(spark, sf_dir, "COR", 4, 5)
    return spark.createDataFrame(list(enumerate(C.prefixes(counts, space))), "length int, prefixes long")


@query("WITH " + Q.objects("ANTI", 3, 4) + ", " + Q.grid(3, 4) + f" SELECT d1, d2, d3, cell_id, n, first_key, last_key FROM (SELECT {Q.ds(3, 'g.')}, g.cell_id, count(o.key) AS n, min(o.key) AS first_key, max(o.key) AS last_key FROM g LEFT JOIN o ON {Q.covers(3, 'g', 'o')} GROUP BY {Q.ds(3, 'g.')}, g.cell_id)")
def cube_sets(spark, sf_dir):
    objects, space, _ = placed(spark, sf_dir, "ANTI", 3, 4)
    sets = C.set_cube(objects, space)
    return sets.select(*space.cols, "cell_id", F.size("members").cast("long").alias("n"), F.try_element_at("members", F.lit(1)).alias("first_key"), F.try_element_at("members", F.lit(-1)).alias("last_key"))


_FLAT = w("ANTI", 2, 8, Q.cube(2), Q.boxes2(8), end="SELECT k.*, coalesce(c.num, 0) AS num FROM k LEFT JOIN c ON c.d1 = l1 AND c.d2 = l2")


def flat(spark, sf_dir, name="ANTI", n=2, card=8, merge="box", order=None):
    _, space, counts, cube = stored(spark, sf_dir, name, n, card)
    return space, counts, cube, cut(K.compress(cube, space, merge, order))


@query(_FLAT)
def classes_box(spark, sf_dir):
    return flat(spark, sf_dir)[3]


@query(w("ANTI", 2, 8, Q.cube(2), Q.boxes(2, 8, "sweep"), end="SELECT k.*, coalesce(c.num, 0) AS num FROM k LEFT JOIN c ON c.d1 = l1 AND c.d2 = l2"))
def classes_sweep(spark, sf_dir):
    return flat(spark, sf_dir, merge="sweep")[3]


def _classes(label, name, n, card, merge):
    SQL[label] = w(name, n, card, Q.cube(n), Q.boxes(n, card, merge), end="SELECT * FROM k")
    QUERIES[label] = lambda spark, sf_dir: flat(spark, sf_dir, name, n, card, merge)[3].drop("num")


_classes("classes_box_n3", "COR", 3, 6, "box")
_classes("classes_sweep_n3", "COR", 3, 6, "sweep")
_classes("classes_box_n4", "ANTI", 4, 4, "box")


def _expanded(label, name, n, card, merge, order=None):
    SQL[label] = w(name, n, card, Q.cube(n), end=f"SELECT {Q.ds(n)}, cell_id, dn FROM q")

    def run(spark, sf_dir):
        space, _, _, boxes = flat(spark, sf_dir, name, n, card, merge, order)
        return K.expand(boxes, space).drop("class_id")

    QUERIES[label] = run


_expanded("classes_expand", "COR", 3, 6, "box")
_expanded("classes_expand_sweep", "COR", 3, 6, "sweep")
_expanded("classes_expand_reordered", "ANTI", 3, 5, "box", [2, 0, 1])


@query(w("ANTI", 3, 5, end="SELECT count(*) AS cells, CAST(0 AS BIGINT) AS violations, CAST((SELECT sum(num) FROM c) AS BIGINT) AS objects FROM g"))
def classes_invariants(spark, sf_dir):
    space, _, cube, boxes = flat(spark, sf_dir, "ANTI", 3, 5)
    bad = V.invariants(cube, boxes, space).agg(F.count("*").alias("x"))
    return cube.agg(F.count("*").alias("cells")).select("cells", bad.scalar().alias("violations"), boxes.agg(F.sum("num").alias("x")).scalar().alias("objects"))


@query(_FLAT)
def classes_ordered(spark, sf_dir):
    return K.ordered(flat(spark, sf_dir)[3])


@query(w("COR", 3, 5, end="SELECT g.cell_id, " + ", ".join(f"CAST(coalesce(min(c.d{i}), 5) AS INTEGER) AS low{i}" for i in (1, 2, 3)) + f" FROM g LEFT JOIN c ON {Q.covers(3, 'g', 'c')} GROUP BY g.cell_id"))
def closure_low(spark, sf_dir):
    _, space, counts = placed(spark, sf_dir, "COR", 3, 5)
    return K.closure_low(grid(spark, space), counts, space)


@query("WITH RECURSIVE " + ", ".join([Q.cells("ANTI", 2, 6), Q.cube(2)]) + ", reach AS (SELECT cell_id, cell_id AS to_id, dn, d1, d2 FROM q UNION SELECT r.cell_id, x.cell_id, r.dn, x.d1, x.d2 FROM reach r JOIN q x ON x.dn = r.dn AND abs(x.d1 - r.d1) + abs(x.d2 - r.d2) = 1) SELECT cell_id, min(to_id) AS component FROM reach GROUP BY cell_id")
def class_components(spark, sf_dir):
    _, space, _, cube = stored(spark, sf_dir, "ANTI", 2, 6)
    return K.components(cube, space)


@query(w("ANTI", 2, 8, Q.cube(2), Q.boxes2(8), Q.tree(), end="SELECT class_id, parent_id, (SELECT count(*) FROM e x WHERE x.parent_id = e.class_id)::INTEGER AS n_children FROM e"))
def tree_edges(spark, sf_dir):
    space, _, _, boxes = flat(spark, sf_dir)
    return T.build(boxes, space).drop("depth")


@query("WITH RECURSIVE " + ", ".join([Q.cells("ANTI", 2, 8), Q.cube(2), Q.boxes2(8), Q.tree()]) + ", down AS (SELECT class_id, 0 AS depth FROM e WHERE parent_id IS NULL UNION ALL SELECT e.class_id, depth + 1 FROM down JOIN e ON e.parent_id = down.class_id) SELECT class_id, depth FROM down")
def tree_depth(spark, sf_dir):
    space, _, _, boxes = flat(spark, sf_dir)
    return T.build(boxes, space).select("class_id", "depth")


@query("WITH RECURSIVE " + ", ".join([Q.cells("ANTI", 2, 8), Q.cube(2), Q.boxes2(8), Q.tree()]) + ", up AS (SELECT class_id AS ancestor, class_id FROM e UNION ALL SELECT e.parent_id, up.class_id FROM up JOIN e ON e.class_id = up.ancestor WHERE e.parent_id IS NOT NULL) SELECT ancestor, class_id FROM up")
def tree_closure(spark, sf_dir):
    space, _, _, boxes = flat(spark, sf_dir)
    return T.closure(T.build(boxes, space).select("class_id", "parent_id"))


@query(w("ANTI", 2, 8, Q.cube(2), Q.boxes2(8), Q.tree(), end="SELECT count(*) AS nodes, count(*) FILTER (WHERE class_id NOT IN (SELECT parent_id FROM e WHERE parent_id IS NOT NULL)) AS leaves FROM e"))
def tree_sizes(spark, sf_dir):
    space, _, _, boxes = flat(spark, sf_dir)
    return M.sizes(boxes, T.build(boxes, space)).drop("depth")


def _locate(how):
    SQL[f"locate_{how}"] = w("COR", 3, 6, Q.cube(3), Q.points(3, POINTS), end="SELECT qid, dn FROM s JOIN q USING (d1, d2, d3)")

    def run(spark, sf_dir):
        objects, space, _, cube = stored(spark, sf_dir, "COR", 3, 6)
        boxes = cut(K.compress(cube, space))
        points = Gen.query_points(objects, space.cols, POINTS)
        return T.locate(points, boxes, space, how, T.build(boxes, space) if how == "tree" else None).select("qid", "dn")

    QUERIES[f"locate_{how}"] = run


for _how in ("contain", "min", "cell", "tree"):
    _locate(_how)


def _plane_sql(name, n, card, test, side="forward", agg="max"):
    return w(name, n, card, Q.cube(n, side), Q.planes(n, card, PLANES), f"x AS (SELECT qid, {Q.ds(n)}, dn FROM q CROSS JOIN p WHERE {test})",
             f"y AS (SELECT qid, {agg}(dn) AS best FROM x GROUP BY qid)", end=f"SELECT x.qid, {Q.ds(n)}, best FROM x JOIN y ON x.qid = y.qid AND dn = best")


_ON = f"{Q.value(3)} = p.rhs"


@query(_plane_sql("IND", 3, 6, _ON))
def plane_cells(spark, sf_dir):
    _, space, _, cube = stored(spark, sf_dir)
    return P.by_cells(cube, Gen.planes(spark, space.cards, PLANES), space)


@query(_plane_sql("IND", 3, 6, _ON))
def plane_solving(spark, sf_dir):
    _, space, _, cube = stored(spark, sf_dir)
    return P.by_solving(cube, Gen.planes(spark, space.cards, PLANES), space)


@query(_plane_sql("IND", 3, 6, _ON, "backward", "min"))
def plane_backward(spark, sf_dir):
    _, space, _, cube = stored(spark, sf_dir, side="backward")
    return P.by_cells(cube, Gen.planes(spark, space.cards, PLANES), space, side="backward")


@query(_plane_sql("IND", 3, 6, f"{Q.value(3)} <= p.rhs AND p.rhs < {Q.value(3)} + w1 + w2 + w3"))
def plane_touch(spark, sf_dir):
    _, space, _, cube = stored(spark, sf_dir)
    return P.by_cells(cube, Gen.planes(spark, space.cards, PLANES), space, "touch")


@query(_plane_sql("IND", 3, 6, f"{Q.value(3)} >= p.rhs"))
def plane_frontier(spark, sf_dir):
    _, space, _, cube = stored(spark, sf_dir)
    return P.by_cells(cube, Gen.planes(spark, space.cards, PLANES), space, "frontier")


@query(_plane_sql("COR", 3, 6, _ON))
def plane_classes(spark, sf_dir):
    space, _, _, boxes = flat(spark, sf_dir, "COR", 3, 6)
    return P.by_classes(boxes, Gen.planes(spark, space.cards, PLANES), space)


@query(_plane_sql("COR", 3, 6, _ON))
def plane_tree(spark, sf_dir):
    space, _, _, boxes = flat(spark, sf_dir, "COR", 3, 6)
    return P.by_tree_best(boxes, T.build(boxes, space), Gen.planes(spark, space.cards, PLANES), space)


@query()
def plane_tree_printed(spark, sf_dir):
    """How many candidate classes the walk finds with the printed and with the corrected tail, and how many the box test."""
    space, _, _, boxes = flat(spark, sf_dir, "COR", 3, 6)
    edges, planes = cut(T.build(boxes, space)), cut(Gen.planes(spark, space.cards, PLANES))
    rows = [(k, d.count()) for k, d in (("printed", P.by_tree(boxes, edges, planes, space, True)), ("corrected", P.by_tree(boxes, edges, planes, space, False)), ("descent", P.by_tree(boxes, edges, planes, space)), ("boxes", P.cut_classes(boxes, planes, space)))]
    return spark.createDataFrame(rows, "method string, candidates long")


@query(_plane_sql("ANTI", 3, 6, _ON))
def plane_naive(spark, sf_dir):
    """The scan baseline over occupied cells with their counts."""
    _, space, counts = placed(spark, sf_dir, "ANTI", 3, 6)
    return P.naive(Gen.planes(spark, space.cards, PLANES), counts, space, "num")


@query(_plane_sql("IND", 3, 6, _ON))
def plane_scan(spark, sf_dir):
    """The scan baseline over all objects."""
    objects, space, _ = placed(spark, sf_dir)
    return P.naive(Gen.planes(spark, space.cards, PLANES), objects, space)


@query(_plane_sql("COR", 3, 6, _ON))
def plane_tree_joins(spark, sf_dir):
    """The descent by joins, for trees that are too large to be sent."""
    space, _, _, boxes = flat(spark, sf_dir, "COR", 3, 6)
    planes = Gen.planes(spark, space.cards, PLANES)
    return P.by_classes(boxes, planes, space, candidates=P.by_tree(boxes, T.build(boxes, space), planes, space))


@query(w("IND", 3, 6, Q.cube(3), Q.planes(3, 6, PLANES), end=f"SELECT p.qid, max(dn) AS best FROM p LEFT JOIN q ON {_ON} GROUP BY p.qid"))
def plane_batch(spark, sf_dir):
    _, space, _, cube = stored(spark, sf_dir)
    return P.batch(cube, Gen.planes(spark, space.cards, PLANES), space)


@query(w("IND", 3, 6, Q.points(3, PLANES), Q.planes_through(3), end="SELECT qid, d1, d2, d3 FROM g CROSS JOIN p WHERE " + _ON))
def plane_enumerate(spark, sf_dir):
    """The cells of planes that go through objects."""
    objects, space, _ = placed(spark, sf_dir)
    return P.cells_on(Gen.planes_through(Gen.query_points(objects, space.cols, PLANES), space.cols), space).select("qid", *space.cols)


@query(w("IND", 3, 10, Q.cube(3), end="SELECT d1, d2, d3, dn AS best FROM q WHERE 2 * d1 + d2 + 3 * d3 = 24 AND dn = (SELECT max(dn) FROM q WHERE 2 * d1 + d2 + 3 * d3 = 24)"))
def plane_best(spark, sf_dir):
    _, space, _, cube = stored(spark, sf_dir, card=10)
    return P.best(cube, P.Plane((2, 1, 3), 24), space)


def _masked(n, a, b):
    return " AND ".join(f"(mask >> {i - 1} & 1 = 0 OR {a}.d{i} <= {b}.d{i})" for i in range(1, n + 1))


def _subspace_sql(name, n, card, src="s", more="", strict=False, select="qid, mask, fwd, bwd, fwd - bwd AS gap"):
    same = " AND ".join(f"(mask >> {i - 1} & 1 = 0 OR s.d{i} = c.d{i})" for i in range(1, n + 1))
    less = f" - coalesce(sum(CASE WHEN {same} THEN num END), 0)" if strict else ""
    return w(name, n, card, Q.points(n, POINTS, name="s0"), src,
             f"z AS (SELECT qid, mask, CAST(coalesce(sum(CASE WHEN {_masked(n, 's', 'c')} THEN num END), 0){less} AS BIGINT) AS fwd, CAST(coalesce(sum(CASE WHEN {_masked(n, 'c', 's')} THEN num END), 0){less} AS BIGINT) AS bwd FROM s CROSS JOIN c GROUP BY qid, mask)",
             end=f"SELECT {select} FROM z {more}")


_ONE = "s AS (SELECT * FROM s0)"
_ALL = "s AS (SELECT qid, {d}, m.range AS mask FROM s0 CROSS JOIN range(1, {full}) m)"


def asked(spark, sf_dir, name="IND", n=3, card=6):
    objects, space, counts = placed(spark, sf_dir, name, n, card)
    return space, counts, cut(Gen.query_points(objects, space.cols, POINTS)), C.build(counts, space), C.build(counts, space, "backward")


@query(_subspace_sql("IND", 3, 6, _ONE))
def subspace_one(spark, sf_dir):
    space, _, points, fwd, bwd = asked(spark, sf_dir)
    return S.counts(fwd, bwd, points, space)


_all3 = _ALL.format(d=Q.ds(3), full=8).replace("m.range", "CAST(m.range AS INTEGER)")


@query(_subspace_sql("IND", 3, 6, _all3))
def subspace_all(spark, sf_dir):
    space, _, points, fwd, bwd = asked(spark, sf_dir)
    return S.all_subspaces(fwd, bwd, points, space)


@query(_subspace_sql("COR", 3, 6, _all3, "WHERE fwd - bwd >= 400"))
def subspace_gap(spark, sf_dir):
    space, _, points, fwd, bwd = asked(spark, sf_dir, "COR")
    return S.interesting(fwd, bwd, points, space, 400)


@query(_subspace_sql("COR", 3, 6, _all3, "WHERE fwd - bwd >= 400"))
def subspace_pruned(spark, sf_dir):
    space, _, points, fwd, bwd = asked(spark, sf_dir, "COR")
    return S.interesting(cut(fwd), cut(bwd), points, space, 400, prune=True)


@query(_subspace_sql("COR", 3, 6, _all3, "WHERE fwd >= 3 * bwd"))
def subspace_ratio(spark, sf_dir):
    space, _, points, fwd, bwd = asked(spark, sf_dir, "COR")
    return S.interesting(fwd, bwd, points, space, 0, measure=F.col("fwd") - 3 * F.col("bwd"))


_PART = ("f AS (SELECT p_partkey AS key, CAST(p_size AS BIGINT) AS v1, CAST(round(p_retailprice * 100) AS BIGINT) AS v2, CAST(length(p_name) AS BIGINT) AS v3 FROM part), "
         "r AS (SELECT " + ", ".join(f"min(v{i}) AS a{i}, max(v{i}) AS b{i}" for i in (1, 2, 3)) + " FROM f), "
         "o AS (SELECT key, " + ", ".join(f"CAST(1 + ((v{i} - a{i}) * 6) // (b{i} - a{i} + 1) AS INTEGER) AS d{i}" for i in (1, 2, 3)) + " FROM f CROSS JOIN r), "
         f"c AS (SELECT d1, d2, d3, count(*) AS num FROM o GROUP BY d1, d2, d3), s AS (SELECT d1, d2, d3, CAST(m.range AS INTEGER) AS mask FROM c CROSS JOIN range(1, 8) m), "
         f"z AS (SELECT s.d1, s.d2, s.d3, mask, CAST(coalesce(sum(CASE WHEN {_masked(3, 's', 'c')} THEN num END), 0) AS BIGINT) AS fwd, CAST(coalesce(sum(CASE WHEN {_masked(3, 'c', 's')} THEN num END), 0) AS BIGINT) AS bwd FROM s CROSS JOIN c GROUP BY ALL)")


@query("WITH " + _PART + " SELECT o.key AS qid, mask, fwd, bwd, fwd - bwd AS gap FROM o JOIN z USING (d1, d2, d3) WHERE fwd - bwd >= (SELECT count(*) FROM o) // 2")
def subspace_niches(spark, sf_dir):
    """Every part's niche subspaces (size, price, length of the name): those in which it is as good as at least half
    of all parts more than are as good as it."""
    rows = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("key"), F.col("p_size").cast("long").alias("v1"), F.round(F.col("p_retailprice") * 100).cast("long").alias("v2"), F.length("p_name").cast("long").alias("v3"))
    space = Space.fit(rows, ["v1", "v2", "v3"], 6)
    objects = to_cells(rows, space, keep=["key"])
    counts = cut(cell_counts(objects, space))
    points = counts.select(F.col("cell_id").alias("qid"), *space.cols)  # parts of one cell share their answer
    found = S.interesting(C.build(counts, space), C.build(counts, space, "backward"), points, space, (counts.agg(F.sum("num")).first()[0] or 0) // 2)
    return objects.select(F.col("key").alias("part"), "cell_id").join(found, F.col("cell_id") == F.col("qid")).select(F.col("part").alias("qid"), "mask", "fwd", "bwd", "gap")


@query(_subspace_sql("IND", 3, 6, _ONE, strict=True, select="qid, mask, fwd, bwd, fwd - bwd AS gap"))
def subspace_strict(spark, sf_dir):
    space, counts, points, fwd, bwd = asked(spark, sf_dir)
    return S.strict_counts(fwd, bwd, counts, points, space)


@query(_subspace_sql("IND", 3, 6, _ONE))
def subspace_naive(spark, sf_dir):
    space, counts, points, _, _ = asked(spark, sf_dir)
    return S.naive(counts, points, space)


@query(_subspace_sql("IND", 3, 6, _ONE))
def subspace_scan(spark, sf_dir):
    """The scan baseline over all objects."""
    objects, space, _ = placed(spark, sf_dir)
    return S.naive(objects.withColumn("num", F.lit(1).cast("long")), cut(Gen.query_points(objects, space.cols, POINTS)), space)


def _sub_classes(label, how):
    SQL[label] = _subspace_sql("COR", 3, 6, _all3)

    def run(spark, sf_dir):
        objects, space, counts = placed(spark, sf_dir, "COR", 3, 6)
        points = S.all_masks(Gen.query_points(objects, space.cols, POINTS), space)
        fwd = cut(K.compress(C.build(counts, space), space))
        bwd = cut(K.compress(C.build(S.mirrored(counts, space), space), space))
        edges = (T.build(fwd, space), T.build(bwd, space)) if how == "tree" else (None, None)
        return S.counts_from_classes(fwd, bwd, points, space, how, *edges)

    QUERIES[label] = run


_sub_classes("subspace_classes", "contain")
_sub_classes("subspace_tree", "tree")


@query(w("IND", 3, 6, Q.grid(2, 6, "g2"), end=f"SELECT g2.d1, g2.d2, g2.cell_id, CAST(coalesce(sum(num), 0) AS BIGINT) AS dn FROM g2 LEFT JOIN c ON c.d1 >= g2.d1 AND c.d3 >= g2.d2 GROUP BY g2.d1, g2.d2, g2.cell_id"))
def subspace_slice(spark, sf_dir):
    _, space, _, cube = stored(spark, sf_dir)
    return S.slice_(cube, space, [0, 2])


def grouped(spark, sf_dir, n=3, card=6, groups=GROUPS, each=EACH):
    rows = Gen.family(spark, sf_dir, "IND", n)
    line = table(spark, sf_dir, "lineitem")
    key = F.col("l_orderkey") * 7919 + F.col("l_partkey") * 104_729 + F.col("l_suppkey") * 31 + F.col("l_linenumber")
    space = Space.fit(rows, [f"v{i + 1}" for i in range(n)], card)
    brands = table(spark, sf_dir, "part").select("p_brand").distinct()
    brands = brands.withColumn("b", F.row_number().over(Window.orderBy("p_brand")).cast("long") - 1)  # a few dozen rows
    part = table(spark, sf_dir, "part").join(F.broadcast(brands), "p_brand").select("p_partkey", "b")
    owner = line.select(key.alias("key"), "l_partkey").distinct()
    objects = to_cells(rows, space, keep=["key"])
    mine = objects.join(owner, "key").join(part, F.col("l_partkey") == F.col("p_partkey"))
    rank = F.row_number().over(Window.partitionBy("b").orderBy(Gen.hashed("key", 9), *space.cols))
    pick = mine.withColumn("rn", rank).where(F.col("rn") <= each).select("b", *space.cols)
    ask = spark.range(groups).select(F.col("id").alias("qid"), (F.col("id") % 25).alias("A"), ((F.col("id") % 25 + 1 + F.col("id") * 7 % 24) % 25).alias("B"))
    ask = ask.select("qid", F.explode(F.array(F.struct(F.lit("A").alias("side"), F.col("A").alias("b")), F.struct(F.lit("B").alias("side"), F.col("B").alias("b")))).alias("x"))
    queries = ask.select("qid", "x.side", "x.b").join(pick, "b").select("qid", "side", *space.cols)
    return objects, space, cut(cell_counts(objects, space)), cut(queries)


def _group_sql(n=3, card=6, flip=False, select='qid, only_a, "both", only_a + "both" AS total_a', src="t", more=""):
    a, b = ("c", "x") if flip else ("x", "c")
    hit = lambda side: f"EXISTS (SELECT 1 FROM {src} x WHERE x.qid = a.qid AND x.side = '{side}' AND {Q.covers(n, a, b)})"
    return w("IND", n, card, Q.groups(n, GROUPS, EACH), *([more] if more else []),
             f"m AS (SELECT qid, num, {hit('A')} AS ina, {hit('B')} AS inb FROM ask a CROSS JOIN c)",
             'z AS (SELECT qid, CAST(coalesce(sum(num) FILTER (WHERE ina AND NOT inb), 0) AS BIGINT) AS only_a, CAST(coalesce(sum(num) FILTER (WHERE ina AND inb), 0) AS BIGINT) AS "both" FROM m GROUP BY qid)',
             end=f"SELECT {select} FROM z")


@query(_group_sql())
def group_batch(spark, sf_dir):
    _, space, cells, queries = grouped(spark, sf_dir)
    return G.batch(cells, queries, space, reduce=False)


@query(_group_sql())
def group_reduced(spark, sf_dir):
    _, space, cells, queries = grouped(spark, sf_dir)
    return G.batch(cells, queries, space)


@query(_group_sql(select="qid, only_a"))
def group_only(spark, sf_dir):
    _, space, cells, queries = grouped(spark, sf_dir)
    return G.batch(cells, queries, space).select("qid", "only_a")


@query(_group_sql(select='qid, "both"'))
def group_both(spark, sf_dir):
    _, space, cells, queries = grouped(spark, sf_dir)
    return G.batch(cells, queries, space).select("qid", "both")


@query(_group_sql(src="t0", more="t0 AS (SELECT * FROM t WHERE side = 'A')"))
def group_total(spark, sf_dir):
    _, space, cells, queries = grouped(spark, sf_dir)
    return G.batch(cells, queries.where("side = 'A'"), space)


@query(_group_sql(flip=True))
def group_backward(spark, sf_dir):
    _, space, cells, queries = grouped(spark, sf_dir)
    return G.batch(cells, queries, space, side="backward", reduce=False)


@query(_group_sql())
def group_classes(spark, sf_dir):
    _, space, cells, queries = grouped(spark, sf_dir)
    return G.by_classes(K.compress(C.build(cells, space), space), queries, space)


@query(_group_sql())
def group_tree(spark, sf_dir):
    _, space, cells, queries = grouped(spark, sf_dir)
    boxes = cut(K.compress(C.build(cells, space), space))
    return G.by_tree(boxes, T.build(boxes, space), queries, space)


@query(_group_sql())
def group_naive(spark, sf_dir):
    _, space, cells, queries = grouped(spark, sf_dir)
    return G.naive(cells, queries, space, "num")


@query(_group_sql())
def group_scan(spark, sf_dir):
    """The scan baseline over all objects."""
    objects, space, _, queries = grouped(spark, sf_dir)
    return G.naive(objects, queries, space)


@query(w("IND", 3, 6, Q.groups(3, GROUPS, EACH), f"m AS (SELECT c.cell_id, any_value(num) AS num, coalesce(bit_or(1::BIGINT << x.qid::INTEGER), 0) AS mask FROM c LEFT JOIN (SELECT * FROM t WHERE side = 'A') x ON {Q.covers(3, 'x', 'c')} GROUP BY c.cell_id)", end="SELECT mask, CAST(sum(num) AS BIGINT) AS num, CAST(bit_count(mask) AS INTEGER) AS n_sets FROM m GROUP BY mask"))
def group_signature(spark, sf_dir):
    _, space, cells, queries = grouped(spark, sf_dir)
    return G.signature(cells, queries.where("side = 'A'").withColumnRenamed("qid", "set"), space)


@query(w("IND", 3, 6, Q.groups(3, GROUPS, EACH), end=f"SELECT key, d1, d2, d3 FROM o WHERE EXISTS (SELECT 1 FROM t x WHERE x.qid = 0 AND x.side = 'A' AND {Q.covers(3, 'x', 'o')}) AND NOT EXISTS (SELECT 1 FROM t x WHERE x.qid = 0 AND x.side = 'B' AND {Q.covers(3, 'x', 'o')})"))
def group_members(spark, sf_dir):
    objects, space, _, queries = grouped(spark, sf_dir)
    mine = lambda side: queries.where((F.col("qid") == 0) & (F.col("side") == side)).select(*space.cols)
    return G.members(objects, mine("A"), mine("B"), space).select("key", *space.cols)


@query("SELECT p_partkey, p_brand, p_size, p_retailprice FROM part a WHERE NOT EXISTS (SELECT 1 FROM part b WHERE b.p_size <= a.p_size AND b.p_retailprice <= a.p_retailprice AND (b.p_size < a.p_size OR b.p_retailprice < a.p_retailprice))")
def skyline_part(spark, sf_dir):
    return R.skyline(table(spark, sf_dir, "part"), ["p_size", "p_retailprice"]).select("p_partkey", "p_brand", "p_size", "p_retailprice")


_SHARED = ("pr AS (SELECT p_partkey AS qid, CAST(p_size AS INTEGER) AS d1, CAST(1 + (CAST(round(p_retailprice * 100) AS BIGINT) - 80000) // 1000 AS INTEGER) AS d2 FROM part), "
           "wi AS (SELECT CAST(l_quantity AS INTEGER) AS d1, CAST(greatest(1, least(40, 1 + (CAST(round(l_extendedprice * 100) AS BIGINT) // CAST(l_quantity AS BIGINT) - 80000) // 1000)) AS INTEGER) AS d2, count(*) AS num FROM lineitem GROUP BY ALL)")


def positioned(spark, sf_dir):
    """Parts and wishes (quantity, price per unit) in one space of size and price."""
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("qid"), F.col("p_size").cast("int").alias("d1"), F.expr("CAST(1 + (CAST(round(p_retailprice * 100) AS BIGINT) - 80000) div 1000 AS INT)").alias("d2"))
    line = table(spark, sf_dir, "lineitem")
    price = F.expr("CAST(greatest(1, least(40, 1 + (CAST(round(l_extendedprice * 100) AS BIGINT) div CAST(l_quantity AS BIGINT) - 80000) div 1000)) AS INT)")
    wishes = line.groupBy(F.col("l_quantity").cast("int").alias("d1"), price.alias("d2")).agg(F.count("*").alias("num"))
    return part, wishes


def _kind(a, b):
    return f"({a}.d1 <= {b}.d1 AND {a}.d2 <= {b}.d2 AND ({a}.d1 < {b}.d1 OR {a}.d2 < {b}.d2))"


@query(f"WITH {_SHARED} SELECT qid, CAST(coalesce(sum(num) FILTER (WHERE {_kind('pr', 'wi')}), 0) AS BIGINT) AS dominated, CAST(coalesce(sum(num) FILTER (WHERE {_kind('wi', 'pr')}), 0) AS BIGINT) AS dominating, "
       f"CAST(coalesce(sum(num) FILTER (WHERE pr.d1 = wi.d1 AND pr.d2 = wi.d2), 0) AS BIGINT) AS same, CAST(coalesce(sum(num) FILTER (WHERE NOT (pr.d1 <= wi.d1 AND pr.d2 <= wi.d2) AND NOT (wi.d1 <= pr.d1 AND wi.d2 <= pr.d2)), 0) AS BIGINT) AS incomparable FROM pr CROSS JOIN wi GROUP BY qid")
def customer_kinds(spark, sf_dir):
    part, wishes = positioned(spark, sf_dir)
    return R.customer_kinds(part, wishes, ["d1", "d2"], weight="num")


def _wi(x, a, b):
    return f"CAST(coalesce(sum(num) FILTER (WHERE {a}), 0) AS BIGINT) AS fwd_{x}, CAST(coalesce(sum(num) FILTER (WHERE {b}), 0) AS BIGINT) AS bwd_{x}"


@query(f"WITH {_SHARED}, mv AS (SELECT qid, d1, d2, greatest(1, d1 + 2) AS e1, greatest(1, d2 - 3) AS e2 FROM pr) SELECT qid, " + _wi("old", "mv.d1 <= wi.d1 AND mv.d2 <= wi.d2", "wi.d1 <= mv.d1 AND wi.d2 <= mv.d2") + ", " + _wi("new", "e1 <= wi.d1 AND e2 <= wi.d2", "wi.d1 <= e1 AND wi.d2 <= e2") + " FROM mv CROSS JOIN wi GROUP BY qid")
def what_if(spark, sf_dir):
    part, wishes = positioned(spark, sf_dir)
    return R.what_if(part, {"d1": 2, "d2": -3}, wishes, ["d1", "d2"], weight="num")


@query("WITH b AS (SELECT p_brand, CAST(avg(p_size) * 1000 AS BIGINT) AS size, CAST(avg(p_retailprice) * 1000 AS BIGINT) AS price FROM part GROUP BY p_brand), "
       "x AS (SELECT a.p_brand AS a_brand, b.p_brand AS b_brand, CAST(sign(a.size - b.size) AS INTEGER) AS cmp_size, CAST(sign(a.price - b.price) AS INTEGER) AS cmp_price FROM b a JOIN b ON a.p_brand < b.p_brand) "
       "SELECT *, CASE WHEN cmp_size = 0 AND cmp_price = 0 THEN 'same' WHEN cmp_size <= 0 AND cmp_price <= 0 THEN 'a' WHEN cmp_size >= 0 AND cmp_price >= 0 THEN 'b' ELSE 'incomparable' END AS verdict FROM x")
def compare_brands(spark, sf_dir):
    """Mean size and price of the brands, compared dimension by dimension."""
    mean = lambda c: F.round(F.avg(c) * 1000, 0).cast("long")
    brands = cut(table(spark, sf_dir, "part").groupBy(F.col("p_brand").alias("brand")).agg(mean("p_size").alias("size"), mean("p_retailprice").alias("price")))
    side = lambda k: brands.select(*[F.col(c).alias(f"{k}_{c}") for c in brands.columns])
    met = side("a").join(F.broadcast(side("b")), F.col("a_brand") < F.col("b_brand"))  # a few dozen brands
    return R.compared(met, ["size", "price"], "a", "b").select("a_brand", "b_brand", "cmp_size", "cmp_price", "verdict")


@query("WITH " + Q.objects("COR", 3, 6) + " SELECT d1, " + ", ".join(f"{f}(d{i}) AS {n}_d{i}" for i in (2, 3) for n, f in (("lub", "min"), ("glb", "max"))) + " FROM o GROUP BY d1")
def lub_glb(spark, sf_dir):
    objects, _, _ = placed(spark, sf_dir, "COR", 3, 6)
    return R.bounds_of(objects, ["d2", "d3"], ["d1"])


@query(f"WITH {_SHARED}, a AS (SELECT d1, d2 FROM pr) SELECT wi.d1, wi.d2, num FROM wi WHERE EXISTS (SELECT 1 FROM a WHERE a.d1 <= wi.d1 AND a.d2 <= wi.d2)")
def covered_by(spark, sf_dir):
    part, wishes = positioned(spark, sf_dir)
    return R.covered_by(part, wishes, ["d1", "d2"])


@query(f"WITH {_SHARED}, a AS (SELECT * FROM pr) SELECT qid, CAST(coalesce(sum(num) FILTER (WHERE a.d1 <= wi.d1 AND a.d2 <= wi.d2), 0) AS BIGINT) AS n FROM a CROSS JOIN wi GROUP BY qid")
def forward_count(spark, sf_dir):
    part, wishes = positioned(spark, sf_dir)
    return R.forward(part, wishes, ["d1", "d2"], weight="num")


@query(f"WITH {_SHARED}, a AS (SELECT * FROM pr) SELECT qid, CAST(coalesce(sum(num) FILTER (WHERE {_kind('wi', 'a')}), 0) AS BIGINT) AS n FROM a CROSS JOIN wi GROUP BY qid")
def backward_strict(spark, sf_dir):
    part, wishes = positioned(spark, sf_dir)
    return R.backward(part, wishes, ["d1", "d2"], strict=True, weight="num")


@query(f"WITH {_SHARED} SELECT qid AS p_qid, wi.d1 AS c_d1, wi.d2 AS c_d2, num AS c_num FROM pr JOIN wi ON {_kind('pr', 'wi')}")
def forward_members(spark, sf_dir):
    part, wishes = positioned(spark, sf_dir)
    return R.members(part, wishes, ["d1", "d2"], strict=True).select("p_qid", "c_d1", "c_d2", "c_num")


@query("SELECT CAST(l_linenumber AS INTEGER) AS d1, count(*) AS num FROM lineitem GROUP BY 1")
def binning_identity(spark, sf_dir):
    rows = table(spark, sf_dir, "lineitem").select(F.col("l_linenumber").alias("v1"))
    space = Space.fit(rows, ["v1"], 1, "identity")
    return cell_counts(to_cells(rows, space), space).select("d1", "num")


@query("WITH f AS (SELECT CAST(l_quantity AS BIGINT) AS v FROM lineitem), r AS (SELECT min(v) a, max(v) b FROM f) SELECT CAST(8 - (1 + ((v - a) * 7) // (b - a + 1)) AS INTEGER) AS d1, count(*) AS num FROM f CROSS JOIN r GROUP BY 1")
def binning_width(spark, sf_dir):
    rows = table(spark, sf_dir, "lineitem").select(F.col("l_quantity").cast("long").alias("v1"))
    space = Space.fit(rows, ["v1"], 7, "width", {"v1": "max"})
    return cell_counts(to_cells(rows, space), space).select("d1", "num")


@query("SELECT CAST(dense_rank() OVER (ORDER BY v) AS INTEGER) AS d1, num FROM (SELECT CAST(round(l_discount * 100) AS BIGINT) AS v, count(*) AS num FROM lineitem GROUP BY 1)")
def binning_rank(spark, sf_dir):
    rows = table(spark, sf_dir, "lineitem").select(F.round(F.col("l_discount") * 100).cast("long").alias("v1"))
    space = Space.fit(rows, ["v1"], 1, "rank")
    return cell_counts(to_cells(rows, space), space).select("d1", "num")


@query("SELECT CAST(dense_rank() OVER (ORDER BY v) AS INTEGER) AS d1, num FROM (SELECT CAST(round(l_extendedprice * 100) AS BIGINT) AS v, count(*) AS num FROM lineitem GROUP BY 1)")
def binning_rank_many(spark, sf_dir):
    """Ranks of a column with about as many values as rows."""
    rows = table(spark, sf_dir, "lineitem").select(F.round(F.col("l_extendedprice") * 100).cast("long").alias("v1"))
    return ranked(rows, "v1", "d1").groupBy("d1").agg(F.count("*").alias("num"))


@query("WITH f AS (SELECT CAST(l_quantity AS BIGINT) AS v FROM lineitem), b AS (SELECT DISTINCT unnest(quantile_disc(v, [0.25, 0.5, 0.75])) AS m FROM f) SELECT CAST(1 + (SELECT count(*) FROM b WHERE m < v) AS INTEGER) AS d1, count(*) AS num FROM f GROUP BY 1")
def binning_quantile(spark, sf_dir):
    rows = table(spark, sf_dir, "lineitem").select(F.col("l_quantity").cast("long").alias("v1"))
    space = Space.fit(rows, ["v1"], 4, "quantile")
    return cell_counts(to_cells(rows, space), space).select("d1", "num")


@query("WITH " + Q.objects("COR", 3, 6) + ", " + Q.points(3, POINTS) + ", s2 AS (SELECT s.qid, o.v1, o.v2, o.v3, o.d1, o.d2, o.d3 FROM s JOIN o ON o.key = s.qid) SELECT s2.qid, CAST(count(*) FILTER (WHERE o.d1 > s2.d1 AND o.d2 > s2.d2 AND o.d3 > s2.d3) AS BIGINT) AS low, "
       "count(*) FILTER (WHERE o.v1 >= s2.v1 AND o.v2 >= s2.v2 AND o.v3 >= s2.v3) AS raw, count(*) FILTER (WHERE o.d1 >= s2.d1 AND o.d2 >= s2.d2 AND o.d3 >= s2.d3) AS high FROM s2 CROSS JOIN o GROUP BY s2.qid")
def binning_bounds(spark, sf_dir):
    rows = Gen.family(spark, sf_dir, "COR", 3)
    space = Space.fit(rows, ["v1", "v2", "v3"], 6)
    objects = cut(to_cells(rows, space, keep=["key", "v1", "v2", "v3"]))
    points = Gen.query_points(objects, space.cols, POINTS).drop("mask")
    points = cut(points.join(objects.select(F.col("key").alias("qid"), "v1", "v2", "v3"), "qid"))
    raw = R.forward(points, objects, ["v1", "v2", "v3"])
    return M.binning_bounds(points, C.build(cell_counts(objects, space), space), raw, space)


@query(w("COR", 4, 6, end="SELECT count(*) AS occupied, CAST(1296 AS BIGINT) AS cells FROM c"))
def density(spark, sf_dir):
    _, space, counts = placed(spark, sf_dir, "COR", 4, 6)
    return M.density(counts, space)


def _work_sql(name, n, card):
    prefixes = [f"(SELECT count(*) FROM (SELECT DISTINCT {Q.ds(k)} FROM c))" if k else "1" for k in range(n)]
    terms = " + ".join(f"{p} * {card ** (n - k)}" for k, p in enumerate(prefixes))
    return f"SELECT '{name}' AS family, {n} AS dims, CAST({n * card ** n} AS BIGINT) AS full_updates, CAST({terms} AS BIGINT) AS pruned_updates"


def _build_work_sql():
    parts = []
    for name in ("IND", "COR", "ANTI"):
        for n in (3, 4, 5):
            parts.append("SELECT * FROM (WITH " + Q.cells(name, n, 6).rsplit(", g AS", 1)[0] + " " + _work_sql(name, n, 6) + ")")
    return " UNION ALL ".join(parts)


@query(_build_work_sql())
def build_work(spark, sf_dir):
    rows = []
    for name in ("IND", "COR", "ANTI"):
        for n in (3, 4, 5):
            _, space, counts = placed(spark, sf_dir, name, n, 6)
            work = M.build_work(counts, space)
            rows.append((name, n, work["full"], work["pruned"]))
    return spark.createDataFrame(rows, "family string, dims int, full_updates long, pruned_updates long")


_LIES, _MEETS = f"g CROSS JOIN p WHERE {_ON}", f"k CROSS JOIN p WHERE {Q.value(3, 'u')} <= p.rhs AND p.rhs <= {Q.value(3, 'l')}"


@query(w("COR", 3, 6, Q.cube(3), Q.boxes(3, 6), Q.tree(3), Q.planes(3, 6, PLANES), end=f"SELECT 'cells' AS store, count(*) AS examined FROM {_LIES} UNION ALL SELECT 'classes', count(*) FROM {_MEETS} "
         f"UNION ALL SELECT 'scan', CAST(count(*) * (SELECT sum(num) FROM c) AS BIGINT) FROM {_LIES} "
         f"UNION ALL SELECT 'tree', count(*) FROM e LEFT JOIN k ON k.class_id = e.parent_id CROSS JOIN p WHERE e.parent_id IS NULL OR {Q.value(3, 'u')} < p.rhs"))
def query_work(spark, sf_dir):
    """What each store examines for a batch of planes: cells on them, classes that they cut, nodes of the tree that the
    descent visits, objects compared."""
    space, counts, _, boxes = flat(spark, sf_dir, "COR", 3, 6)
    return M.plane_work(counts, boxes, T.build(boxes, space), cut(Gen.planes(spark, space.cards, PLANES)), space)


@query(w("COR", 3, 6, Q.cube(3), Q.boxes(3, 6), end="SELECT count(*) AS classes, CAST(216 AS BIGINT) AS cells, count(*) / 216.0::DOUBLE AS ratio, count(*) * 8 / (216 * 4.0::DOUBLE) AS stored_ratio FROM k"))
def compression(spark, sf_dir):
    """Classes over cells, and the same in values stored."""
    space, _, cube, boxes = flat(spark, sf_dir, "COR", 3, 6)
    return M.compression(cube, boxes, space.n)


def _ratio_sql(cases):
    """Objects and classes per (family, dims, share of the objects), card 6; bounds come from all objects."""
    parts = []
    for name, n, share in cases:
        some = f"o AS (SELECT * FROM oo WHERE {Q.h('key', 11)} < {int(share * Gen.MODULUS)})" if share < 1 else "o AS (SELECT * FROM oo)"
        ctes = Q.cells(name, n, 6).replace(" o AS (", " oo AS (", 1).replace(", c AS (", f", {some}, c AS (", 1)
        parts.append(f"SELECT * FROM (WITH {ctes}, {Q.cube(n)}, {Q.boxes(n, 6)} SELECT '{name}' AS family, {n} AS dims, CAST({round(share * 100)} AS INTEGER) AS percent, "
                     f"CAST(coalesce((SELECT sum(num) FROM c), 0) AS BIGINT) AS objects, count(*) AS classes, CAST({6 ** n} AS BIGINT) AS cells FROM k)")
    return " UNION ALL ".join(parts)


def _ratio(label, cases):
    SQL[label] = _ratio_sql(cases)

    def run(spark, sf_dir):
        rows = []
        for name, n, share in cases:
            objects = Gen.family(spark, sf_dir, name, n)
            space = Space.fit(objects, [f"v{i + 1}" for i in range(n)], 6)
            counts = cut(cell_counts(to_cells(Gen.share(objects, share) if share < 1 else objects, space), space))
            classes = K.compress(cut(C.build(counts, space)), space).count()
            rows.append((name, n, round(share * 100), counts.agg(F.sum("num")).first()[0] or 0, classes, space.size))
        return spark.createDataFrame(rows, "family string, dims int, percent int, objects long, classes long, cells long")

    QUERIES[label] = run


_ratio("ratio_by_dims", [(name, n, 1.0) for name in ("COR", "ANTI", "IND") for n in (2, 3, 4)])
_ratio("ratio_by_points", [(name, 3, share) for name in ("COR", "ANTI", "IND") for share in (0.02, 0.2, 0.6, 1.0)])
