"""Worked examples, invariants and randomised properties of the dominance methods."""

import itertools
import random

import pytest
from conftest import rows_of
from pyspark.sql import functions as F

from overgrid.operators import classes as K
from overgrid.operators import cube as C
from overgrid.operators import group as G
from overgrid.operators import plane as P
from overgrid.operators import relation as R
from overgrid.operators import subspace as S
from overgrid.operators import tree as T
from overgrid.operators.points import cell_counts, grid, to_cells
from overgrid.plans import choose, verify, workloads
from overgrid.sources import generate as Gen
from overgrid.space import Dimension, Space


def objects(spark, points, n):
    cols = ", ".join(f"d{i + 1} int" for i in range(n))
    return spark.createDataFrame([(k, *p) for k, p in enumerate(points)], f"key long, {cols}")


def brute(points, cards, side="forward"):
    better = (lambda c, p: all(a <= b for a, b in zip(c, p, strict=True))) if side == "forward" else (lambda c, p: all(a >= b for a, b in zip(c, p, strict=True)))
    return {c: sum(better(c, p) for p in points) for c in itertools.product(*[range(1, k + 1) for k in cards])}


def as_dict(cube, space, value="dn"):
    return {tuple(r[c] for c in space.cols): r[value] for r in cube.collect()}


CASES = [([], [3, 2]), ([(2,), (2,), (3,)], [4]), ([(1, 2)], [3, 3]), ([(1, 1, 1)], [1, 1, 1]),
         ([tuple(random.Random(7).randint(1, k) for k in (4, 3, 4)) for _ in range(3)], [4, 3, 4])]
rng = random.Random(5)
CASES += [([tuple(rng.randint(1, k) for k in cards) for _ in range(rng.randint(1, 12))], cards) for cards in ([5, 4], [3, 2, 4], [2, 3, 2, 3])]


@pytest.mark.parametrize("case", range(len(CASES)))
@pytest.mark.parametrize("side", ["forward", "backward"])
def test_builders_agree(spark, case, side):
    points, cards = CASES[case]
    space = Space.of(cards)
    counts = cell_counts(objects(spark, points, len(cards)), space)
    expected = brute(points, cards, side)
    for builder in ("full", "pruned", "compressed", "blocked"):
        assert as_dict(C.build(counts, space, side, builder), space) == expected, builder
    berg = as_dict(C.build(counts, space, side, min_count=2), space)
    assert berg == {c: v for c, v in expected.items() if v >= 2}


@pytest.mark.parametrize("case", range(2, len(CASES)))
def test_classes_and_tree(spark, case):
    points, cards = CASES[case]
    space = Space.of(cards)
    counts = cell_counts(objects(spark, points, len(cards)), space)
    cube = C.build(counts, space).cache()
    for merge in ("box", "sweep"):
        boxes = K.compress(cube, space, merge).cache()
        assert verify.invariants(cube, boxes, space).isEmpty()
        assert boxes.agg(F.sum("num")).first()[0] == len(points)
    edges = T.build(K.compress(cube, space), space).collect()
    roots = [e for e in edges if e["parent_id"] is None]
    assert len(roots) == 1 and roots[0]["class_id"] == 0
    assert all(e["parent_id"] < e["class_id"] for e in edges if e["parent_id"] is not None)


def test_merges_of_one_object(spark):
    space = Space.of([3, 3])
    cube = C.build(cell_counts(objects(spark, [(1, 2)], 2), space), space)
    box = lambda merge, order: {(r.u1, r.u2, r.l1, r.l2, r.dn) for r in K.compress(cube, space, merge, order).collect()}
    assert box("box", [1, 0]) == {(1, 1, 1, 2, 1), (2, 1, 3, 2, 0), (1, 3, 3, 3, 0)}
    both = {(1, 1, 1, 2, 1), (1, 3, 1, 3, 0), (2, 1, 3, 3, 0)}
    assert box("box", [0, 1]) == both and box("sweep", [0, 1]) == both
    assert len(box("sweep", [1, 0])) == 4


def test_notebooks(spark):
    rows = [("A1", 2.0, 2500), ("A2", 1.6, 2700), ("A3", 2.2, 2200), ("B4", 1.9, 2400), ("B5", 2.8, 2100), ("B6", 1.7, 2850)]
    df = spark.createDataFrame(rows, "model string, weight double, price int")
    assert {r.model for r in R.skyline(df, ["weight", "price"]).collect()} == {"A2", "A3", "B4", "B5"}
    a1, b4 = df.where("model = 'A1'").withColumnRenamed("model", "qid"), df.where("model = 'B4'")
    assert R.backward(a1, b4, ["weight", "price"], strict=True).first()["n"] == 1


def test_kinds_add_up_and_what_if(spark):
    space = Space.of([5, 5])
    wishes = objects(spark, [(rng.randint(1, 5), rng.randint(1, 5)) for _ in range(30)], 2)
    products = spark.createDataFrame([(1, 2, 3), (2, 5, 5), (3, 1, 1)], "qid long, d1 int, d2 int")
    for r in R.customer_kinds(products, wishes, space.cols).collect():
        assert r.dominated + r.dominating + r.same + r.incomparable == 30
    moved = {r.qid: r for r in R.what_if(products, {"d1": -1}, wishes, space.cols).collect()}
    assert moved[1].fwd_new >= moved[1].fwd_old and moved[1].bwd_new <= moved[1].bwd_old


def test_lattice_bounds(spark):
    for a, b in itertools.combinations(itertools.product(range(1, 4), range(1, 3)), 2):
        up = tuple(map(min, a, b))
        assert all(x <= y for x, y in zip(up, a, strict=True))
    rows = spark.createDataFrame([(1, 2, 3), (1, 3, 1)], "k int, d1 int, d2 int")
    assert rows_of(R.bounds_of(rows, ["d1", "d2"], ["k"])) == [(3, 3, 1, 2, 1)]


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_queries_agree(spark, seed):
    r = random.Random(seed)
    cards = [4, 3, 3]
    space = Space.of(cards)
    points = [tuple(r.randint(1, k) for k in cards) for _ in range(9)]
    counts = cell_counts(objects(spark, points, 3), space).cache()
    fwd, bwd = C.build(counts, space).cache(), C.build(counts, space, "backward").cache()
    boxes = K.compress(fwd, space).cache()
    edges = T.build(boxes, space).cache()
    planes = Gen.planes(spark, cards, 25, salt=seed).cache()
    truth = rows_of(P.by_cells(fwd, planes, space))
    assert rows_of(P.by_solving(fwd, planes, space)) == truth
    assert rows_of(P.by_classes(boxes, planes, space)) == truth
    assert rows_of(P.by_tree_best(boxes, edges, planes, space)) == truth
    assert rows_of(P.naive(planes, counts, space, "num")) == truth
    asked = S.all_masks(spark.createDataFrame([(1, 2, 2, 2), (2, 4, 1, 3)], "qid long, d1 int, d2 int, d3 int"), space)
    truth = rows_of(S.naive(counts, asked, space))
    assert rows_of(S.counts(fwd, bwd, asked, space)) == truth
    mirrored = K.compress(C.build(S.mirrored(counts, space), space), space).cache()
    assert rows_of(S.counts_from_classes(boxes, mirrored, asked, space)) == truth
    rows = [(q, s, *[r.randint(1, k) for k in cards]) for q in range(4) for s in "AB" for _ in range(3)] + [(9, "A", 1, 1, 1)]
    queries = spark.createDataFrame(rows, "qid long, side string, d1 int, d2 int, d3 int").cache()
    truth = rows_of(G.naive(counts, queries, space, "num"))
    for got in (G.batch(counts, queries, space), G.batch(counts, queries, space, reduce=False), G.by_classes(boxes, queries, space), G.by_tree(boxes, edges, queries, space)):
        assert rows_of(got) == truth


def test_space_edges(spark):
    rows = spark.createDataFrame([(1, None), (2, 7), (3, 9)], "key long, v1 long")
    assert to_cells(rows, Space.fit(rows, ["v1"], 3)).count() == 2
    worst = to_cells(rows, Space.fit(rows, ["v1"], 3, nulls="worst")).collect()
    assert max(r.d1 for r in worst) == 3 and len(worst) == 3
    with pytest.raises(Exception, match="null in v1"):
        to_cells(rows, Space.fit(rows, ["v1"], 3, nulls="error")).collect()
    with pytest.raises(ValueError, match="64 bits"):
        Space([Dimension(f"v{i}", 0, 9, 10_000) for i in range(5)])
    space = Space.of([4, 3, 4])
    for r in grid(spark, space).withColumn("again", space.encode()).collect():
        assert r.cell_id == r.again
    empty = rows.limit(0)
    assert cell_counts(to_cells(empty, Space.fit(empty, ["v1"], 3)), Space.of([3])).count() == 0
    with pytest.raises(ValueError, match="positive"):
        P.Plane((1, 0), 3)


def test_trends(spark):
    """Which family compresses best, how ratios and skipped work move: directions only, on the smallest tables."""
    sf = "/root/testdata/sf0.01"
    ratio = {(r[1], r[2]): r[6] for r in workloads.ratio_by_dims(spark, sf, (3, 4))}
    assert ratio["COR", 4] < ratio["ANTI", 4] < ratio["IND", 4]
    assert all(ratio[f, 4] <= ratio[f, 3] for f in workloads.FAMILIES)
    assert round(ratio["COR", 4] * 1296) == 219 and round(ratio["ANTI", 3] * 216) == 119
    work = {(r[1], r[2], r[3]): r[6] for r in workloads.skipped_work(spark, sf, (3, 4), (4, 8))}
    for f in ("COR", "ANTI"):
        assert work[f, 3, 6] < work[f, 4, 6] and work[f, 4, 4] < work[f, 4, 8]
        assert work["IND", 4, 6] < work[f, 4, 6]


def test_store_choice():
    stats = choose.Stats(objects=1_000_000, occupied=50_000, cells=100_000, classes=2_000, cube_stored=True)
    assert choose.choose(stats, 10, "subspace") == "cells"
    assert choose.choose(stats, 10, "plane") == "classes"
    assert choose.choose(choose.Stats(1_000, 100, 10**9), 1, "group") == "scan"
    assert choose.explain(stats, 10, "group").startswith("classes")
