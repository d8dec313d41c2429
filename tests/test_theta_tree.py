"""Theta aggregation by tiles, the broadcast tree and the blocked builders against brute force."""

import random

import pytest
from conftest import rows_of
from pyspark.sql import functions as F

from overgrid.operators import classes as K
from overgrid.operators import cube as C
from overgrid.operators import group as G
from overgrid.operators import plane as P
from overgrid.operators import relation as R
from overgrid.operators import theta
from overgrid.operators import tree as T
from overgrid.operators.points import cell_counts
from overgrid.operators.tree_index import TreeIndex
from overgrid.sources import generate as Gen
from overgrid.space import Space


def drawn(spark, n, count, top, seed, name="key"):
    rng = random.Random(seed)
    rows = [(i, *[rng.choice([rng.randint(1, top), 3]) for _ in range(n)]) for i in range(count)]
    return rows, spark.createDataFrame(rows, f"{name} long, " + ", ".join(f"d{k + 1} int" for k in range(n)))


@pytest.mark.parametrize("n, side, strict", [(1, "forward", False), (2, "backward", True), (3, "forward", True), (3, "backward", False)])
def test_tiles_equal_brute_force(spark, n, side, strict):
    dims = [f"d{k + 1}" for k in range(n)]
    asked, points = drawn(spark, n, 60, 9, 1, "qid")
    held, objects = drawn(spark, n, 150, 9, 2)
    aggs = {"total": (F.col("key"), "sum"), "low": (F.col("key"), "min"), "high": (F.col("key"), "max"), "bits": (F.expr("shiftleft(1L, CAST(key % 60 AS INT))"), "bit_or")}
    got = {r.qid: (r.total, r.low, r.high, r.bits) for r in theta.aggregated(points, objects, dims, aggs, side, strict, direct=0).collect()}
    for qid, *p in asked:
        met = [k for k, *c in held if all(a <= b for a, b in (zip(p, c) if side == "forward" else zip(c, p))) and not (strict and p == c)]
        bits = 0
        for k in met:
            bits |= 1 << k % 60
        assert got[qid] == ((sum(met), min(met), max(met), bits) if met else (None,) * 4)


def test_counts_without_a_broadcast_of_the_objects(spark, monkeypatch):
    asked, points = drawn(spark, 2, 80, 12, 3, "qid")
    held, objects = drawn(spark, 2, 200, 12, 4)
    expected = {q: (sum(a <= c and b <= d for _, c, d in held), sum(c <= a and d <= b and (a, b) != (c, d) for _, c, d in held)) for q, a, b in asked}
    monkeypatch.setattr(theta, "DIRECT", 0)
    made = R.backward(points, objects, ["d1", "d2"], strict=True)
    assert {r.qid: r.n for r in made.collect()} == {q: x[1] for q, x in expected.items()}
    assert "NestedLoop" not in made._jdf.queryExecution().toString()
    assert {r.qid: r.n for r in R.forward(points, objects, ["d1", "d2"]).collect()} == {q: x[0] for q, x in expected.items()}
    sky = {k for k, a, b in held if not any(c <= a and d <= b and (a, b) != (c, d) for _, c, d in held)}
    assert {r.key for r in R.skyline(objects, ["d1", "d2"]).collect()} == sky
    monkeypatch.setattr(theta, "small", lambda df: df)
    pairs = {(r.p_qid, r.c_key) for r in R.members(points, objects, ["d1", "d2"]).collect()}
    assert pairs == {(q, k) for q, a, b in asked for k, c, d in held if a <= c and b <= d}


def test_compare(spark):
    rows = spark.createDataFrame([(1, 2, 1, 2), (1, 2, 1, 3), (4, 4, 1, 2), (1, 5, 2, 2)], "a_x int, a_y int, b_x int, b_y int")
    assert [r.verdict for r in R.compared(rows, ["x", "y"], "a", "b").collect()] == ["same", "a", "b", "incomparable"]


@pytest.mark.parametrize("n, count, cards", [(2, 12, [7, 5]), (3, 25, [5, 4, 6]), (4, 8, [3, 4, 2, 3]), (3, 0, [3, 3, 3])])
def test_tree_index_and_blocks(spark, n, count, cards):
    rng = random.Random(n + count)
    space = Space.of(cards)
    rows = [tuple(rng.randint(1, c) for c in cards) for _ in range(count)]
    counts = cell_counts(spark.createDataFrame(rows, ", ".join(f"d{k + 1} int" for k in range(n))).withColumn("cell_id", space.encode()), space)
    cube = C.build(counts, space)
    truth = rows_of(cube)
    for builder in ("pruned", "blocked", "pruned_passes"):
        for lead in range(1, n) if builder != "pruned_passes" else [None]:
            made = C.build(counts, space, builder=builder) if lead is None else C.blocked(counts, space, lead=lead, prune=builder == "pruned")
            assert rows_of(made) == truth
    boxes = K.compress(cube, space)
    edges = T.build(boxes, space)
    planes = Gen.planes(spark, cards, 40)
    assert rows_of(P.by_tree_best(boxes, edges, planes, space)) == rows_of(P.by_cells(cube, planes, space))
    walked = {(r.qid, r.class_id) for r in P.by_tree(boxes, edges, planes, space).collect()}
    assert walked == {(r.qid, r.class_id) for r in P.cut_classes(boxes, planes, space).collect()}
    points = cube.select(F.col("cell_id").alias("qid"), *space.cols)
    assert rows_of(T.locate(points, boxes, space, "tree", edges)) == rows_of(T.locate(points, boxes, space, "contain"))
    asked = [(q, side, *[rng.randint(1, c) for c in cards]) for q in range(6) for side in "AB" for _ in range(rng.randint(0, 3))]
    asked = spark.createDataFrame(asked, "qid long, side string, " + ", ".join(f"d{k + 1} int" for k in range(n)))
    assert rows_of(G.by_tree(boxes, edges, asked, space)) == rows_of(G.batch(counts, asked, space))
    assert TreeIndex.of(boxes, edges, space, most=0) is None
