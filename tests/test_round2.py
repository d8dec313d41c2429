"""What the findings of round 2 were about, on small tables."""

import duckdb
import numpy as np
import pandas as pd
import pytest
from conftest import duck_rows, rows_of
from pyspark.sql import functions as F

from overgrid.operators import plane, scan, subspace
from overgrid.queries import registry
from overgrid.space import Space


def compared(spark, folder, name, **tables):
    """The query's rows and DuckDB's on tables written to ``folder``."""
    con = duckdb.connect()
    for table, df in tables.items():
        df.write.parquet(f"{folder}/{table}.parquet")
        con.sql(f"CREATE VIEW {table} AS SELECT * FROM '{folder}/{table}.parquet/*.parquet'")
    return sorted(rows_of(registry.queries()[name](spark, str(folder))), key=lambda r: tuple(map(str, r))), duck_rows(con, registry.oracle_sql()[name])


def test_lateral_keeps_its_order_over_partitions(spark, tmp_path):
    part = spark.range(0, 4_000, 1, 4).select(
        F.when(F.col("id") % 101 > 0, F.col("id")).alias("p_partkey"), F.when(F.col("id") % 11 > 0, F.concat(F.lit("b"), F.col("id") % 11)).alias("p_brand"),
        F.when(F.col("id") % 7 > 0, 50 - F.col("id") * 31 % 50).cast("int").alias("p_size"))
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        mine, theirs = compared(spark, tmp_path, "op_join_lateral", part=part)
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
    assert len(mine) == 10 and mine == theirs


def test_scans_count_like_brute_force_without_a_nested_loop(spark, monkeypatch):
    monkeypatch.setattr(scan, "BLOCK", 128)
    rng = np.random.default_rng(2)
    space = Space.of([3, 70, 5])
    cells = np.stack([rng.integers(1, k + 1, 1_000) for k in space.cards], 1)
    weights = rng.integers(-5, 1_000, 1_000)
    corners = np.stack([rng.integers(1, k + 1, 90) for k in space.cards], 1)
    covered = (corners[:, None, :] <= cells[None, :, :]).all(2)
    made = scan.Counters(corners)
    for part in np.split(np.arange(1_000), [0, 1, 65, 700]):
        made.add(cells[part], weights[part])
    assert (made.sums.view(np.int64) == (covered * weights).sum(1)).all()

    objects = spark.createDataFrame(pd.DataFrame(cells, columns=space.cols).assign(num=weights.clip(0))).repartition(3)
    asked = spark.createDataFrame(pd.DataFrame(corners, columns=space.cols).assign(qid=np.arange(90), mask=np.arange(90) % 7 + 1))
    got = subspace.naive(objects, asked, space)
    on = [[bool((q % 7 + 1) >> i & 1) for i in range(3)] for q in range(90)]
    sums = lambda f: [int((weights.clip(0) * np.all([f(corners[q][i], cells[:, i]) | (not on[q][i]) for i in range(3)], axis=0)).sum()) for q in range(90)]
    fwd, bwd = sums(lambda a, b: a <= b), sums(lambda a, b: a >= b)
    assert [(r.fwd, r.bwd, r.gap) for r in got.orderBy("qid").collect()] == [(a, b, a - b) for a, b in zip(fwd, bwd, strict=True)]
    planes = spark.createDataFrame([(0, [1, 2, 1], 40)], "qid long, weights array<int>, rhs int")
    for df in (got, plane.naive(planes, objects, space)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "NestedLoop" not in plan and "Cartesian" not in plan


def test_complete_streams_leave_nothing_in_the_driver(spark, sf):
    got = registry.queries()["stream_session"](spark, sf)
    plan = got._jdf.queryExecution().analyzed().toString()
    assert "parquet" in plan and "MemoryPlan" not in plan


@pytest.mark.parametrize("name", "enumeration_tree op_recursive op_udtf op_udtf_subspaces plane_enumerate workload_notebooks workload_synthetic".split())
def test_reads_the_table(spark, tmp_path, name):
    lines = spark.range(0, 700, 1, 2).select(
        (F.col("id") % 150).alias("l_orderkey"), (F.col("id") * 37 % 91).alias("l_partkey"), (F.col("id") % 13).alias("l_suppkey"), (F.col("id") % 3 + 1).cast("int").alias("l_linenumber"),
        (F.col("id") * 11 % 17 + 4).cast("double").alias("l_quantity"), (F.col("id") % 5 / 100).alias("l_discount"), (F.col("id") * 7 % 4 / 100).alias("l_tax"),
        (F.col("id") * 53 % 997 + 900.5).alias("l_extendedprice"), F.expr("substr('ANR', id % 3 + 1, 1)").alias("l_returnflag"), F.expr("substr('FO', id % 2 + 1, 1)").alias("l_linestatus"))
    mine, theirs = compared(spark, tmp_path, name, lineitem=lines, part=lines.limit(1), orders=lines.limit(1))
    assert mine and mine == theirs
    assert "lineitem" in str(registry.oracle_sql()[name])


def test_plan_of_surrogates_is_small(spark, tmp_path):
    surrogates = pytest.importorskip("overgrid.llm.surrogates")
    docs = spark.createDataFrame([(1, "Mr. John Smith, j.smith@mail.org, +1 202 555 0101")], "doc_id long, text string")
    assert surrogates.pseudonymise(docs)._jdf.queryExecution().optimizedPlan().toString().count("sha2(") < 60
