"""A selection of registered queries against DuckDB on the smallest tables (the driver compares all of them)."""

import pytest
from conftest import duck_rows, plain

from overgrid.queries import registry

NAMES = """cells_ind3 cube_full_bwd cube_pruned cube_compressed cube_blocked cube_iceberg cube_partials cube_merge child_identity enumeration_tree
classes_box classes_sweep_n3 plane_batch query_work classes_expand_sweep tree_edges tree_depth locate_tree plane_cells plane_solving plane_classes plane_tree plane_naive subspace_pruned
subspace_strict subspace_tree group_reduced group_tree group_naive group_signature skyline_part customer_kinds what_if binning_quantile binning_bounds
build_work op_join_asof op_recursive op_udf_arrow op_udtf op_sql_functions op_io_partitioned plane_scan plane_tree_joins subspace_scan group_scan compression compare_brands subspace_niches binning_rank binning_rank_many op_crosstab op_json_made op_io_cube workload_notebooks
op_quantile_summary op_sample_by op_variant op_io_bucketed stream_late stream_tumbling stream_upkeep stream_skyline""".split()


@pytest.mark.parametrize("name", NAMES)
def test_same_as_duckdb(spark, sf, duck, name):
    got = registry.queries()[name](spark, sf)
    cols = sorted(got.columns)
    mine = sorted((tuple(plain(v) for v in r) for r in got.select(*cols).collect()), key=lambda r: tuple(map(str, r)))
    assert mine == duck_rows(duck, registry.oracle_sql()[name])


def test_every_oracle_has_a_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())


def test_buckets_join_without_an_exchange(spark, sf):
    plan = registry.queries()["op_io_bucketed"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "SortMergeJoin" in plan
