"""The experiments as queries; measured values, so there is no SQL for them."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import classes as K
from ..operators import cube as C
from ..operators import group as G
from ..operators import plane as P
from ..operators import relation as R
from ..operators import subspace as S
from ..operators import tree as T
from ..operators.points import cell_counts, to_cells
from ..operators.tree_index import TreeIndex
from ..plans import choose, workloads
from ..plans import metrics as M
from ..plans.stages import cut, laid
from ..sources import generate as Gen
from ..sources.tables import table
from ..space import Space
from . import sqltext as Q
from .core import _ratio_sql, _work_sql, grouped, placed, stored

QUERIES: dict = {}
SQL: dict[str, str] = {}
_F, _S = ("COR", "ANTI", "IND"), (0.02, 0.2, 0.6, 1.0)
SQL["workload_notebooks"] = ("WITH n AS (SELECT l_partkey AS model, l_quantity AS weight, l_extendedprice AS price FROM lineitem), m AS (SELECT weight, min(price) AS price FROM n GROUP BY weight) "
                             "SELECT * FROM n a WHERE NOT EXISTS (SELECT 1 FROM m b WHERE b.weight <= a.weight AND b.price <= a.price AND (b.weight < a.weight OR b.price < a.price))")
SQL["workload_synthetic"] = " UNION ALL ".join(f"SELECT '{name}' AS shape, round(covar_pop(v1, v2) / nullif(stddev_pop(v1) * stddev_pop(v2), 0), 6) AS r FROM ({Q.family(name, 2)})" for name in ("IND", "COR", "ANTI"))
SQL["workload_stores"] = ("WITH RECURSIVE " + ", ".join([Q.cells("IND", 3, 6), Q.cube(3), Q.boxes(3, 6), Q.tree(3)]) + ", down AS (SELECT class_id, 0 AS depth FROM e WHERE parent_id IS NULL UNION ALL SELECT e.class_id, depth + 1 FROM down JOIN e ON e.parent_id = down.class_id), "
                          "n AS (SELECT CAST(sum(num) AS BIGINT) AS objects FROM c) SELECT 'stores' AS workload, 'IND' AS family, 3 AS dims, 6 AS card, objects, measure, value FROM n CROSS JOIN (SELECT 'cells' AS measure, CAST(216 * 200 AS DOUBLE) AS value "
                          "UNION ALL SELECT 'classes', CAST((SELECT count(*) FROM k) * 200 AS DOUBLE) UNION ALL SELECT 'scan', CAST((SELECT sum(num) FROM c) * 200 AS DOUBLE) UNION ALL SELECT 'depth', CAST((SELECT max(depth) FROM down) AS DOUBLE))")
for _label, _cases in (("by_dims", [(name, n, 1.0) for name in _F for n in (2, 3, 4, 5)]), ("by_points", [(name, 4, share) for name in _F for share in _S])):
    SQL[f"workload_ratio_{_label}"] = (f"SELECT 'ratio_{_label}' AS workload, family, dims, 6 AS card, objects, 'box' AS measure, classes / CAST(cells AS DOUBLE) AS value FROM ({_ratio_sql(_cases)})")
SQL["workload_skipped_work"] = " UNION ALL ".join(
    "SELECT * FROM (WITH " + Q.cells(name, n, card).rsplit(", g AS", 1)[0] + f" SELECT 'skipped_work' AS workload, family, dims, {card} AS card, CAST((SELECT sum(num) FROM c) AS BIGINT) AS objects, 'skipped' AS measure, (full_updates - pruned_updates) / CAST(full_updates AS DOUBLE) AS value FROM ({_work_sql(name, n, card)}))"
    for name in _F for n, card in [(3, 6), (4, 6), (5, 6), (6, 6), (4, 4), (4, 6), (4, 8)])

for _name in ("ratio_by_dims", "ratio_by_points", "skipped_work", "builders", "stores", "builders_by_dims", "builders_by_points", "builders_by_card"):
    QUERIES[f"workload_{_name}"] = lambda spark, sf_dir, which=_name: workloads.run(spark, sf_dir, which)


def workload_notebooks(spark, sf_dir):
    """The worked example on line items: the skyline of what is sold by quantity (as weight) and price."""
    rows = table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("model"), F.col("l_quantity").alias("weight"), F.col("l_extendedprice").alias("price"))
    return R.skyline(rows, ["weight", "price"])


def workload_store_choice(spark, sf_dir):
    """Which store the planner takes for one and for ten thousand queries of each kind, by counts of the real cube."""
    _, space, counts, cube = stored(spark, sf_dir, "IND", 3, 6)
    occupied, total = counts.agg(F.count("*"), F.coalesce(F.sum("num"), F.lit(0))).first()
    stats = choose.Stats(total, occupied, space.size, K.compress(cube, space).count())
    rows = [(kind, q, choose.choose(stats, q, kind)) for kind in ("plane", "subspace", "group") for q in (1, 10_000)]
    return spark.createDataFrame(rows, "kind string, queries int, store string")


def workload_synthetic(spark, sf_dir):
    """Correlation of the first two dimensions of the three shapes, as the given tables have them; null where one does not vary."""
    parts = [Gen.family(spark, sf_dir, s, 2).agg(F.lit(s).alias("shape"), F.round(F.try_divide(F.covar_pop("v1", "v2"), F.stddev_pop("v1") * F.stddev_pop("v2")), 6).alias("r")) for s in ("IND", "COR", "ANTI")]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def _timed(spark, workload, name, space, objects, cases):
    rows = [(workload, name, space.n, space.cards[0], objects, store, M.timed(make, 1, 1)) for store, make in cases]
    return spark.createDataFrame(rows, workloads.SCHEMA)


def plane_stores(spark, sf_dir, n, card, queries, scanned=None):
    """A batch of random planes on each store: name -> what makes the answer; the scan may get fewer of them."""
    objects, space, counts, cube = stored(spark, sf_dir, "IND", n, card)
    boxes = cut(K.compress(cube, space))
    planes = cut(Gen.planes(spark, space.cards, queries))
    index = TreeIndex.of(boxes, T.build(boxes, space), space)
    objects = laid(objects.select(*space.cols))
    return space, counts, {"tree": lambda: P.by_tree_best(boxes, None, planes, space, index), "classes": lambda: P.by_classes(boxes, planes, space), "cells": lambda: P.by_cells(cube, planes, space),
                           "solving": lambda: P.by_solving(cube, planes, space), "scan": lambda: P.naive(planes.where(F.col("qid") < (scanned or queries)), objects, space)}


def subspace_stores(spark, sf_dir, n, card, queries, scanned=None):
    """All subspaces of random points on each store."""
    objects, space, counts = placed(spark, sf_dir, "IND", n, card)
    cubes = [cut(C.build(counts, space, side)) for side in ("forward", "backward")]
    boxes = [cut(K.compress(c, space)) for c in (cubes[0], C.build(S.mirrored(counts, space), space))]
    index = [TreeIndex.of(b, T.build(b, space), space) for b in boxes]
    points = cut(S.all_masks(Gen.query_points(objects, space.cols, queries), space))
    few = points if scanned is None else cut(S.all_masks(Gen.query_points(objects, space.cols, scanned), space))
    objects = laid(objects.select(*space.cols)).withColumn("num", F.lit(1).cast("long"))
    return space, counts, {"tree": lambda: S.counts_from_classes(*boxes, points, space, "tree", *index), "classes": lambda: S.counts_from_classes(*boxes, points, space),
                           "cells": lambda: S.counts(*cubes, points, space), "scan": lambda: S.naive(objects, few, space)}


def group_stores(spark, sf_dir, n, card, queries, each, scanned=None, on_cells=None):
    """A batch of group comparisons on each store."""
    objects, space, counts, asked = grouped(spark, sf_dir, n, card, queries, each)
    boxes = cut(K.compress(C.build(counts, space), space))
    objects, index = cut(objects), TreeIndex.of(boxes, T.build(boxes, space), space)
    first = lambda k: asked if k is None else asked.where(F.col("qid") < k)
    return space, counts, {"tree": lambda: G.by_tree(boxes, None, asked, space, index), "classes": lambda: G.by_classes(boxes, asked, space),
                           "cells": lambda: G.batch(counts, first(on_cells), space), "scan": lambda: G.naive(objects, first(scanned), space)}


def _times(workload, make, *sizes, dims=(3, 4, 5), card=6):
    def run(spark, sf_dir):
        out = None
        for n in dims:
            space, counts, stores = make(spark, sf_dir, n, card, *sizes)
            rows = _timed(spark, workload, "IND", space, counts.agg(F.sum("num")).first()[0] or 0, stores.items())
            out = rows if out is None else out.unionByName(rows)
        return out

    run.__name__ = f"workload_{workload}"
    return run


workload_plane_times = _times("plane_times", plane_stores, 200)
workload_subspace_times = _times("subspace_times", subspace_stores, 100)
workload_group_times = _times("group_times", group_stores, 20, 10)


def workload_plan_cost(spark, sf_dir):
    """Exchanges and bytes moved, broadcast and spilled by each builder."""
    _, space, counts = placed(spark, sf_dir, "COR", 4, 6)
    rows = [(b, k, v) for b in ("full", "pruned", "blocked", "compressed") for k, v in M.plan_cost(C.build(counts, space, builder=b)).items()]
    return spark.createDataFrame(rows, "builder string, measure string, value long")


def workload_real_tables(spark, sf_dir):
    """Compression of tables that no generator shaped: embeddings, account totals, document lengths with quality."""
    vectors = table(spark, sf_dir, "embeddings").select(*[(F.element_at("embedding", i) * 1_000).cast("long").alias(f"v{i}") for i in range(1, 5)])
    orders = table(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count("*").alias("v1"), (F.sum("o_totalprice") * 100).cast("long").alias("v2"), (F.max("o_totalprice") * 100).cast("long").alias("v3"))
    words = F.size(F.split("text", " ")).cast("long")
    documents = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels").select("doc_id", "quality"), "doc_id").select(F.col("n_chars").cast("long").alias("v1"), words.alias("v2"), (1 - F.col("quality")).cast("long").alias("v3"))
    rows = []
    for name, df, n in (("embeddings", vectors, 4), ("customers", orders.drop("o_custkey"), 3), ("documents", documents, 3)):
        space = Space.fit(df, [f"v{i + 1}" for i in range(n)], 6)
        counts = cut(cell_counts(to_cells(df, space), space))
        classes = K.compress(cut(C.build(counts, space)), space).count()
        rows.append(("real_tables", name, n, 6, counts.agg(F.sum("num")).first()[0] or 0, "box", classes / space.size))
    return spark.createDataFrame(rows, workloads.SCHEMA)


QUERIES |= {f.__name__: f for f in (workload_notebooks, workload_store_choice, workload_synthetic,
                                       workload_plane_times, workload_subspace_times, workload_group_times, workload_plan_cost, workload_real_tables)}
