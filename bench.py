"""Times the headline queries on $BENCH_SF_DIR with local[$BENCH_CPUS] and prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from pyspark.sql import SparkSession

from overgrid.operators import classes as K
from overgrid.operators import cube as C
from overgrid.operators.points import cell_counts, to_cells
from overgrid.plans.stages import cut
from overgrid.queries import experiments as E
from overgrid.sources import generate as Gen
from overgrid.space import Space

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
LLM = ("op8_exact_dedup", "op10_winnowing", "op2_minhash", "op7_bpe", "op5_quality")
BATCH = 10_000


def main() -> None:
    spark = (SparkSession.builder.master(f"local[{CPUS}]").config("spark.driver.memory", "8g").config("spark.sql.shuffle.partitions", CPUS)
             .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}

    def timed(name, make):
        start = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        took[name] = round(time.perf_counter() - start, 3)

    made = {}
    for name, n, card in (("IND", 5, 10), ("COR", 5, 10), ("IND", 4, 10), ("IND", 3, 50), ("COR", 6, 8), ("ANTI", 6, 8)):
        rows = Gen.family(spark, SF_DIR, name, n)
        space = Space.fit(rows, [f"v{i + 1}" for i in range(n)], card)
        timed(f"cells_{name}_n{n}_card{card}", lambda rows=rows, space=space: cell_counts(to_cells(rows, space), space))
        made[name, n, card] = space, cut(cell_counts(to_cells(rows, space), space))
    for (name, n, card), (space, counts) in made.items():
        for builder in ("full", "blocked", "pruned"):
            timed(f"build_{builder}_{name}_n{n}_card{card}", lambda b=builder, c=counts, s=space: C.build(c, s, builder=b))
    space, counts = made["IND", 4, 10]
    fwd = cut(C.build(counts, space))
    timed("compress_IND_n4_card10", lambda: K.compress(fwd, space))
    # batches of queries by dimensions: the class tree, the cells, and a scan of all objects, which takes a part of the
    # batch that its name gives
    for n in (3, 4, 5):
        stores = E.plane_stores(spark, SF_DIR, n, 6, BATCH, 20)[2]
        for store, count in (("tree", BATCH), ("cells", BATCH), ("solving", BATCH), ("scan", 20)):
            timed(f"planes_{count}_{store}_n{n}", stores[store])
        stores = E.subspace_stores(spark, SF_DIR, n, 6, BATCH, 5)[2]
        for store, count in (("tree", BATCH), ("cells", BATCH), ("scan", 5)):
            timed(f"points_{count}_{store}_n{n}", stores[store])
        stores = E.group_stores(spark, SF_DIR, n, 6, BATCH, 100, 2, 1_000)[2]
        for store, count in (("tree", BATCH), ("cells", 1_000), ("scan", 2)):
            timed(f"groups_{count}_{store}_n{n}", stores[store])
    try:
        from overgrid.llm import registry
    except ImportError:
        registry = None
    if registry:
        for name in LLM:
            timed(name, lambda name=name: registry.queries()[name](spark, SF_DIR))
    print(json.dumps({"metric": "headline queries, total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(SF_DIR)}))


if __name__ == "__main__":
    main()
