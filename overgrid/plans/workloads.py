"""The experiments, re-expressed on the given tables: rows of (workload, family, dims, card, objects, measure, value)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import classes as K
from ..operators import cube as C
from ..operators import tree as T
from ..operators.points import cell_counts, to_cells
from ..sources import generate as Gen
from ..space import Space
from . import metrics as M
from .stages import cut

SCHEMA = "workload string, family string, dims int, card int, objects long, measure string, value double"
FAMILIES = ("COR", "ANTI", "IND")
SHARES = (0.02, 0.2, 0.6, 1.0)


def _space(spark: SparkSession, sf_dir: str, name: str, n: int, card: int):
    rows = Gen.family(spark, sf_dir, name, n)
    return rows, Space.fit(rows, [f"v{i + 1}" for i in range(n)], card)


def _ratio(counts: DataFrame, space: Space, merge: str = "box") -> float:
    cube = cut(C.build(counts, space))
    return K.compress(cube, space, merge).count() / space.size


def ratio_by_dims(spark: SparkSession, sf_dir: str, dims=(2, 3, 4, 5), card: int = 6, merge: str = "box") -> list[tuple]:
    """Compression ratio as dimensions grow; smaller is better."""
    out = []
    for name in FAMILIES:
        for n in dims:
            rows, space = _space(spark, sf_dir, name, n, card)
            counts = cut(cell_counts(to_cells(rows, space), space))
            total = counts.agg(F.sum("num")).first()[0]
            out.append(("ratio_by_dims", name, n, card, total, merge, _ratio(counts, space, merge)))
    return out


def ratio_by_points(spark: SparkSession, sf_dir: str, n: int = 4, card: int = 6) -> list[tuple]:
    """Compression ratio as objects grow, in the space of all objects."""
    out = []
    for name in FAMILIES:
        rows, space = _space(spark, sf_dir, name, n, card)
        for s in SHARES:
            counts = cut(cell_counts(to_cells(Gen.share(rows, s) if s < 1 else rows, space), space))
            total = counts.agg(F.sum("num")).first()[0] or 0
            out.append(("ratio_by_points", name, n, card, total, "box", _ratio(counts, space)))
    return out


def skipped_work(spark: SparkSession, sf_dir: str, dims=(3, 4, 5, 6), cards=(4, 6, 8)) -> list[tuple]:
    """Share of partial-count updates that pruning saves: by dimensions, by cardinality and by objects."""
    out = []
    for name in FAMILIES:
        for n, card in [(n, 6) for n in dims] + [(4, c) for c in cards]:
            rows, space = _space(spark, sf_dir, name, n, card)
            counts = cut(cell_counts(to_cells(rows, space), space))
            work = M.build_work(counts, space)
            out.append(("skipped_work", name, n, card, counts.agg(F.sum("num")).first()[0], "skipped", work["skipped"] / work["full"]))
    return out


def _built(label: str, spark: SparkSession, sf_dir: str, name: str, n: int, card: int, share: float = 1.0, which=("full", "blocked", "pruned")) -> list[tuple]:
    rows, space = _space(spark, sf_dir, name, n, card)
    counts = cut(cell_counts(to_cells(Gen.share(rows, share) if share < 1 else rows, space), space))
    total = counts.agg(F.sum("num")).first()[0] or 0
    return [(label, name, n, card, total, b, M.timed(lambda b=b: C.build(counts, space, builder=b), 1, 1)) for b in which]


def builders_by_dims(spark: SparkSession, sf_dir: str, dims=(3, 4, 5, 6), card: int = 6) -> list[tuple]:
    """Seconds of the full and the pruned builder as dimensions grow, each family."""
    return [r for name in FAMILIES for n in dims for r in _built("builders_by_dims", spark, sf_dir, name, n, card)]


def builders_by_points(spark: SparkSession, sf_dir: str, shares=(0.2, 0.4, 0.6, 0.8, 1.0), n: int = 5, card: int = 6) -> list[tuple]:
    """Seconds of both builders as objects grow, independent dimensions."""
    return [r for s in shares for r in _built("builders_by_points", spark, sf_dir, "IND", n, card, s)]


def builders_by_card(spark: SparkSession, sf_dir: str, cards=(30, 50, 70), n: int = 3) -> list[tuple]:
    """Seconds of both builders as the grid gets finer, independent dimensions."""
    five = [r for c in (6, 8, 10, 12, 14) for r in _built("builders_by_card", spark, sf_dir, "IND", 5, c)]
    return [r for c in cards for r in _built("builders_by_card", spark, sf_dir, "IND", n, c)] + five


def builders(spark: SparkSession, sf_dir: str, name: str = "COR", n: int = 4, card: int = 6, repeat: int = 1) -> list[tuple]:
    """Seconds of each builder."""
    rows, space = _space(spark, sf_dir, name, n, card)
    counts = cut(cell_counts(to_cells(rows, space), space))
    total = counts.agg(F.sum("num")).first()[0]
    return [("builders", name, n, card, total, b, M.timed(lambda b=b: C.build(counts, space, builder=b), repeat, 0)) for b in ("full", "pruned", "compressed", "blocked")]


def stores(spark: SparkSession, sf_dir: str, name: str = "IND", n: int = 3, card: int = 6, queries: int = 200) -> list[tuple]:
    """Rows that each store compares for a batch of plane queries, and the size of the class tree."""
    rows, space = _space(spark, sf_dir, name, n, card)
    counts = cut(cell_counts(to_cells(rows, space), space))
    total = counts.agg(F.sum("num")).first()[0]
    boxes = cut(K.compress(C.build(counts, space), space))
    k, depth = boxes.count(), T.build(boxes, space).agg(F.max("depth")).first()[0]
    out = [("stores", name, n, card, total, s, float(v)) for s, v in M.query_work(space.size, k, total, queries)]
    return [*out, ("stores", name, n, card, total, "depth", float(depth))]


def run(spark: SparkSession, sf_dir: str, which: str) -> DataFrame:
    made = {"ratio_by_dims": ratio_by_dims, "ratio_by_points": ratio_by_points, "skipped_work": skipped_work, "builders": builders, "stores": stores,
            "builders_by_dims": builders_by_dims, "builders_by_points": builders_by_points, "builders_by_card": builders_by_card}[which]
    return spark.createDataFrame(made(spark, sf_dir), SCHEMA)
