"""Dominance counts over streams: windowed cell counts, upkeep of a stored cube, lookups, running skylines."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.cube import build
from ..operators.points import cell_counts
from ..plans.stages import ship
from ..space import Space


def cell_counts_by_window(events: DataFrame, space: Space, ts: str, window: str, slide: str | None = None, watermark: str | None = None) -> DataFrame:
    """Counts by window and cell; with a watermark late rows are dropped once their window has closed."""
    if watermark:
        events = events.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, watermark)
    span = F.window(ts, window, slide) if slide else F.window(ts, window)
    out = events.groupBy(span.alias("w"), *space.cols).agg(F.count("*").alias("num"))
    return out.select(F.col("w.start").alias("start"), *space.cols, "num")


def sessions(events: DataFrame, key: str, ts: str, gap: str, watermark: str | None = None) -> DataFrame:
    if watermark:
        events = events.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, watermark)
    out = events.groupBy(F.session_window(ts, gap).alias("w"), key).agg(F.count("*").alias("num"))
    return out.select(key, F.col("w.start").alias("start"), F.col("w.end").alias("end"), "num")


def deduplicated(events: DataFrame, key: str, ts: str, watermark: str) -> DataFrame:
    """Repeated deliveries within the watermark are dropped."""
    return events.withColumn(ts, F.col(ts).cast("timestamp")).withWatermark(ts, watermark).dropDuplicatesWithinWatermark([key])


def upkeep(spark, path: str, space: Space):
    """For foreachBatch: each batch's cube is written under its number. A batch that is replayed replaces what it
    had written, so the sum over all is counted once (:func:`stored_cube`)."""
    def write(batch: DataFrame, number: int) -> None:
        delta = build(cell_counts(batch, space), space)
        delta.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return write


def stored_cube(spark, path: str, space: Space) -> DataFrame:
    cubes = spark.read.parquet(path)
    return cubes.groupBy(*space.cols, "cell_id").agg(F.sum("num").alias("num"), F.sum("dn").alias("dn"))


def live_lookup(events: DataFrame, cube: DataFrame, space: Space, keep: list[str]) -> DataFrame:
    """Each event with the count of its cell: a stream-static equi-join."""
    return events.withColumn("cell_id", space.encode()).join(cube.select("cell_id", "dn"), "cell_id").select(*keep, *space.cols, "dn")


def running_skyline(events: DataFrame, key: str, dims: list[str]) -> DataFrame:
    """Per key, the size of the skyline of all points so far, kept as state between batches."""
    ship(events.sparkSession)
    n = len(dims)
    state_schema = ", ".join(f"p{i} array<double>" for i in range(n))

    def step(k: tuple, parts: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        held = np.array(state.get, float).T if state.exists else np.zeros((0, n))
        rows = np.unique(np.vstack([held, *[p[dims].to_numpy(float) for p in parts]]), axis=0)
        keep = rows[[not ((rows <= r).all(1) & (rows < r).any(1)).any() for r in rows]]
        state.update(tuple(keep[:, i].tolist() for i in range(n)))
        yield pd.DataFrame({key: [k[0]], "size": [len(keep)]})

    kind = dict(events.dtypes)[key]
    return events.groupBy(key).applyInPandasWithState(step, f"{key} {kind}, size long", state_schema, "update", "NoTimeout")
