"""The scan baseline: every object is compared with every counter, no cube. Blocks of objects become one bitmap for each
dimension and value of a counter; a counter's objects are the bits that its bitmaps share, 64 compared at a time."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.dominance import every
from ..plans.stages import BROADCAST_ROWS, cut, ship

#: Objects of a block, bytes of a dimension's comparisons in it, words of bitmaps that are met at a time.
BLOCK, COMPARED, TOGETHER = 65_536, 1 << 26, 1 << 18


def _packed(bits: np.ndarray) -> np.ndarray:
    """Rows of truth values as rows of 64-bit words, the rest of the last word unset."""
    out = np.packbits(bits, axis=1)
    return np.pad(out, ((0, 0), (0, -out.shape[1] % 8))).view(np.uint64)


class Counters:
    """Sums of weights (modulo 2^64, so negative ones come out right) of the objects at or beyond each corner."""

    def __init__(self, corners: np.ndarray):
        found = [np.unique(corners[:, i], return_inverse=True) for i in range(corners.shape[1])]
        self.values, self.at = [v for v, _ in found], [at.reshape(-1) for _, at in found]
        self.sums = np.zeros(len(corners), np.uint64)
        self.rows = max(64, min(BLOCK, COMPARED // max(1, *[len(v) for v in self.values])))

    def add(self, objects: np.ndarray, weights: np.ndarray | None = None) -> None:
        for start in range(0, len(objects), self.rows):
            self._block(objects[start : start + self.rows], None if weights is None else weights[start : start + self.rows])

    def _block(self, objects: np.ndarray, weights: np.ndarray | None) -> None:
        maps = [_packed(v[:, None] <= objects[:, i]) for i, v in enumerate(self.values)]
        planes = [(0, None)]
        if weights is not None:
            used = int(np.bitwise_or.reduce(weights.view(np.uint64)))
            planes = [(b, _packed((weights.view(np.uint64) >> np.uint64(b) & np.uint64(1)).astype(bool)[None, :])) for b in range(64) if used >> b & 1]
        step = max(1, TOGETHER // maps[0].shape[1])
        for start in range(0, len(self.sums), step):
            part = slice(start, start + step)
            met = maps[0][self.at[0][part]]
            for bits, at in zip(maps[1:], self.at[1:], strict=True):
                met &= bits[at[part]]
            for b, plane in planes:
                self.sums[part] += np.bitwise_count(met if plane is None else met & plane).sum(1, dtype=np.uint64) << np.uint64(b)


def scanned(points: DataFrame, objects: DataFrame, cols: list[str], weight: Column | None = None) -> DataFrame:
    """Different ``points`` with dn, the objects (or the sum of their ``weight``) each covers, by comparing all pairs."""
    points = cut(points)
    mine = objects.select(*[F.col(c).cast("long").alias(c) for c in cols], *([weight.cast("long").alias("__w")] if weight is not None else [])).na.drop()
    counters = points.na.drop()
    few = counters.select(*cols).limit(BROADCAST_ROWS + 1).toPandas()
    if len(few) <= BROADCAST_ROWS:  # no more sums than counters; counting them first would scan twice
        sums = F.broadcast(_by_bitmaps(few.to_numpy(np.int64), mine, cols, weight is not None))
    else:
        far = mine.select(*[F.col(c).alias(f"o{c}") for c in cols], (F.lit(1) if weight is None else F.col("__w")).alias("__w"))
        sums = far.crossJoin(counters).where(every(F.col(c) <= F.col(f"o{c}") for c in cols)).groupBy(*cols).agg(F.sum("__w").alias("dn"))
    return points.join(sums, cols, "left").select(*cols, F.coalesce("dn", F.lit(0)).cast("long").alias("dn"))


def _by_bitmaps(counters: np.ndarray, objects: DataFrame, cols: list[str], weighted: bool) -> DataFrame:
    ship(objects.sparkSession)
    sent = objects.sparkSession.sparkContext.broadcast(counters)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        corners, made, held = sent.value, Counters(sent.value), []

        def flush() -> None:
            rows = pd.concat(held)
            made.add(rows[cols].to_numpy(), rows["__w"].to_numpy(np.int64, copy=True) if weighted else None)
            held.clear()

        for batch in batches:
            held.append(batch)
            if sum(map(len, held)) >= BLOCK:
                flush()
        if held:
            flush()
        hit = made.sums > 0
        yield pd.DataFrame(corners[hit], columns=cols).assign(dn=made.sums[hit].view(np.int64))

    return objects.mapInPandas(run, ", ".join(f"{c} long" for c in cols) + ", dn long").groupBy(*cols).agg(F.sum("dn").alias("dn"))
