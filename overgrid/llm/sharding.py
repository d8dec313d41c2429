"""Uniform shuffling into shards of exact sizes by a hypergeometric communication matrix.

How many rows each input partition sends to each cell (a piece of a shard) follows a multivariate
hypergeometric law, which gives every shard its exact count. The matrix of these counts is never held anywhere:
the partitions are halved again and again, each half's share of every cell is drawn from a seed of its own, and
each partition draws the halves on its way alone, from the counts of rows of all partitions. It then permutes its
rows locally and deals them out by its row of the matrix, the rows are exchanged, and each cell permutes what it
got. The result is a uniform random permutation of all rows, cut into shards. Shards are split into cells of a
bounded count of rows, so no task holds a whole shard.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, free_name, ship

#: Rows of a cell at most; a cell is permuted in one task.
CELL_ROWS = 200_000
#: Populations from which numpy does not draw.
LARGE = 1_000_000_000


def cell_sizes(n: int, shards: int, cell_rows: int = CELL_ROWS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Shard, first slot and size of each cell; shard sizes differ by one at most, so do a shard's cells."""
    sizes = np.full(shards, n // shards) + (np.arange(shards) < n % shards)
    pieces = np.maximum(1, -(-sizes // cell_rows))
    shard = np.repeat(np.arange(shards), pieces)
    k = np.arange(len(shard)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
    each = sizes[shard] // pieces[shard] + (k < sizes[shard] % pieces[shard])
    first = np.cumsum(each) - each
    return shard, first - np.repeat((np.cumsum(sizes) - sizes), pieces), each


def hypergeometric(rng: np.random.Generator, good: int, bad: int, n: int) -> int:
    """How many of ``n`` rows drawn from good + bad without return are good, for any sizes. Beyond what numpy takes,
    by ratio of uniforms under a hat around the mode (the law is log-concave)."""
    total = good + bad
    if total < LARGE:
        return int(rng.hypergeometric(good, bad, n))
    low, high = max(0, n - bad), min(n, good)
    if low == high:
        return low
    mode = min(high, max(low, (n + 1) * (good + 1) // (total + 2)))
    part = lambda a, b: math.lgamma(a + 1) - math.lgamma(b + 1) - math.lgamma(a - b + 1)
    log_p = lambda k: part(good, k) + part(bad, n - k)
    top, center = log_p(mode), n * good / total + 0.5
    spread = math.sqrt(max(n * (good / total) * (bad / total) * (total - n) / max(1, total - 1), 0) + 0.5)
    width = 2 * math.sqrt(2 / math.e) * spread + 3 - 2 * math.sqrt(3 / math.e)
    while True:
        u, v = rng.random(), rng.random()
        k = math.floor(center + width * (v - 0.5) / u) if u > 0 else low - 1
        if low <= k <= high and 2 * math.log(u) <= log_p(k) - top:
            return k


def drawn(rng: np.random.Generator, left: np.ndarray, n: int) -> np.ndarray:
    """``n`` rows drawn without return from cells that have ``left``: how many of each."""
    total = int(left.sum())
    if total < LARGE:
        return rng.multivariate_hypergeometric(left, n, method="marginals") if n else np.zeros(len(left), np.int64)
    out = np.zeros(len(left), np.int64)
    for i, good in enumerate(left.tolist()):
        total -= good
        out[i] = hypergeometric(rng, good, total, n)
        n -= int(out[i])
    return out


def matrix_row(sent: np.ndarray, taken: np.ndarray, p: int, seed: int) -> np.ndarray:
    """Counts from partition ``p`` to each cell, in the matrix with row sums ``sent`` and column sums ``taken``."""
    before, low, high, left = np.concatenate([[0], np.cumsum(sent)]), 0, len(sent), taken.astype(np.int64)
    while high - low > 1:
        middle = (low + high) // 2
        half = drawn(np.random.default_rng([seed, low, high]), left, int(before[middle] - before[low]))
        if p < middle:
            left, high = half, middle
        else:
            left, low = left - half, middle
    return left


def shuffle_into_shards(df: DataFrame, shards: int, seed: int = 20, cell_rows: int = CELL_ROWS) -> DataFrame:
    """``df`` with two more columns, ``shard`` (int) and ``slot`` (long, gapless from 0 in each shard).

    The input is checkpointed, so that every later read finds the same rows in the same order. Rows that
    repeat are rows of their own; an empty table gives an empty result. A column named shard or slot is an error.
    """
    if {"shard", "slot"} & set(df.columns):
        raise ValueError("the input already has a column shard or slot")
    ship(df.sparkSession)
    rows, spark = cut(df), df.sparkSession
    cell_col, from_col = free_name(df, "__cell"), free_name(df, "__from")
    counts = {r[0]: r[1] for r in rows.groupBy(F.spark_partition_id().alias("p")).count().collect()}  # one a partition
    sent = np.array([counts.get(p, 0) for p in range(max(counts, default=-1) + 1)], np.int64)
    total, known, names = int(sent.sum()), spark.sparkContext.broadcast(sent), df.columns

    def deal(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        p, at, sent = TaskContext.get().partitionId(), 0, known.value
        to = np.zeros(0, np.int32)
        if p < len(sent) and sent[p]:
            row = matrix_row(sent, cell_sizes(total, shards, cell_rows)[2], p, seed)
            to = np.random.default_rng([seed, 1 << 40, p]).permutation(np.repeat(np.arange(len(row), dtype=np.int32), row))
        for batch in batches:
            n = len(batch)
            yield batch.assign(**{cell_col: to[at : at + n], from_col: np.int64(p) << 40 | np.arange(at, at + n)})
            at += n
        if at != len(to):
            raise RuntimeError(f"partition {p} has {at} rows, {len(to)} were counted")

    def settle(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
        cell = int(key[0])
        shard, first, _ = cell_sizes(total, shards, cell_rows)
        group = group.sort_values(from_col, ignore_index=True)
        order = np.random.default_rng([seed, 2 << 40, cell]).permutation(len(group))
        return group[names].assign(shard=np.int32(shard[cell]), slot=first[cell] + order)

    inner = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema)
    dealt = rows.mapInPandas(deal, f"{inner}, `{cell_col}` int, `{from_col}` long")
    return dealt.groupBy(cell_col).applyInPandas(settle, f"{inner}, shard int, slot long")


def shard_documents(df: DataFrame, shards: int = 40, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, size, text_crc32, law, shard, slot, grown_shard. The law is ``rows``: shards
    differ by one document at most. Null texts have size 16 and the checksum of no bytes. Rows that repeat are placed
    one by one; an empty table gives an empty result."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    narrow = df.select(F.col(id_col).alias("doc_id"), (F.octet_length(text) + 16).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    done = shuffle_into_shards(narrow, shards)
    return done.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
