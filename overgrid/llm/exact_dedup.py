"""Exact deduplication with a heavy-hitter split, in DataFrame and SQL functions only.

Frequent digests are found by a Misra-Gries counter summary: each task keeps a bounded number of counters,
merges are additive, and every digest above the summary's error share is among its items. Spark's
``approx_top_k`` aggregate is that summary (its map of counters decrements all of them when it is full).
The candidates are counted exactly; those that really are frequent (the winners, bounded in number by
their share of the rows) are broadcast, so that their copies are settled map-side. All other digests
take an ordinary shuffle in which no group can be large.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import ascii_lower, cut, text_key, without

#: Counters of the summary, items taken from it, and the share of rows (one in SHARE) that makes a winner.
COUNTERS, ITEMS, SHARE = 100_000, 16_384, 8_192


def exact_groups(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", counters: int = COUNTERS,
                 items: int = ITEMS, share: int = SHARE) -> DataFrame:
    """One row per input row: doc_id, keep_id, group_size, kept, text_sha256 and __key (of the raw text).

    Texts are equal when identical after lower-casing A-Z; null counts as empty. The row with the largest
    id stays (null ids come last); of rows that tie on the id exactly one stays. An empty table gives an
    empty result. Other columns are not read.
    """
    rows = cut(df.select(
        F.col(id_col).alias("doc_id"),
        F.unhex(F.sha2(ascii_lower(F.col(text_col)), 256)).alias("digest"),
        text_key(F.col(text_col)).alias("__key"),
        F.monotonically_increasing_id().alias("row"),
    ))
    n = rows.count()
    least = max(2, n // share)
    top = rows.agg(F.expr(f"approx_top_k(xxhash64(digest), {items}, {counters})").alias("top"))
    candidates = top.select(F.explode("top").alias("t")).select(F.col("t.item").alias("h")).distinct()
    order = F.struct(F.col("doc_id").isNotNull().alias("known"), "doc_id", "row")
    winners = (
        rows.join(F.broadcast(candidates), F.xxhash64("digest") == F.col("h"), "left_semi")
        .groupBy("digest").agg(F.count("*").alias("group_size"), F.max(order).alias("best"))
        .where(F.col("group_size") >= least)
        .select(F.col("digest").alias("w"), "group_size", F.col("best.doc_id").alias("keep_id"), F.col("best.row").alias("keep_row"))
    )
    winners = F.broadcast(cut(winners))  # at most n / least rows
    heavy = rows.join(winners, F.col("digest") == F.col("w")).select(
        "doc_id", "keep_id", "group_size", (F.col("row") == F.col("keep_row")).alias("kept"), "digest", "__key")
    group = Window.partitionBy("digest")
    light = rows.join(winners, F.col("digest") == F.col("w"), "left_anti").select(
        "doc_id", "digest", "__key", "row", F.max(order).over(group).alias("best"), F.count("*").over(group).alias("group_size"),
    ).select("doc_id", F.col("best.doc_id").alias("keep_id"), "group_size", (F.col("row") == F.col("best.row")).alias("kept"), "digest", "__key")
    return heavy.unionByName(light).withColumn("text_sha256", F.lower(F.hex("digest"))).drop("digest")


def drop_exact_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``df`` without the rows that an equal text with a larger id replaces; all columns stay.

    Rows that repeat both id and text stay once.
    """
    groups = exact_groups(df, id_col, text_col)
    gone = groups.where(~F.col("kept")).select(F.col("doc_id").alias("__id"), "__key", "keep_id")
    twice = gone.where(F.col("__id").eqNullSafe(F.col("keep_id"))).select("__id", "__key")
    twice = cut(twice.distinct())
    left = without(df, gone.select("__id", "__key"), id_col, text_col)
    if twice.isEmpty():
        return left
    keyed = df.withColumn("__key", text_key(F.col(text_col)))
    once = keyed.join(twice, keyed[id_col].eqNullSafe(twice["__id"]) & (keyed["__key"] == twice["__key"]), "left_semi")
    kept = groups.where(F.col("kept")).select(F.col("doc_id").alias("__id"), "__key")
    once = once.join(kept, once[id_col].eqNullSafe(kept["__id"]) & (once["__key"] == kept["__key"]), "left_semi")
    return left.unionByName(once.dropDuplicates([id_col, "__key"]).drop("__key"))
