"""Benchmark decontamination by winnowing, in DataFrame and SQL functions only.

A text's k-gram hashes are slid over by a window, and the minimum of each window is its fingerprint. With
k = 5 and six k-grams a window, each window is one span of ten words, so two texts that share ten words
share a fingerprint. A bit array of the benchmark's fingerprints drops all other windows of a document
inside the scan; what is left is joined with the benchmark's fingerprints and extended to the whole span
by comparing words. Items with fewer than ten words are winnowed with k = their length and one k-gram a
window. The one exchange of the documents' side carries ids and hits, no texts.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, cut, small, text_key, without

SPAN, GRAM = 10, 5
#: Bits of the array for each fingerprint, and the most bits in all; beyond that more windows reach the join.
BITS_EACH, MOST_BITS = 64, 1 << 20
#: The benchmark's windows are broadcast up to this count, joined by a shuffle beyond it.
MOST_WINDOWS = 1_000_000


def words(text: Column) -> Column:
    """Runs of letters a-z, digits and all characters beyond ASCII, after lower-casing A-Z; null has none."""
    return F.array_remove(F.split(ascii_lower(text), r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"), "")


def _pair(a: str, b: str, by: int, how) -> Column:
    """``how`` of each value of array ``a`` and the value of ``b`` that stands ``by`` places later."""
    return F.zip_with(a, F.slice(b, by + 1, F.greatest(F.size(b), F.lit(1))), how)


def _hashes(df: DataFrame, short: list[int]) -> DataFrame:
    """Adds n, g5 (hashes of five words), f10 (fingerprint of each ten words), and g<m> for each short length."""
    mix = lambda x, y: F.xxhash64(x, y)
    least = lambda x, y: F.least(x, y)
    df = df.withColumn("n", F.size("w")).withColumn("h1", F.transform("w", lambda x: F.xxhash64(x)))
    df = df.withColumn("h2", _pair("h1", "h1", 1, mix)).withColumn("h4", _pair("h2", "h2", 2, mix))
    df = df.withColumn("g5", F.slice(_pair("h4", "h1", 4, mix), 1, F.greatest(F.col("n") - GRAM + 1, F.lit(0))))
    df = df.withColumn("m2", _pair("g5", "g5", 1, least)).withColumn("m4", _pair("m2", "m2", 2, least))
    df = df.withColumn("f10", F.slice(_pair("m4", "m4", 2, least), 1, F.greatest(F.col("n") - SPAN + 1, F.lit(0))))
    for m in short:
        steps = ["h1"]
        for k in range(1, m):
            df = df.withColumn(f"s{k + 1}", _pair(steps[-1], "h1", k, mix))
            steps.append(f"s{k + 1}")
        df = df.withColumn(f"g{m}s", F.slice(steps[-1], 1, F.greatest(F.col("n") - m + 1, F.lit(0))))
    return df.drop("h2", "h4", "m2", "m4", *[f"s{k}" for k in range(2, SPAN)])


def _windows(spots: Column, length: int, prints: str) -> Column:
    """For each place (from 1): the window's place, length, fingerprint and words."""
    return F.transform(spots, lambda i: F.struct(
        i.alias("at"), F.lit(length).alias("len"), F.element_at(prints, i).alias("print"),
        F.array_join(F.slice("w", i, length), " ").alias("span")))


def _all_spots(prints: str) -> Column:
    return F.when(F.size(prints) > 0, F.sequence(F.lit(1), F.size(prints))).otherwise(F.array().cast("array<int>"))


def _bit_array(prints: DataFrame, n: int) -> tuple[str, int]:
    """SQL text of an array of 64-bit words in which bit (print mod bits) is set for each print, and the bits.
    The driver holds at most MOST_BITS bits of the benchmark's side."""
    bits = 64
    while bits < min(n * BITS_EACH, MOST_BITS):
        bits *= 2
    spot = F.col("print").bitwiseAND(F.lit(bits - 1))
    got = prints.select(spot.alias("p")).groupBy(F.shiftright("p", 6).cast("int").alias("word")).agg(
        F.expr("bit_or(shiftleft(1L, CAST(p & 63 AS INT)))").alias("bits")).collect()
    array = [0] * (bits // 64)
    for r in got:
        array[r["word"]] = r["bits"]
    return f"from_json('{array}', 'array<bigint>')".replace(" ", "").replace("'array", " 'array"), bits


def _may_hold(array: Column, bits: int, value: Column) -> Column:
    word = F.element_at(array, F.shiftright(value.bitwiseAND(F.lit(bits - 1)), 6).cast("int") + 1)
    return F.getbit(word, value.bitwiseAND(63).cast("int")) == 1


def _likely_spots(prints: str, array: Column, bits: int) -> Column:
    return F.filter(_all_spots(prints), lambda i: _may_hold(array, bits, F.element_at(prints, i)))


def contamination(documents: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text",
                  item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """One row per document row: doc_id, n_words, n_hit, n_items, items_sha256, contaminated, items, __key.

    A window is ten consecutive words of an item; an item of fewer words, but not none, is one window. A
    document's word is hit inside any occurrence of a window. Null texts have no words; rows that repeat are
    judged each on its own; rows of an item that repeat count once; a null item_id counts as the item ''. An
    empty benchmark hits nothing.
    """
    items = benchmark.select(F.coalesce(F.col(item_col).cast("string"), F.lit("")).alias("item"), words(F.col(item_text)).alias("w"))
    items = items.where(F.size("w") > 0)
    short = sorted(r[0] for r in items.where(F.size("w") < SPAN).select(F.size("w")).distinct().collect())
    hashed = _hashes(items, short)
    whole = [_windows(_all_spots("f10"), SPAN, "f10")] + [F.when(F.col("n") == m, _windows(_all_spots(f"g{m}s"), m, f"g{m}s")).otherwise(F.array()) for m in short]
    bench = cut(hashed.select("item", F.explode(reduce(lambda a, b: F.concat(a, b), whole)).alias("x")).select("item", "x.len", "x.print", "x.span")
                .groupBy("len", "print", "span").agg(F.sort_array(F.collect_set("item")).alias("found")))

    docs = documents.select(F.col(id_col).alias("doc_id"), F.monotonically_increasing_id().alias("row"),
                            text_key(F.col(text_col)).alias("__key"), words(F.col(text_col)).alias("w"))
    docs, parts = _hashes(docs, short), []
    for length, prints in [(SPAN, "f10")] + [(m, f"g{m}s") for m in short]:
        of = bench.where(F.col("len") == length).select("print").distinct()
        n = of.count()
        if n:
            sql, bits = _bit_array(of, n)
            parts.append(_windows(_likely_spots(prints, F.expr(sql), bits), length, prints))
    none = F.array().cast("array<struct<at:int,len:int,print:bigint,span:string>>")
    docs = docs.select("doc_id", "row", "__key", "n", reduce(lambda a, b: F.concat(a, b), parts, none).alias("x"))
    hits = docs.select("doc_id", "row", "__key", "n", F.explode_outer("x").alias("x")).select(
        "doc_id", "row", "__key", "n", "x.at", F.col("x.len").alias("len"), F.col("x.print").alias("print"), F.col("x.span").alias("span"))
    hits = hits.join(small(bench, MOST_WINDOWS), ["len", "print", "span"], "left")
    spot = F.when(F.col("found").isNotNull(), F.struct("at", "len"))
    each = hits.groupBy("row").agg(F.first("doc_id").alias("doc_id"), F.first("__key").alias("__key"), F.first("n").alias("n"),
                                   F.sort_array(F.collect_list(spot)).alias("spots"), F.array_sort(F.array_distinct(F.flatten(F.collect_set("found")))).alias("items"))
    start = F.struct(F.lit(0).alias("hit"), F.lit(0).alias("end"))
    cover = F.aggregate("spots", start, lambda acc, s: F.struct(
        (acc["hit"] + F.greatest(s["at"] + s["len"] - F.greatest(acc["end"], s["at"]), F.lit(0))).alias("hit"),
        F.greatest(acc["end"], s["at"] + s["len"]).alias("end")))["hit"]
    each = each.withColumn("n_hit", cover.cast("long"))
    return each.select("doc_id", F.col("n").cast("long").alias("n_words"), "n_hit", F.size("items").cast("long").alias("n_items"),
                       F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"), "items", "__key")


def drop_contaminated(documents: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``documents`` without those that hold a window of the benchmark; all columns stay."""
    found = contamination(documents, benchmark, id_col, text_col).where("contaminated")
    return without(documents, found.select(F.col("doc_id").alias("__id"), "__key"), id_col, text_col)
