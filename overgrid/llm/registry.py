"""The registered queries of this subpackage and their DuckDB counterparts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read, ship


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .exact_dedup import exact_groups

    return exact_groups(read(spark, sf_dir, "documents")).drop("__key")


def op10_winnowing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontaminate import contamination

    return contamination(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark")).drop("items", "__key")


def op1_url_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .url_filter import judge

    return judge(read(spark, sf_dir, "pages"))


def op2_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .near_dedup import near_groups

    return near_groups(read(spark, sf_dir, "documents")).drop("__key")


def op3_suffix_array(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .suffix_dedup import WORDS, remove_repeats

    out = remove_repeats(read(spark, sf_dir, "documents"), words=WORDS)
    return out.withColumn("text", F.make_valid_utf8(F.col("kept").cast("string"))).drop("kept")


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import quality_scores

    return quality_scores(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))


def op4_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .sharding import shard_documents

    return shard_documents(read(spark, sf_dir, "documents"))


def op6_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .surrogates import pseudonymise

    return pseudonymise(read(spark, sf_dir, "documents"))


def op7_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .bpe import encode_decode

    return encode_decode(read(spark, sf_dir, "documents"))


def op9_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .token_files import written_and_read

    return written_and_read(read(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_url_ratio, op2_minhash, op3_suffix_array, op4_sharding, op5_quality, op6_surrogates, op7_bpe, op9_token_files, op8_exact_dedup, op10_winnowing)}


def queries():
    return dict(QUERIES)


LOW = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

OP8_SQL = f"""
WITH d AS (SELECT doc_id, {LOW} AS t FROM documents)
SELECT doc_id, max(doc_id) OVER (PARTITION BY t) AS keep_id, count(*) OVER (PARTITION BY t) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY t) AS kept, sha256(t) AS text_sha256
FROM d"""

_WORDS = r"regexp_extract_all({low}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')".format(low=LOW)

OP10_SQL = f"""
WITH iw AS (SELECT CAST(item_id AS VARCHAR) AS item, {_WORDS} AS w FROM benchmark),
win AS (SELECT DISTINCT item, len, array_to_string(w[i:i + len - 1], ' ') AS span
        FROM (SELECT item, w, least(len(w), 10) AS len, unnest(range(1, len(w) - least(len(w), 10) + 2)) AS i FROM iw WHERE len(w) > 0)),
lens AS (SELECT DISTINCT len FROM win),
d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
dw AS (SELECT doc_id, i, len, array_to_string(w[i:i + len - 1], ' ') AS span
       FROM (SELECT doc_id, w, len, unnest(range(1, len(w) - len + 2)) AS i FROM d CROSS JOIN lens WHERE len(w) >= len)),
hit AS (SELECT doc_id, i, dw.len AS len, item FROM dw JOIN win ON dw.span = win.span AND dw.len = win.len),
spots AS (SELECT DISTINCT doc_id, i + unnest(range(0, len)) AS p FROM (SELECT DISTINCT doc_id, i, len FROM hit)),
nh AS (SELECT doc_id, count(*) AS n_hit FROM spots GROUP BY doc_id),
ni AS (SELECT doc_id, count(DISTINCT item) AS n_items, string_agg(DISTINCT item, ',' ORDER BY item) AS items FROM hit GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit,
       CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN nh ON d.doc_id = nh.doc_id LEFT JOIN ni ON d.doc_id = ni.doc_id"""

SQL = {"op8_exact_dedup": OP8_SQL, "op10_winnowing": OP10_SQL}


def oracle_sql():
    return dict(SQL)
