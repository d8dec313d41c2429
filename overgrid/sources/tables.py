"""Readers and writers with declared formats, and cube layouts for pruning."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema=None, **options) -> DataFrame:
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return read(spark, f"{sf_dir}/{name}.parquet")


def save(df: DataFrame, path: str, fmt: str = "parquet", by: list[str] | None = None, order: list[str] | None = None, mode: str = "overwrite") -> None:
    """Write; ``by`` makes folders for partition pruning, ``order`` sorts files so that their statistics prune."""
    if order:
        df = df.sortWithinPartitions(*order)
    writer = df.write.mode(mode).format(fmt)
    (writer.partitionBy(*by) if by else writer).save(path)


def save_cube(cube: DataFrame, path: str, parts: int) -> None:
    """A cube in ranges of its cell number, sorted inside: filters on leading dimensions skip files."""
    cube.repartitionByRange(parts, "cell_id").sortWithinPartitions("cell_id").write.mode("overwrite").parquet(path)


def save_buckets(df: DataFrame, path: str, key: str, buckets: int) -> str:
    """An external table in sorted buckets of ``key``, by the name returned: joins of equal buckets need no exchange.
    One task a bucket writes, so that the table has that many files."""
    name = f"og_{uuid.uuid4().hex}"
    df.repartition(buckets, key).write.bucketBy(buckets, key).sortBy(key).option("path", path).saveAsTable(name)
    return name
