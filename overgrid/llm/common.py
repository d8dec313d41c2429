"""Helpers shared by the operators: text normalisation, shared folders and checked broadcasts."""

from __future__ import annotations

import contextlib
import ctypes
import os
import tempfile
import uuid
import zipfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, NumericType

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: A side of a join is broadcast only after its rows and bytes were counted and are no more than this.
BROADCAST_ROWS, BROADCAST_BYTES = 200_000, 32 << 20


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z alone; null counts as empty. Pure ASCII texts take the fast built-in path."""
    text = F.coalesce(text, F.lit(""))
    return F.when(F.length(text) == F.octet_length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, from ``spark.checkpoint.dir``; only where that is unset on a
    local master (tests on one machine) a folder of this process is used."""
    context = spark.sparkContext
    folder = context.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not (context.master == "local" or context.master.startswith("local[")):
            raise ValueError("spark.checkpoint.dir must name a folder that driver and executors share")
        folder = tempfile.mkdtemp(prefix="overgrid-")
    if not context.getCheckpointDir():
        context.setCheckpointDir(folder)
    return folder


def cut(df: DataFrame) -> DataFrame:
    """Run ``df`` and cut its lineage with a reliable checkpoint in the shared folder."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def shared_path(spark: SparkSession, what: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/{what}-{uuid.uuid4().hex}"


class Scratch:
    """Tables of an iteration, written to the shared folder and read again. Unlike a checkpoint, which hands on the
    size that was estimated for it, such a table is planned by its real size: estimates of joins in a loop would be
    squared with each round, to numbers of millions of digits."""

    def __init__(self, spark: SparkSession):
        self.spark, self.paths = spark, {}

    def table(self, df: DataFrame, counted: str = "true", instead: DataFrame | None = None) -> tuple[DataFrame, int]:
        """``df`` as a table, and how many of its rows fulfil ``counted``; the table ``instead`` goes."""
        seen = Observation()
        made = self.keep(df.observe(seen, F.count_if(F.expr(counted)).alias("n")))
        self.drop(instead)
        return made, seen.get["n"]

    def keep(self, df: DataFrame) -> DataFrame:
        """``df`` as a table."""
        path = shared_path(self.spark, "scratch")
        df.write.parquet(path)
        made = self.spark.read.schema(df.schema).parquet(path)
        self.paths[id(made)] = (made, path)
        return made

    def drop(self, made: DataFrame | None) -> None:
        if made is not None:
            remove(self.spark, self.paths.pop(id(made))[1])

    def clear(self) -> None:
        for made, _ in list(self.paths.values()):
            self.drop(made)


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder in any store that Spark can write to."""
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)


def small(df: DataFrame, limit: int = BROADCAST_ROWS) -> DataFrame:
    """``df`` with a broadcast hint if it has at most ``limit`` rows and, where rows vary in width, no more than
    BROADCAST_BYTES as text; else as it is (a shuffled join then)."""
    if df.limit(limit + 1).count() > limit:
        return df
    if any(not isinstance(f.dataType, (NumericType, BooleanType)) for f in df.schema.fields):
        if (df.agg(F.sum(F.octet_length(F.to_json(F.struct(*df.columns))))).first()[0] or 0) > BROADCAST_BYTES:
            return df
    return F.broadcast(df)


def ship(spark: SparkSession) -> None:
    """Send this package to the executors once a session, so that Python workers can import it anywhere."""
    context = spark.sparkContext
    if getattr(context, "_overgrid_shipped", False):
        return
    top = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    target = os.path.join(tempfile.mkdtemp(prefix="overgrid-zip-"), "overgrid_package.zip")
    with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as archive:
        for folder, _, names in os.walk(top):
            for name in names:
                if name.endswith(".py"):
                    path = os.path.join(folder, name)
                    archive.write(path, os.path.relpath(path, os.path.dirname(top)))
    context.addPyFile(target)
    context._overgrid_shipped = True


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def trim() -> None:
    """Give freed memory back to the system; Python workers stay alive between stages and would keep it."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only glibc has it
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def pass_ranges(texts: list[str], most: int, rows: int = 1 << 30) -> Iterator[tuple[int, int]]:
    """Ranges of texts of about ``most`` characters and at most ``rows`` rows; a longer text is one of its own."""
    begin, held = 0, 0
    for i, text in enumerate(texts):
        if i > begin and (held + len(text) > most or i - begin >= rows):
            yield begin, i
            begin, held = i, 0
        held += len(text)
    if begin < len(texts):
        yield begin, len(texts)


def held_texts(column: pa.Array, most: int) -> Iterator[tuple[int, list[str]]]:
    """The texts of an Arrow column, about ``most`` bytes of them as Python strings at a time (a longer text is one of
    its own), each list with the place of its first."""
    sizes = np.cumsum(pc.binary_length(column).to_numpy(zero_copy_only=False))
    begin = 0
    while begin < len(column):
        before = sizes[begin - 1] if begin else 0
        end = max(begin + 1, int(np.searchsorted(sizes, before + most, side="right")))
        yield begin, column.slice(begin, end - begin).to_pylist()
        begin = end


def encoded_texts(texts: list[str]) -> list[bytes]:
    return [t.encode("utf-8", "surrogatepass") for t in texts]


def text_key(text: Column) -> Column:
    """128 bits that stand for a text (null as empty) where a row is matched with a decision about it."""
    text = F.coalesce(text, F.lit(""))
    return F.struct(F.xxhash64(text).alias("a"), F.xxhash64(F.lit(7), text).alias("b"))


def without(df: DataFrame, gone: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Rows of ``df`` that have no partner in ``gone(__id, __key)``; ids compare null-safe, and the key of the
    text keeps rows that share an id apart. Few decisions are broadcast, many are joined by a shuffle."""
    gone = small(cut(gone.distinct()))
    key = free_name(df, "__key")
    keyed = df.withColumn(key, text_key(F.col(text_col)))
    met = keyed[id_col].eqNullSafe(gone["__id"]) & (keyed[key] == gone["__key"])
    return keyed.join(gone, met, "left_anti").drop(key)


def free_name(df: DataFrame, name: str) -> str:
    """``name``, with as many underscores before it as it takes to clash with no column of ``df``."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name
