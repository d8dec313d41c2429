"""Objects to cells: one aggregation turns any number of objects into at most one row per occupied cell."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.dominance import every
from ..plans.stages import cut
from ..space import Space


def to_cells(df: DataFrame, space: Space, keep: list[str] = ()) -> DataFrame:
    """d1..dN and cell_id of each object; nulls are dropped, put last, or an error, as the space says."""
    bins = []
    for d in space.dims:
        b = d.bin()
        if space.nulls == "worst":
            b = F.coalesce(b, F.lit(d.card))
        elif space.nulls == "error":
            b = F.coalesce(b, F.raise_error(F.lit(f"null in {d.name}")).cast("int"))
        bins.append(b)
    out = df.select(*keep, *[b.cast("int").alias(c) for b, c in zip(bins, space.cols, strict=True)])
    if space.nulls == "drop":
        out = out.where(every(F.col(c).isNotNull() for c in space.cols))
    return out.withColumn("cell_id", space.encode())


def ranked(df: DataFrame, name: str, out: str = "rank", parts: int | None = None) -> DataFrame:
    """``df`` with the dense rank of column ``name`` (1 for the smallest value, null for null), for any number of
    different values: they are sorted in ranges, counted a range, numbered inside it, and joined back by value."""
    spark = df.sparkSession
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    values = cut(df.select(F.col(name).alias("__v")).where(F.col(name).isNotNull()).distinct().repartitionByRange(parts, "__v").sortWithinPartitions("__v").withColumn("__part", F.spark_partition_id()))
    sizes = values.groupBy("__part").agg(F.count("*").alias("__n"))  # one row a range
    before = F.sum("__n").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1))
    sizes = sizes.select("__part", F.coalesce(before, F.lit(0)).alias("__before"))
    inside = F.row_number().over(Window.partitionBy("__part").orderBy("__v"))
    numbered = values.join(F.broadcast(sizes), "__part").select("__v", (F.col("__before") + inside).cast("int").alias(out))
    return df.join(numbered, df[name] == numbered["__v"], "left").drop("__v")


def cell_counts(objects: DataFrame, space: Space, weight: Column | None = None) -> DataFrame:
    """d1..dN, cell_id, num of the occupied cells, from objects that carry d1..dN; ``weight`` sums instead."""
    num = F.count("*") if weight is None else F.sum(weight)
    return objects.groupBy(*space.cols).agg(num.cast("long").alias("num")).withColumn("cell_id", space.encode())


def grid(spark: SparkSession, space: Space) -> DataFrame:
    """All cells, decoded from a range of numbers."""
    return spark.range(space.size).withColumnRenamed("id", "cell_id").select("cell_id", *space.decode())
