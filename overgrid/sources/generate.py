"""The three families of test objects on the given tables, and query sets.

All values are integers and all randomness is integer hashing, so other engines get the same rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .tables import table

#: Fixed values of the portable integer hash.
MULTIPLIER, MODULUS = 48_271, 2_147_483_647


def hashed(key: Column | str, salt: int) -> Column:
    key = F.col(key) if isinstance(key, str) else key
    return F.pmod(key.cast("long") * MULTIPLIER + salt, F.lit(MODULUS))


def _cents() -> Column:
    return F.round(F.col("l_extendedprice") * 100).cast("long")


def family(spark: SparkSession, sf_dir: str, name: str, n: int = 6) -> DataFrame:
    """``key`` and v1..vn: IND has a row a line item, COR an order, ANTI a part; smaller is better."""
    line = table(spark, sf_dir, "lineitem")
    percent = lambda c: F.round(F.col(c) * 100).cast("long")
    if name == "IND":
        values = [F.col("l_quantity").cast("long"), 10 - percent("l_discount"), percent("l_tax"), _cents(),
                  F.date_diff(F.col("l_shipdate").cast("date"), F.lit("1970-01-01").cast("date")).cast("long") % 97,
                  (F.col("l_partkey") * 31 + F.col("l_suppkey")) % 101]
        key = F.col("l_orderkey") * 7919 + F.col("l_partkey") * 104_729 + F.col("l_suppkey") * 31 + F.col("l_linenumber")
        return line.select(key.alias("key"), *[v.alias(f"v{i + 1}") for i, v in enumerate(values[:n])])
    if name == "COR":
        values = [F.count("*"), F.sum(F.col("l_quantity").cast("long")), F.sum(_cents()), F.sum(_cents() * percent("l_discount")),
                  F.sum(_cents() * percent("l_tax")), F.count_distinct("l_partkey")]
        return line.groupBy(F.col("l_orderkey").alias("key")).agg(*[v.alias(f"v{i + 1}") for i, v in enumerate(values[:n])])
    if name == "ANTI":
        q = F.col("l_quantity").cast("long")
        pairs = [(r, s) for r in "ANR" for s in "FO"][:n]
        sums = [F.sum(F.when((F.col("l_returnflag") == r) & (F.col("l_linestatus") == s), q).otherwise(0)).alias(f"s{i + 1}") for i, (r, s) in enumerate(pairs)]
        summed = line.groupBy(F.col("l_partkey").alias("key")).agg(F.sum(q).alias("total"), *sums)
        return summed.select("key", *[F.expr(f"1000 * s{i + 1} div total").alias(f"v{i + 1}") for i in range(len(pairs))])
    raise ValueError(f"no family {name}")


def share(df: DataFrame, fraction: float, salt: int = 11) -> DataFrame:
    """A stable sample by key."""
    return df.where(hashed("key", salt) < int(fraction * MODULUS))


def planes(spark: SparkSession, cards: list[int], n: int, salt: int = 3) -> DataFrame:
    """qid, weights (1 to 3 each), rhs between the sum of the weights and the weighted cards."""
    weights = [(hashed("id", salt + 17 * i) % 1009 % 3 + 1).cast("int") for i in range(len(cards))]
    rows = spark.range(n).select(F.col("id").alias("qid"), F.array(*weights).alias("weights"))
    low = F.aggregate("weights", F.lit(0), lambda a, w: a + w)
    high = sum((F.element_at("weights", i + 1) * c for i, c in enumerate(cards)), F.lit(0))
    return rows.select("qid", "weights", (low + hashed("qid", salt + 5) % 10_007 % (high - low + 1)).cast("int").alias("rhs"))


def planes_through(points: DataFrame, cols: list[str], salt: int = 3) -> DataFrame:
    """For each point (qid, d1..dN) a plane that it lies on, with weights 1 to 3 by its qid."""
    weights = [(hashed("qid", salt + 17 * i) % 1009 % 3 + 1).cast("int") for i in range(len(cols))]
    rhs = sum((w * F.col(c) for w, c in zip(weights, cols, strict=True)), F.lit(0))
    return points.select("qid", F.array(*weights).alias("weights"), rhs.cast("int").alias("rhs"))


def query_points(objects: DataFrame, cols: list[str], n: int, salt: int = 5) -> DataFrame:
    """The n objects with the smallest hash (ties by coordinates), with a mask of dimensions each."""
    top = objects.select("key", *cols).withColumn("h", hashed("key", salt)).orderBy("h", *cols).limit(n)
    full = (1 << len(cols)) - 1
    return top.select(F.col("key").alias("qid"), *cols, (hashed("key", salt + 1) % 10_007 % full + 1).cast("int").alias("mask"))
