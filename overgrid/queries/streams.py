"""Streaming queries over ``events``, replayed from files until nothing is left; equal to the batch answer."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from ..operators import cube as C
from ..operators.points import cell_counts
from ..plans.stages import checkpoint_dir
from ..sources.tables import table
from ..space import Space
from ..streaming import stream as X

QUERIES: dict = {}
SQL: dict[str, str] = {}
SPACE = Space.of([5, 6])


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def source(spark, sf_dir, delay: str | None = None):
    """events as a stream of its files, in cells: value in hundreds, hour in blocks of four."""
    schema = table(spark, sf_dir, "events").schema
    path = f"{sf_dir}/events.parquet"
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", 4)
    files = rows.parquet(path) if _folder(spark, path) else rows.option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return cells(files)


def _exists(spark, path: str) -> bool:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(p)


def _folder(spark, path: str) -> bool:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(p).isDirectory()


def cells(rows):
    d1 = F.least(F.lit(5), F.floor(F.col("value") / 100) + 1).cast("int")
    return rows.select("event_id", "user_id", "ts", "value", d1.alias("d1"), (F.expr("hour(ts) div 4") + 1).cast("int").alias("d2"))


def drain(stream, spark, mode: str):
    """Run to the end into files (append, complete) or a memory table (update) and return what is there. In complete
    mode each batch holds the whole answer and replaces the one before, so nothing passes through the driver."""
    name = f"og_{uuid.uuid4().hex}"
    base = f"{checkpoint_dir(spark)}/{name}"
    writer = stream.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{base}/state").outputMode(mode)
    if mode == "append":
        writer.format("parquet").option("path", f"{base}/out").start().awaitTermination()
        return spark.read.parquet(f"{base}/out")
    if mode == "complete":
        writer.foreachBatch(lambda batch, _: batch.write.mode("overwrite").parquet(f"{base}/out")).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out") if _exists(spark, f"{base}/out") else spark.createDataFrame([], stream.schema)
    writer.format("memory").queryName(name).start().awaitTermination()
    return spark.table(name)


_CELL = "CAST(least(5, floor(value / 100) + 1) AS INTEGER) AS d1, CAST(extract(hour FROM ts) // 4 + 1 AS INTEGER) AS d2"
_E = f"e AS (SELECT *, {_CELL} FROM events)"


@query(f"WITH {_E} SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, d1, d2, count(*) AS num FROM e GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    return drain(X.cell_counts_by_window(source(spark, sf_dir), SPACE, "ts", "1 hour"), spark, "complete")


@query(f"WITH {_E}, s AS (SELECT time_bucket(INTERVAL 1 HOUR, ts) - INTERVAL 1 HOUR * unnest([0, 1]) AS start, d1, d2 FROM e) SELECT start, d1, d2, count(*) AS num FROM s GROUP BY ALL")
def stream_sliding(spark, sf_dir):
    return drain(X.cell_counts_by_window(source(spark, sf_dir), SPACE, "ts", "2 hours", "1 hour"), spark, "complete")


@query("WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 2 HOUR THEN 0 ELSE 1 END AS brk FROM events), s AS (SELECT *, sum(brk) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS n FROM e) SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 2 HOUR AS \"end\", count(*) AS num FROM s GROUP BY user_id, n")
def stream_session(spark, sf_dir):
    return drain(X.sessions(source(spark, sf_dir), "user_id", "ts", "2 hours"), spark, "complete")


@query("SELECT count(*) AS n, CAST(sum(event_id) AS BIGINT) AS s FROM events")
def stream_dedup(spark, sf_dir):
    once = source(spark, sf_dir)
    return drain(X.deduplicated(once.unionByName(source(spark, sf_dir)), "event_id", "ts", "30 days").select("event_id"), spark, "append").agg(F.count("*").alias("n"), F.sum("event_id").alias("s"))


@query(f"WITH {_E} SELECT * FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, d1, d2, count(*) AS num FROM e GROUP BY ALL) WHERE start + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 10 MINUTE FROM events)")
def stream_late(spark, sf_dir):
    """Windows that closed under a watermark; the last ones stay open."""
    return drain(X.cell_counts_by_window(source(spark, sf_dir), SPACE, "ts", "1 hour", watermark="10 minutes"), spark, "append")


@query(f"WITH {_E}, g AS (SELECT CAST(a.range AS INTEGER) AS d1, CAST(b.range AS INTEGER) AS d2 FROM range(1, 6) a CROSS JOIN range(1, 7) b) SELECT g.d1, g.d2, CAST((g.d1 - 1) * 6 + g.d2 - 1 AS BIGINT) AS cell_id, count(*) FILTER (WHERE e.d1 = g.d1 AND e.d2 = g.d2) AS num, count(*) FILTER (WHERE e.d1 >= g.d1 AND e.d2 >= g.d2) AS dn FROM g CROSS JOIN e GROUP BY g.d1, g.d2")
def stream_upkeep(spark, sf_dir):
    path = f"{checkpoint_dir(spark)}/cube-{uuid.uuid4().hex}"
    done = source(spark, sf_dir).writeStream.foreachBatch(X.upkeep(spark, path, SPACE)).trigger(availableNow=True).option("checkpointLocation", f"{path}-state").start()
    done.awaitTermination()
    return X.stored_cube(spark, path, SPACE)


@query(f"WITH {_E} SELECT a.event_id, a.d1, a.d2, (SELECT count(*) FROM e b WHERE b.d1 >= a.d1 AND b.d2 >= a.d2) AS dn FROM e a")
def stream_lookup(spark, sf_dir):
    still = cells(table(spark, sf_dir, "events"))
    cube = C.build(cell_counts(still, SPACE), SPACE)
    return drain(X.live_lookup(source(spark, sf_dir), cube, SPACE, ["event_id"]), spark, "append")


@query(f"WITH {_E}, p AS (SELECT DISTINCT user_id, d1, d2 FROM e) SELECT user_id, count(*) AS size FROM p WHERE NOT EXISTS (SELECT 1 FROM p q WHERE q.user_id = p.user_id AND q.d1 <= p.d1 AND q.d2 <= p.d2 AND (q.d1 < p.d1 OR q.d2 < p.d2)) GROUP BY user_id")
def stream_skyline(spark, sf_dir):
    sizes = drain(X.running_skyline(source(spark, sf_dir), "user_id", ["d1", "d2"]), spark, "update")
    return sizes.groupBy("user_id").agg(F.last("size").alias("size"))
