"""One registered query for each operator around the methods, on the given tables."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import udfs
from ..functions.dominance import contains, every
from ..operators import classes as K
from ..plans.stages import checkpoint_dir, cut, ship, small
from ..sources import generate as Gen
from ..sources.tables import read, save, save_buckets, save_cube, table
from . import sqltext as Q
from .core import flat, placed, w

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def t(name):
    return lambda spark, sf_dir: table(spark, sf_dir, name)


line, part, orders, customer, events, documents, nation = (t(n) for n in ("lineitem", "part", "orders", "customer", "events", "documents", "nation"))
C3 = Q.cells("IND", 3, 6)


@query("SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_quantity BETWEEN 1 AND 5 AND l_discount >= 0.095 AND l_returnflag IN ('A', 'R')")
def op_filter_conj(spark, sf_dir):
    return line(spark, sf_dir).where(F.col("l_quantity").between(1, 5) & (F.col("l_discount") >= 0.095) & F.col("l_returnflag").isin("A", "R")).select("l_orderkey", "l_partkey", "l_quantity")


@query("SELECT l_linenumber, CASE WHEN l_linenumber <= 3 THEN 8 - l_linenumber ELSE l_linenumber END AS turned, count(*) AS n FROM lineitem GROUP BY ALL")
def op_case_dir(spark, sf_dir):
    turned = F.when(F.col("l_linenumber") <= 3, 8 - F.col("l_linenumber")).otherwise(F.col("l_linenumber"))
    return line(spark, sf_dir).groupBy("l_linenumber", turned.alias("turned")).agg(F.count("*").alias("n"))


@query("SELECT coalesce(l_linenumber, 0) AS line, l_linenumber IS NOT DISTINCT FROM NULL AS empty, count(*) AS n FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL")
def op_null_safe(spark, sf_dir):
    met = orders(spark, sf_dir).join(line(spark, sf_dir), F.col("o_orderkey") == F.col("l_orderkey"), "left")
    return met.groupBy(F.coalesce("l_linenumber", F.lit(0)).alias("line"), F.col("l_linenumber").eqNullSafe(F.lit(None)).alias("empty")).agg(F.count("*").alias("n"))


_JOIN = "SELECT p_brand, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS q FROM lineitem JOIN part ON p_partkey = l_partkey GROUP BY p_brand"


def _equi(label, hint):
    def run(spark, sf_dir):
        p = part(spark, sf_dir).select("p_partkey", "p_brand")
        p = small(p) if hint == "broadcast" else p.hint(hint)
        met = line(spark, sf_dir).join(p, F.col("p_partkey") == F.col("l_partkey"))
        return met.groupBy("p_brand").agg(F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("q"))

    QUERIES[label], SQL[label] = run, _JOIN


for _label, _hint in (("op_join_broadcast", "broadcast"), ("op_join_merge", "merge"), ("op_join_shuffle_hash", "shuffle_hash")):
    _equi(_label, _hint)


@query("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
def op_join_left(spark, sf_dir):
    return customer(spark, sf_dir).join(orders(spark, sf_dir), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@query("SELECT p_size, l_linenumber, count(*) AS n FROM (SELECT DISTINCT p_size FROM part) FULL JOIN (SELECT DISTINCT l_linenumber FROM lineitem) ON p_size = l_linenumber + 48 GROUP BY ALL")
def op_join_full(spark, sf_dir):
    a, b = part(spark, sf_dir).select("p_size").distinct(), line(spark, sf_dir).select("l_linenumber").distinct()
    return a.join(b, F.col("p_size") == F.col("l_linenumber") + 48, "full").groupBy("p_size", "l_linenumber").agg(F.count("*").alias("n"))


@query("SELECT p_partkey FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity >= 49)")
def op_join_semi(spark, sf_dir):
    return part(spark, sf_dir).join(line(spark, sf_dir).where("l_quantity >= 49"), F.col("l_partkey") == F.col("p_partkey"), "left_semi").select("p_partkey")


@query("SELECT p_partkey FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity >= 49)")
def op_join_anti(spark, sf_dir):
    return part(spark, sf_dir).join(line(spark, sf_dir).where("l_quantity >= 49"), F.col("l_partkey") == F.col("p_partkey"), "left_anti").select("p_partkey")


@query("WITH " + C3 + f" SELECT x.cell_id AS a, y.cell_id AS b FROM c x JOIN c y ON {Q.covers(3, 'x', 'y')}")
def op_join_theta(spark, sf_dir):
    cells = placed(spark, sf_dir)[2]
    met = cells.alias("x").join(small(cells).alias("y"), every(F.col(f"x.d{i}") <= F.col(f"y.d{i}") for i in (1, 2, 3)))
    return met.select(F.col("x.cell_id").alias("a"), F.col("y.cell_id").alias("b"))


_BOX = [Q.cells("ANTI", 2, 8), Q.cube(2), Q.boxes2(8)]


@query("WITH " + ", ".join(_BOX) + " SELECT o.key, class_id FROM o JOIN k ON u1 <= d1 AND d1 <= l1 AND u2 <= d2 AND d2 <= l2")
def op_join_range(spark, sf_dir):
    boxes = flat(spark, sf_dir)[3]
    objects = placed(spark, sf_dir, "ANTI", 2, 8)[0]
    return objects.alias("p").join(small(boxes).alias("b"), contains("p", "b", 2)).select("p.key", "b.class_id")


@query("WITH " + ", ".join(_BOX) + ", " + Q.planes(2, 8, 60) + " SELECT qid, class_id FROM k JOIN p ON w1 * u1 + w2 * u2 <= rhs AND rhs <= w1 * l1 + w2 * l2")
def op_join_interval(spark, sf_dir):
    from ..operators.plane import cut_classes

    space, _, _, boxes = flat(spark, sf_dir)
    return cut_classes(boxes, Gen.planes(spark, space.cards, 60), space).select("qid", "class_id")


@query("SELECT a.range AS x, min(q.v) AS next_value FROM range(1, 60) a LEFT JOIN (SELECT DISTINCT CAST(p_size AS BIGINT) * 2 AS v FROM part) q ON q.v >= a.range GROUP BY a.range")
def op_join_asof(spark, sf_dir):
    values = part(spark, sf_dir).select((F.col("p_size").cast("long") * 2).alias("v")).distinct()
    both = spark.range(1, 60).select(F.col("id").alias("x"), F.lit(None).cast("long").alias("v")).unionByName(values.select(F.col("v").alias("x"), "v"))
    nxt = F.first("v", ignorenulls=True).over(Window.partitionBy(F.lit(0)).orderBy("x", F.col("v").asc_nulls_first()).rowsBetween(0, Window.unboundedFollowing))
    return both.withColumn("next_value", nxt).where("v IS NULL").select("x", "next_value")


@query("SELECT b.p_brand, x.p_partkey FROM (SELECT DISTINCT p_brand FROM part) b, LATERAL (SELECT p_partkey FROM part p WHERE p.p_brand = b.p_brand ORDER BY p_size, p_partkey LIMIT 1) x")
def op_join_lateral(spark, sf_dir):
    p = part(spark, sf_dir).select("p_brand", "p_partkey", "p_size")
    p.createOrReplaceTempView("og_part")
    # the least struct, not ORDER BY and LIMIT: Spark makes these a row number without an order, taken after an exchange
    least = "min(struct(p_size IS NULL, p_size, p_partkey IS NULL, p_partkey AS p_partkey)).p_partkey"
    return spark.sql(f"SELECT b.p_brand, x.p_partkey FROM (SELECT DISTINCT p_brand FROM og_part WHERE p_brand IS NOT NULL) b, LATERAL (SELECT {least} AS p_partkey FROM og_part p WHERE p.p_brand = b.p_brand) x")


@query("SELECT a.n_nationkey AS a, b.r_regionkey AS b FROM nation a CROSS JOIN region b")
def op_cross(spark, sf_dir):
    return nation(spark, sf_dir).select(F.col("n_nationkey").alias("a")).crossJoin(small(table(spark, sf_dir, "region").select(F.col("r_regionkey").alias("b"))))


@query("SELECT l_partkey, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS q, min(l_quantity) AS lo, max(l_quantity) AS hi, avg(l_quantity) AS mean FROM lineitem GROUP BY l_partkey")
def op_agg_hash(spark, sf_dir):
    return line(spark, sf_dir).groupBy("l_partkey").agg(F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("q"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.avg("l_quantity").alias("mean"))


@query("SELECT l_partkey, count(DISTINCT l_suppkey) AS s, count(DISTINCT l_quantity) AS q FROM lineitem GROUP BY l_partkey")
def op_agg_distinct(spark, sf_dir):
    return line(spark, sf_dir).groupBy("l_partkey").agg(F.count_distinct("l_suppkey").alias("s"), F.count_distinct("l_quantity").alias("q"))


@query()
def op_agg_approx(spark, sf_dir):
    return line(spark, sf_dir).agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_quantity", [0.25, 0.5, 0.75]).alias("breaks"))


@query("SELECT p_brand, arg_min(p_partkey, p_size * 1000000 + p_partkey) AS best, arg_max(p_partkey, p_size * 1000000 + p_partkey) AS worst FROM part GROUP BY p_brand")
def op_agg_minmax_by(spark, sf_dir):
    order = F.col("p_size") * 1_000_000 + F.col("p_partkey")
    return part(spark, sf_dir).groupBy("p_brand").agg(F.min_by("p_partkey", order).alias("best"), F.max_by("p_partkey", order).alias("worst"))


@query("SELECT l_partkey, count(*) FILTER (WHERE l_returnflag = 'A') AS a, CAST(sum(CASE WHEN l_linestatus = 'F' THEN CAST(l_quantity AS BIGINT) ELSE 0 END) AS BIGINT) AS f FROM lineitem GROUP BY l_partkey")
def op_agg_filter(spark, sf_dir):
    return line(spark, sf_dir).groupBy("l_partkey").agg(F.count_if(F.col("l_returnflag") == "A").alias("a"), F.sum(F.when(F.col("l_linestatus") == "F", F.col("l_quantity").cast("long")).otherwise(0)).alias("f"))


@query("SELECT l_partkey, mask, CAST(bit_count(mask) AS INTEGER) AS lines FROM (SELECT l_partkey, bit_or(1::BIGINT << l_linenumber::INTEGER) AS mask FROM lineitem GROUP BY l_partkey)")
def op_agg_bits(spark, sf_dir):
    return line(spark, sf_dir).groupBy("l_partkey").agg(F.bit_or(F.expr("shiftleft(1L, CAST(l_linenumber AS INT))")).alias("mask")).withColumn("lines", F.bit_count("mask"))


@query("SELECT p_brand, string_agg(p_partkey, ',' ORDER BY p_partkey) AS parts FROM part GROUP BY p_brand")
def op_agg_list(spark, sf_dir):
    keys = F.transform(F.sort_array(F.collect_list("p_partkey")), lambda x: x.cast("string"))
    return part(spark, sf_dir).groupBy("p_brand").agg(F.array_join(keys, ",").alias("parts"))


def _grouping(label, clause):
    sql = "SELECT l_returnflag, l_linestatus, l_linenumber, count(*) AS n, CAST(grouping(l_returnflag) * 4 + grouping(l_linestatus) * 2 + grouping(l_linenumber) AS BIGINT) AS g FROM {t} GROUP BY " + clause

    def run(spark, sf_dir):
        line(spark, sf_dir).createOrReplaceTempView("og_line")
        return spark.sql(sql.format(t="og_line"))

    QUERIES[label], SQL[label] = run, sql.format(t="lineitem")


_grouping("op_grouping_sets", "GROUPING SETS ((l_returnflag, l_linestatus, l_linenumber), (l_linestatus), ())")
_grouping("op_cube", "CUBE (l_returnflag, l_linestatus, l_linenumber)")
_grouping("op_rollup", "ROLLUP (l_returnflag, l_linestatus, l_linenumber)")


@query("SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'F') AS \"F\", count(*) FILTER (WHERE l_linestatus = 'O') AS \"O\" FROM lineitem GROUP BY l_returnflag")
def op_pivot(spark, sf_dir):
    return line(spark, sf_dir).groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).count().na.fill(0)


@query("WITH " + C3 + " SELECT cell_id, 'd1' AS dim, d1 AS v FROM c UNION ALL SELECT cell_id, 'd2', d2 FROM c UNION ALL SELECT cell_id, 'd3', d3 FROM c")
def op_unpivot(spark, sf_dir):
    return placed(spark, sf_dir)[2].unpivot("cell_id", ["d1", "d2", "d3"], "dim", "v")


@query("WITH " + C3 + " SELECT cell_id, CAST(sum(num) OVER (PARTITION BY d1, d2 ORDER BY d3 DESC ROWS UNBOUNDED PRECEDING) AS BIGINT) AS suffix FROM c")
def op_win_running(spark, sf_dir):
    w_ = Window.partitionBy("d1", "d2").orderBy(F.col("d3").desc()).rowsBetween(Window.unboundedPreceding, 0)
    return placed(spark, sf_dir)[2].select("cell_id", F.sum("num").over(w_).alias("suffix"))


@query("SELECT p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey)::INTEGER AS rn, rank() OVER x::INTEGER AS r, dense_rank() OVER x::INTEGER AS dr, percent_rank() OVER x AS pr, ntile(4) OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey)::INTEGER AS nt FROM part WINDOW x AS (PARTITION BY p_brand ORDER BY p_size)")
def op_win_rank(spark, sf_dir):
    x, y = Window.partitionBy("p_brand").orderBy("p_size"), Window.partitionBy("p_brand").orderBy("p_size", "p_partkey")
    return part(spark, sf_dir).select("p_partkey", F.row_number().over(y).alias("rn"), F.rank().over(x).alias("r"), F.dense_rank().over(x).alias("dr"), F.percent_rank().over(x).alias("pr"), F.ntile(4).over(y).alias("nt"))


@query("WITH " + C3 + " SELECT cell_id, lag(num) OVER z AS before, lead(num) OVER z AS after, CAST(sum(brk) OVER z AS BIGINT) AS island FROM (SELECT *, CASE WHEN d3 - lag(d3) OVER (PARTITION BY d1, d2 ORDER BY d3) = 1 THEN 0 ELSE 1 END AS brk FROM c) WINDOW z AS (PARTITION BY d1, d2 ORDER BY d3)")
def op_win_lag(spark, sf_dir):
    z = Window.partitionBy("d1", "d2").orderBy("d3")
    cells = placed(spark, sf_dir)[2].withColumn("brk", F.when(F.col("d3") - F.lag("d3").over(z) == 1, 0).otherwise(1))
    return cells.select("cell_id", F.lag("num").over(z).alias("before"), F.lead("num").over(z).alias("after"), F.sum("brk").over(z).alias("island"))


@query("SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 1 PRECEDING AND 1 FOLLOWING) AS near FROM part")
def op_win_range(spark, sf_dir):
    return part(spark, sf_dir).select("p_partkey", F.count("*").over(Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-1, 1)).alias("near"))


@query("WITH " + Q.cells("COR", 2, 12) + " SELECT g.cell_id, first_value(c.num IGNORE NULLS) OVER (PARTITION BY g.d1 ORDER BY g.d2 ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS above, last_value(c.num IGNORE NULLS) OVER (PARTITION BY g.d1 ORDER BY g.d2 ROWS UNBOUNDED PRECEDING) AS below FROM g LEFT JOIN c ON c.cell_id = g.cell_id")
def op_win_first_last(spark, sf_dir):
    from ..operators.points import grid

    _, space, cells = placed(spark, sf_dir, "COR", 2, 12)
    rows = grid(spark, space).join(cells.select("cell_id", "num"), "cell_id", "left")
    z = Window.partitionBy("d1").orderBy("d2")
    return rows.select("cell_id", F.first("num", True).over(z.rowsBetween(0, Window.unboundedFollowing)).alias("above"), F.last("num", True).over(z.rowsBetween(Window.unboundedPreceding, 0)).alias("below"))


@query("WITH " + C3 + " SELECT cell_id, num FROM c ORDER BY num DESC, cell_id LIMIT 15 OFFSET 5")
def op_sort_limit(spark, sf_dir):
    return placed(spark, sf_dir)[2].select("cell_id", "num").orderBy(F.col("num").desc(), "cell_id").offset(5).limit(15)


@query("WITH " + C3 + " SELECT cell_id, num FROM c ORDER BY num DESC, cell_id LIMIT 10")
def op_topk(spark, sf_dir):
    return placed(spark, sf_dir)[2].select("cell_id", "num").orderBy(F.col("num").desc(), "cell_id").limit(10)


@query("SELECT p_brand, p_partkey FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS rn FROM part) WHERE rn <= 3")
def op_topk_group(spark, sf_dir):
    rn = F.row_number().over(Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey"))
    return part(spark, sf_dir).withColumn("rn", rn).where("rn <= 3").select("p_brand", "p_partkey")


_A, _B = "SELECT o_custkey AS k FROM orders WHERE o_totalprice >= 200000", "SELECT o_custkey AS k FROM orders WHERE o_orderpriority = '1-URGENT'"


def _sets(label, sql, f):
    def run(spark, sf_dir):
        o = orders(spark, sf_dir)
        return f(o.where("o_totalprice >= 200000").select(F.col("o_custkey").alias("k")), o.where("o_orderpriority = '1-URGENT'").select(F.col("o_custkey").alias("k")))

    QUERIES[label], SQL[label] = run, f"{_A} {sql} {_B}"


_sets("op_union", "UNION", lambda a, b: a.unionByName(b).distinct())
_sets("op_union_all", "UNION ALL", lambda a, b: a.unionByName(b))
_sets("op_intersect", "INTERSECT", lambda a, b: a.intersect(b))
_sets("op_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b))
_sets("op_except", "EXCEPT", lambda a, b: a.subtract(b))
_sets("op_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))


@query("SELECT DISTINCT p_brand, p_size FROM part")
def op_distinct(spark, sf_dir):
    return part(spark, sf_dir).select("p_brand", "p_size").dropDuplicates()


@query("WITH " + C3 + " SELECT cell_id, num FROM c WHERE num = (SELECT max(num) FROM c)")
def op_subquery_scalar(spark, sf_dir):
    cells = placed(spark, sf_dir)[2]
    return cells.where(F.col("num") == cells.agg(F.max("num")).scalar()).select("cell_id", "num")


def _sub(label, sql):
    def run(spark, sf_dir):
        for n, f in (("og_part", part), ("og_line", line), ("og_orders", orders)):
            f(spark, sf_dir).createOrReplaceTempView(n)
        return spark.sql(sql.format(p="og_part", l="og_line", o="og_orders"))

    QUERIES[label], SQL[label] = run, sql.format(p="part", l="lineitem", o="orders")


_sub("op_exists", "SELECT p_partkey FROM {p} a WHERE EXISTS (SELECT 1 FROM {p} b WHERE b.p_brand = a.p_brand AND b.p_size < a.p_size AND b.p_retailprice < a.p_retailprice)")
_sub("op_in", "SELECT count(*) AS n FROM {l} WHERE l_partkey IN (SELECT p_partkey FROM {p} WHERE p_size = 1) AND l_orderkey NOT IN (SELECT o_orderkey FROM {o} WHERE o_totalprice < 50000)")
_sub("op_recursive", "WITH RECURSIVE r AS (SELECT 1 AS d, count(DISTINCT l_quantity) AS cell FROM {l} UNION ALL SELECT d + 1, cell * 2 FROM r WHERE d < 12) SELECT d, cell FROM r")


@query("SELECT upper(split_part(trim(p_name), ' ', 1)) AS a, length(p_name) AS n, regexp_replace(p_type, '[AEIOU]', '', 'g') AS t, concat(p_brand, '|', CAST(p_size AS VARCHAR)) AS c FROM part")
def op_str(spark, sf_dir):
    return part(spark, sf_dir).select(F.upper(F.split_part(F.trim("p_name"), F.lit(" "), F.lit(1))).alias("a"), F.length("p_name").cast("long").alias("n"), F.regexp_replace("p_type", "[AEIOU]", "").alias("t"), F.concat_ws("|", "p_brand", F.col("p_size").cast("string")).alias("c"))


@query("SELECT CAST(date_trunc('month', CAST(o_orderdate AS DATE)) AS DATE) AS m, CAST(extract(year FROM o_orderdate) AS INTEGER) AS y, min(date_diff('day', CAST(o_orderdate AS DATE), DATE '2000-01-01')) AS age, max(CAST(CAST(o_orderdate AS DATE) + INTERVAL 30 DAY AS DATE)) AS due FROM orders GROUP BY 1, 2")
def op_date(spark, sf_dir):
    d = F.col("o_orderdate").cast("date")
    return orders(spark, sf_dir).groupBy(F.trunc(d, "month").alias("m"), F.year(d).alias("y")).agg(F.min(F.date_diff(F.lit("2000-01-01").cast("date"), d)).cast("long").alias("age"), F.max(F.date_add(d, 30)).alias("due"))


@query("SELECT p_partkey, CAST(floor(p_retailprice) AS BIGINT) AS f, CAST(ceil(p_retailprice) AS BIGINT) AS c, p_partkey // 7 AS q, p_partkey % 7 AS r, p_partkey << 2 AS s, greatest(p_size, 10) AS g, least(p_size, 10) AS l FROM part")
def op_math(spark, sf_dir):
    return part(spark, sf_dir).select("p_partkey", F.floor("p_retailprice").alias("f"), F.ceil("p_retailprice").alias("c"), F.expr("p_partkey div 7").alias("q"), F.pmod("p_partkey", F.lit(7)).alias("r"), F.shiftleft("p_partkey", 2).alias("s"), F.greatest("p_size", F.lit(10)).alias("g"), F.least("p_size", F.lit(10)).alias("l"))


@query("SELECT vec_id, embedding[1] > 0 AS first_up, len(list_filter(embedding, lambda x: x > 0)) AS ups, list_bool_or(list_transform(embedding, lambda x: x > 0.4)) AS high FROM embeddings")
def op_array(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings")
    return e.select("vec_id", (F.element_at("embedding", 1) > 0).alias("first_up"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("ups"), F.exists("embedding", lambda x: x > F.lit(0.4).cast("float")).alias("high"))


@query("SELECT user_id, event_type AS kind, count(*) AS n FROM events GROUP BY ALL HAVING count(*) >= 3")
def op_map(spark, sf_dir):
    counts = events(spark, sf_dir).groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    maps = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return maps.select("user_id", F.explode(F.map_filter("m", lambda k, v: v >= 3)).alias("kind", "n"))


@query("SELECT CAST(json_extract(props, '$.k') AS INTEGER) AS k, count(*) AS n FROM events GROUP BY 1")
def op_json(spark, sf_dir):
    return events(spark, sf_dir).groupBy(F.from_json("props", "k int")["k"].alias("k")).agg(F.count("*").alias("n"))


@query("SELECT doc_id, CAST(p AS INTEGER) AS pos, part FROM (SELECT doc_id, unnest(range(0, 3)) AS p, unnest(string_split(source, 'c')[1:3]) AS part FROM documents) WHERE part IS NOT NULL")
def op_explode(spark, sf_dir):
    return documents(spark, sf_dir).select("doc_id", F.posexplode(F.slice(F.split("source", "c"), 1, 3)).alias("pos", "part"))


_DOM = "SELECT p_partkey, p_size <= 25 AND p_partkey <= 700 AS inside FROM part"


def _udf(label, make):
    def run(spark, sf_dir):
        ship(spark)
        return part(spark, sf_dir).select("p_partkey", make()(F.col("p_size").cast("long"), F.col("p_partkey"), F.lit(25).cast("long"), F.lit(700).cast("long")).alias("inside"))

    QUERIES[label], SQL[label] = run, _DOM


_udf("op_udf_python", lambda: udfs.dominates_row)
_udf("op_udf_pandas", lambda: udfs.dominates_batch)
_udf("op_udf_arrow", udfs.arrow_dominates)


@query("WITH a AS (SELECT DISTINCT p_brand, p_size AS x, CAST(round(p_retailprice * 100) AS BIGINT) AS y FROM part) SELECT p_brand, count(*) AS size FROM a WHERE NOT EXISTS (SELECT 1 FROM a b WHERE b.p_brand = a.p_brand AND b.x <= a.x AND b.y <= a.y AND (b.x < a.x OR b.y < a.y)) GROUP BY p_brand")
def op_udaf(spark, sf_dir):
    ship(spark)
    return part(spark, sf_dir).groupBy("p_brand").agg(udfs.skyline_agg(F.col("p_size").cast("long"), F.round(F.col("p_retailprice") * 100).cast("long")).alias("size"))


@query("SELECT rhs, CAST(d1.range AS INTEGER) AS d1, CAST(d2.range AS INTEGER) AS d2 FROM (SELECT DISTINCT CAST(l_quantity AS INTEGER) AS rhs FROM lineitem) CROSS JOIN range(1, 13) d1 CROSS JOIN range(1, 13) d2 WHERE 2 * d1.range + 3 * d2.range = rhs")
def op_udtf(spark, sf_dir):
    ship(spark)
    udfs.register(spark)
    line(spark, sf_dir).createOrReplaceTempView("og_line")
    return spark.sql("SELECT q.rhs, c.d1, c.d2 FROM (SELECT DISTINCT CAST(l_quantity AS INT) AS rhs FROM og_line WHERE l_quantity IS NOT NULL) q, LATERAL plane_cells(2, 3, q.rhs, 12, 12) c")


@query("SELECT n, CAST(mask AS INTEGER) AS mask, CAST(bit_count(mask) AS INTEGER) AS size FROM (SELECT n, unnest(range(1, CAST(1 << n AS BIGINT))) AS mask FROM (SELECT DISTINCT l_linenumber AS n FROM lineitem))")
def op_udtf_subspaces(spark, sf_dir):
    ship(spark)
    udfs.register(spark)
    line(spark, sf_dir).createOrReplaceTempView("og_line")
    return spark.sql("SELECT l.n, s.mask, s.size FROM (SELECT DISTINCT l_linenumber AS n FROM og_line WHERE l_linenumber IS NOT NULL) l, LATERAL subspaces(l.n) s")


@query("WITH " + C3 + " SELECT cell_id, CASE WHEN d2 > 3 THEN d2 ELSE 1 END AS kept, cell_id AS again FROM c")
def op_sql_functions(spark, sf_dir):
    ship(spark)
    udfs.register(spark)
    placed(spark, sf_dir)[2].createOrReplaceTempView("og_cells")
    return spark.sql("SELECT cell_id, element_at(pad_point(array(d1, d2, d3), IF(d2 > 3, 2, 0), array(1, 1, 1)), 2) AS kept, cell_number(array(d1, d2, d3), array(6, 6, 6)) AS again FROM og_cells")


@query(f"SELECT count(*) AS n, CAST(sum({Q.KEY}) AS BIGINT) AS s FROM lineitem WHERE {Q.h(Q.KEY, 11)} < 429496729")
def op_sample(spark, sf_dir):
    return Gen.share(Gen.family(spark, sf_dir, "IND", 1), 0.2).agg(F.count("*").alias("n"), F.sum("key").alias("s"))


def _io(label, fmt, **options):
    SQL[label] = "WITH " + C3 + " SELECT cell_id, num FROM c"

    def run(spark, sf_dir):
        path = f"{checkpoint_dir(spark)}/io-{fmt}-{uuid.uuid4().hex}"
        cells = placed(spark, sf_dir)[2].select("cell_id", "num")
        if fmt == "text":
            save(cells.select(F.concat_ws(",", "cell_id", "num").alias("value")), path, "text")
            return read(spark, path, "text").select(F.split("value", ",")[0].cast("long").alias("cell_id"), F.split("value", ",")[1].cast("long").alias("num"))
        save(cells, path, fmt)
        return read(spark, path, fmt, "cell_id long, num long", **options)

    QUERIES[label] = run


for _fmt in ("parquet", "orc", "json", "csv", "text"):
    _io(f"op_io_{_fmt}", _fmt)


@query("WITH " + C3 + " SELECT cell_id, num, d1 FROM c WHERE d1 = 2")
def op_io_partitioned(spark, sf_dir):
    path = f"{checkpoint_dir(spark)}/io-by-{uuid.uuid4().hex}"
    save(placed(spark, sf_dir)[2].select("cell_id", "num", "d1"), path, by=["d1"], order=["d1", "cell_id"])
    return read(spark, path).where("d1 = 2").select("cell_id", "num", "d1")


@query("SELECT count(*) AS n, min(l_quantity) AS lo, max(l_quantity) AS hi, round(corr(l_quantity, l_extendedprice), 6) AS r, round(stddev_samp(l_quantity), 6) AS sd FROM lineitem")
def op_describe(spark, sf_dir):
    return line(spark, sf_dir).agg(F.count("*").alias("n"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.round(F.stddev_samp("l_quantity"), 6).alias("sd"))


@query("SELECT l_returnflag, l_linestatus, CAST(l_linenumber AS VARCHAR) AS line, count(*) AS n FROM lineitem GROUP BY ALL")
def op_crosstab(spark, sf_dir):
    """Every cell of a cross table of flag and status by line number, in long form."""
    rows = line(spark, sf_dir).select(F.concat_ws("|", "l_returnflag", "l_linestatus").alias("k"), F.col("l_linenumber").cast("string").alias("line"))
    wide = rows.crosstab("k", "line")
    long = wide.unpivot("k_line", [c for c in wide.columns if c != "k_line"], "line", "n").where("n > 0")
    return long.select(F.substring_index("k_line", "|", 1).alias("l_returnflag"), F.substring_index("k_line", "|", -1).alias("l_linestatus"), "line", "n")


@query("SELECT CAST(width_bucket AS INTEGER) AS bucket, count(*) AS n FROM (SELECT CASE WHEN l_quantity < 10 THEN 0 WHEN l_quantity >= 50 THEN 5 ELSE 1 + floor((l_quantity - 10) / 10) END AS width_bucket FROM lineitem) GROUP BY 1")
def op_width_bucket(spark, sf_dir):
    return line(spark, sf_dir).groupBy(F.expr("CAST(width_bucket(l_quantity, 10, 50, 4) AS INT)").alias("bucket")).agg(F.count("*").alias("n"))


@query("SELECT o_orderpriority AS p, quantile_disc(o_totalprice, 0.5) AS median FROM orders GROUP BY 1")
def op_quantile(spark, sf_dir):
    """Exact lower medians by group, from the sorted rows."""
    rows = table(spark, sf_dir, "orders").select(F.col("o_orderpriority").alias("p"), "o_totalprice")
    return rows.groupBy("p").agg(F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY o_totalprice)").alias("median"))


@query("SELECT user_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k, '{\"user\":' || user_id || ',\"k\":' || CAST(json_extract(props, '$.k') AS INTEGER) || '}' AS doc, all_big FROM (SELECT user_id, props, value > 100 AS all_big FROM events)")
def op_json_made(spark, sf_dir):
    """A field by path, an object written back, a predicate over an array."""
    rows = table(spark, sf_dir, "events").select("user_id", F.get_json_object("props", "$.k").cast("int").alias("k"), "value")
    return rows.select("user_id", "k", F.to_json(F.struct(F.col("user_id").alias("user"), "k")).alias("doc"), F.forall(F.array("value"), lambda v: v > 100).alias("all_big"))


@query("WITH " + Q.cells("ANTI", 3, 5) + ", " + Q.cube(3) + " SELECT d1, d2, d3, cell_id, num, dn FROM q WHERE d1 >= 4")
def op_io_cube(spark, sf_dir):
    """A cube saved in ranges of its cell number and read back with a filter on the leading dimension."""
    space, _, cube, _ = flat(spark, sf_dir, "ANTI", 3, 5)
    path = f"{checkpoint_dir(spark)}/cube-{uuid.uuid4().hex}"
    save_cube(cube, path, 3)
    return spark.read.parquet(path).where("d1 >= 4").select(*space.cols, "cell_id", "num", "dn")


@query("SELECT o_orderpriority AS p, CAST(quantile_disc(o_totalprice, 0.25) AS DOUBLE) AS q1, CAST(quantile_disc(o_totalprice, 0.9) AS DOUBLE) AS q9 FROM orders GROUP BY 1")
def op_quantile_summary(spark, sf_dir):
    """Quantiles by group from mergeable summaries, asked for at full accuracy."""
    rows = orders(spark, sf_dir).groupBy(F.col("o_orderpriority").alias("p"))
    both = F.percentile_approx("o_totalprice", F.array(F.lit(0.25), F.lit(0.9)), F.lit(10_000_000))
    return rows.agg(both.alias("b")).select("p", F.col("b")[0].cast("double").alias("q1"), F.col("b")[1].cast("double").alias("q9"))


@query("SELECT CAST(l_linenumber AS INTEGER) AS line, l_returnflag AS flag, count(*) AS n FROM lineitem WHERE l_returnflag <> 'N' GROUP BY ALL")
def op_sample_by(spark, sf_dir):
    """A sample by strata: all returned or accepted lines, none of the others."""
    kept = line(spark, sf_dir).sampleBy("l_returnflag", {"A": 1.0, "R": 1.0, "N": 0.0}, seed=5)
    return kept.groupBy(F.col("l_linenumber").cast("int").alias("line"), F.col("l_returnflag").alias("flag")).agg(F.count("*").alias("n"))


@query("SELECT CAST(least(4, floor((l_quantity - 1) / 10)) AS INTEGER) AS bin, CAST(1 + 10 * least(4, floor((l_quantity - 1) / 10)) AS DOUBLE) AS low, count(*) AS n FROM lineitem GROUP BY ALL")
def op_histogram(spark, sf_dir):
    """An equal-width histogram: bin, lower edge, rows."""
    at = F.least(F.lit(4), F.floor((F.col("l_quantity") - 1) / 10)).cast("int")
    return line(spark, sf_dir).groupBy(at.alias("bin")).agg(F.count("*").alias("n")).select("bin", (1 + 10 * F.col("bin")).cast("double").alias("low"), "n")


@query("SELECT p_partkey, 'size' AS dim, CAST(p_size AS BIGINT) AS v FROM part UNION ALL SELECT p_partkey, 'price', CAST(round(p_retailprice) AS BIGINT) FROM part")
def op_inline(spark, sf_dir):
    """The dimensions of an object as rows, from an array of structs."""
    pair = lambda name, v: F.struct(F.lit(name).alias("dim"), v.cast("long").alias("v"))
    return part(spark, sf_dir).select("p_partkey", F.inline(F.array(pair("size", F.col("p_size")), pair("price", F.round("p_retailprice")))))


@query("SELECT p_partkey, CAST(51 - p_size AS BIGINT) AS turned, p_size > 25 AS large FROM part")
def op_map_values(spark, sf_dir):
    """Values of a map turned round, keys changed, entries kept by a predicate."""
    dims = F.create_map(F.lit("size"), F.col("p_size").cast("long"))
    turned = F.transform_keys(F.transform_values(dims, lambda k, v: 51 - v), lambda k, v: F.concat(F.lit("d_"), k))
    return part(spark, sf_dir).select("p_partkey", turned["d_size"].alias("turned"), (F.size(F.map_filter(dims, lambda k, v: v > 25)) == 1).alias("large"))


@query("SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events")
def op_variant(spark, sf_dir):
    """A field of a semi-structured value without a declared schema."""
    return t("events")(spark, sf_dir).select("event_id", F.variant_get(F.parse_json("props"), "$.k", "int").alias("k"))


@query("SELECT l_linenumber AS line, percent_rank() OVER (ORDER BY n) AS pr, CAST(ntile(3) OVER (ORDER BY n, l_linenumber) AS INTEGER) AS third FROM (SELECT CAST(l_linenumber AS INTEGER) AS l_linenumber, count(*) AS n FROM lineitem GROUP BY 1)")
def op_win_percent(spark, sf_dir):
    counted = line(spark, sf_dir).groupBy(F.col("l_linenumber").cast("int").alias("line")).agg(F.count("*").alias("n"))
    return counted.select("line", F.percent_rank().over(Window.orderBy("n")).alias("pr"), F.ntile(3).over(Window.orderBy("n", "line")).alias("third"))


@query("WITH " + C3 + " SELECT a.cell_id, a.num * b.num AS both FROM c a JOIN c b USING (cell_id)")
def op_io_bucketed(spark, sf_dir):
    """A table in buckets of its cell number, joined with another of the same buckets without an exchange."""
    cells = placed(spark, sf_dir)[2].select("cell_id", "num")
    names = [save_buckets(cells, f"{checkpoint_dir(spark)}/buckets-{uuid.uuid4().hex}", "cell_id", 4) for _ in range(2)]
    a, b = (spark.table(n) for n in names)
    return a.join(b.withColumnRenamed("num", "other").hint("merge"), "cell_id").select("cell_id", (F.col("num") * F.col("other")).alias("both"))
