"""Relational operators that users of the store combine with its results, on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from treestore.io import table

QUERIES, ORACLES = {}, {}


def op(name: str, sql: str | None):
    def add(f):
        QUERIES[f"ops_{name}"] = f
        if sql:
            ORACLES[f"ops_{name}"] = sql
        return f

    return add


@op("filter_project", "SELECT l_orderkey, CAST(CAST(l_extendedprice AS DECIMAL(18,2)) * (1 - CAST(l_discount AS DECIMAL(18,2))) AS DOUBLE) AS net FROM lineitem WHERE l_quantity > 45 AND l_returnflag = 'R'")
def filter_project(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "lineitem").where("l_quantity > 45 and l_returnflag = 'R'").select("l_orderkey", (F.col("l_extendedprice").cast("decimal(18,2)") * (1 - F.col("l_discount").cast("decimal(18,2)"))).cast("double").alias("net"))


@op("join_inner", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def join_inner(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "customer").join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


@op("join_full", "SELECT count(*) AS n, count(o_orderkey) AS orders, count(l_orderkey) AS items FROM orders FULL JOIN (SELECT DISTINCT l_orderkey FROM lineitem WHERE l_quantity > 40) ON o_orderkey = l_orderkey")
def join_full(s: SparkSession, d: str) -> DataFrame:
    few = table(s, d, "lineitem").where("l_quantity > 40").select("l_orderkey").distinct()
    return table(s, d, "orders").join(few, F.col("o_orderkey") == F.col("l_orderkey"), "full").agg(F.count(F.lit(1)).alias("n"), F.count("o_orderkey").alias("orders"), F.count("l_orderkey").alias("items"))


@op("semi_anti", "SELECT o_orderkey, o_orderkey IN (SELECT l_orderkey FROM lineitem) AS has_items FROM orders")
def semi_anti(s: SparkSession, d: str) -> DataFrame:
    orders, items = table(s, d, "orders", "o_orderkey"), table(s, d, "lineitem", "l_orderkey").withColumnRenamed("l_orderkey", "o_orderkey")
    return orders.join(items, "o_orderkey", "left_semi").withColumn("has_items", F.lit(True)).union(orders.join(items, "o_orderkey", "left_anti").withColumn("has_items", F.lit(False)))


@op("join_hints", "SELECT o_orderpriority, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def join_hints(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "orders").hint("merge").join(table(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@op("join_shuffled_hash", "SELECT c_mktsegment, count(*) AS n FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def join_shuffled_hash(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "orders").join(table(s, d, "customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@op("join_theta", "SELECT count(*) AS n FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_name < b.n_name")
def join_theta(s: SparkSession, d: str) -> DataFrame:
    a = table(s, d, "nation").alias("a")
    return a.join(table(s, d, "nation").alias("b"), F.expr("a.n_regionkey = b.n_regionkey and a.n_name < b.n_name")).agg(F.count(F.lit(1)).alias("n"))


@op("join_range", "SELECT p_partkey, count(*) AS n FROM part JOIN lineitem ON l_extendedprice BETWEEN p_retailprice AND p_retailprice + 50 GROUP BY p_partkey")
def join_range(s: SparkSession, d: str) -> DataFrame:
    """Ranges of distinct prices spread over buckets of 100, an equi-join on the bucket with counted distinct prices, the rest as a condition."""
    part = table(s, d, "part", "p_partkey", "p_retailprice")
    ranges = part.select("p_retailprice").distinct().withColumn("b", F.explode(F.sequence(F.floor(F.col("p_retailprice") / 100), F.floor((F.col("p_retailprice") + 50) / 100))))
    items = table(s, d, "lineitem", "l_extendedprice").groupBy("l_extendedprice").agg(F.count(F.lit(1)).alias("n")).withColumn("b", F.floor(F.col("l_extendedprice") / 100))
    held = items.join(ranges, "b").where("l_extendedprice between p_retailprice and p_retailprice + 50").groupBy("p_retailprice").agg(F.sum("n").alias("n"))
    return part.join(held, "p_retailprice").groupBy("p_partkey").agg(F.sum("n").alias("n"))


@op("join_asof", "SELECT e.event_id, o.o_orderdate AS last_order FROM events e ASOF LEFT JOIN (SELECT DISTINCT o_orderdate FROM orders) o ON e.ts >= o.o_orderdate")
def join_asof(s: SparkSession, d: str) -> DataFrame:
    """The last order date at or before each event: both in one order per day, earlier days' maxima carried over."""
    orders = table(s, d, "orders", "o_orderdate").select(F.col("o_orderdate").alias("ts")).where("ts is not null").distinct().withColumn("event_id", F.lit(None).cast("long"))
    events = table(s, d, "events", "ts", "event_id").withColumn("asked", F.lit(True))
    both = orders.select("ts", "event_id", F.lit(False).alias("asked"), F.col("ts").alias("o")).union(events.select("ts", "event_id", "asked", F.lit(None).cast("timestamp_ntz"))).withColumn("m", F.date_trunc("day", "ts"))
    inner = both.withColumn("inside", F.max("o").over(Window.partitionBy("m").orderBy("ts").rangeBetween(Window.unboundedPreceding, 0)))
    days = orders.groupBy(F.date_trunc("day", "ts").alias("mo")).agg(F.max("ts").alias("top"))
    asked = inner.where("asked").select("event_id", "m", "inside")
    earlier = asked.select("m").distinct().join(F.broadcast(days), F.col("mo") < F.col("m")).groupBy("m").agg(F.max("top").alias("before"))
    return asked.join(F.broadcast(earlier), "m", "left").select("event_id", F.coalesce("inside", "before").alias("last_order"))


@op("aggregates", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(round(sum(CAST(l_quantity AS DECIMAL(18,2))), 2) AS DOUBLE) AS qty, min(l_shipdate) AS first, max(l_shipdate) AS last, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1, 2")
def aggregates(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("l_quantity").cast("decimal(18,2)")).cast("double").alias("qty"), F.min("l_shipdate").alias("first"), F.max("l_shipdate").alias("last"), F.count_distinct("l_suppkey").alias("suppliers"))


@op("rollup", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def rollup(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@op("cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def cube(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@op("grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def grouping_sets(s: SparkSession, d: str) -> DataFrame:
    table(s, d, "orders").createOrReplaceTempView("grouping_orders")
    return s.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM grouping_orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")


@op("percentiles", "SELECT o_orderstatus, quantile_disc(o_totalprice, 0.1) AS p10, quantile_disc(o_totalprice, 0.5) AS p50 FROM orders GROUP BY 1")
def percentiles(s: SparkSession, d: str) -> DataFrame:
    q = lambda x: F.expr(f"percentile_disc({x}) WITHIN GROUP (ORDER BY o_totalprice)")
    return table(s, d, "orders").groupBy("o_orderstatus").agg(q(0.1).alias("p10"), q(0.5).alias("p50"))


@op("pivot", "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'F') AS f, count(*) FILTER (WHERE l_linestatus = 'O') AS o FROM lineitem GROUP BY 1")
def pivot(s: SparkSession, d: str) -> DataFrame:
    df = table(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1)))
    return df.select("l_returnflag", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))


RANKED = "partition by o_custkey order by o_totalprice desc, o_orderkey"


@op("windows_rank", f"SELECT o_orderkey, row_number() OVER ({RANKED}) AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS dr FROM orders")
def windows_rank(s: SparkSession, d: str) -> DataFrame:
    w, p = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return table(s, d, "orders").select("o_orderkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(p).cast("long").alias("rk"), F.dense_rank().over(p).cast("long").alias("dr"))


@op("windows_analytic", "SELECT o_orderkey, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, first_value(o_orderkey) OVER w AS first, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS near FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey)")
def windows_analytic(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return table(s, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey").over(w).alias("after"), F.first("o_orderkey").over(w).alias("first"), F.count(F.lit(1)).over(w.rowsBetween(-2, 0)).alias("near"))


@op("topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def topk(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "orders", "o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25)


@op("topk_per_group", "SELECT c_mktsegment, c_custkey FROM (SELECT *, row_number() OVER (PARTITION BY c_mktsegment ORDER BY c_acctbal DESC, c_custkey) AS rn FROM customer) WHERE rn <= 3")
def topk_per_group(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("c_mktsegment").orderBy(F.desc("c_acctbal"), "c_custkey")
    return table(s, d, "customer").withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("c_mktsegment", "c_custkey")


@op("set_union", "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier")
def set_union(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "customer").select(F.col("c_nationkey").alias("k")).union(table(s, d, "supplier").select("s_nationkey")).distinct()


@op("set_intersect_except", "SELECT 'both' AS part, k FROM (SELECT l_partkey AS k FROM lineitem WHERE l_quantity > 40 INTERSECT SELECT l_partkey FROM lineitem WHERE l_quantity < 5) UNION ALL SELECT 'only', k FROM (SELECT l_partkey AS k FROM lineitem WHERE l_quantity > 40 EXCEPT SELECT l_partkey FROM lineitem WHERE l_quantity < 5)")
def set_intersect_except(s: SparkSession, d: str) -> DataFrame:
    li = table(s, d, "lineitem", "l_partkey", "l_quantity")
    a, b = li.where("l_quantity > 40").select(F.col("l_partkey").alias("k")), li.where("l_quantity < 5").select(F.col("l_partkey").alias("k"))
    return a.intersect(b).select(F.lit("both").alias("part"), "k").union(a.subtract(b).select(F.lit("only"), "k"))


@op("json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def json(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "events", "event_id", "props").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@op("variant", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def variant(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "events", "props").select(F.variant_get(F.parse_json("props"), "$.k", "long").alias("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n"))


@op("bitmap", "SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY 1")
def bitmap(s: SparkSession, d: str) -> DataFrame:
    """Distinct customers as bitmaps by bucket."""
    o = table(s, d, "orders").groupBy("o_orderpriority", F.bitmap_bucket_number("o_custkey").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("o_custkey")).alias("bits"))
    return o.groupBy("o_orderpriority").agg(F.sum(F.bitmap_count("bits")).alias("customers"))


@op("arrays", "SELECT conv_id, string_agg(role, '>' ORDER BY turn) AS roles, count(*) AS n FROM conversations GROUP BY conv_id")
def arrays(s: SparkSession, d: str) -> DataFrame:
    held = F.sort_array(F.collect_list(F.struct("turn", "role")))
    return table(s, d, "conversations").groupBy("conv_id").agg(F.array_join(F.transform(held, lambda x: x["role"]), ">").alias("roles"), F.count(F.lit(1)).alias("n"))


@op("maps", "SELECT o_custkey, max(CASE WHEN o_orderstatus = 'F' THEN n END) AS f, max(CASE WHEN o_orderstatus = 'O' THEN n END) AS o FROM (SELECT o_custkey, o_orderstatus, count(*) AS n FROM orders GROUP BY 1, 2) GROUP BY 1")
def maps(s: SparkSession, d: str) -> DataFrame:
    by = table(s, d, "orders").groupBy("o_custkey", "o_orderstatus").agg(F.count(F.lit(1)).alias("n"))
    m = by.groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m"))
    return m.select("o_custkey", F.try_element_at("m", F.lit("F")).alias("f"), F.try_element_at("m", F.lit("O")).alias("o"))


@op("dates", "SELECT CAST(year(o_orderdate) AS INT) AS y, CAST(month(o_orderdate) AS INT) AS m, count(*) AS n FROM orders GROUP BY 1, 2")
def dates(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count(F.lit(1)).alias("n"))


@op("strings", "SELECT p_partkey, upper(p_brand) AS brand, CAST(length(p_name) AS INT) AS n, substr(p_type, 1, 3) AS kind, md5(p_name) AS digest FROM part")
def strings(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "part").select("p_partkey", F.upper("p_brand").alias("brand"), F.length("p_name").alias("n"), F.substring("p_type", 1, 3).alias("kind"), F.md5(F.col("p_name").cast("binary")).alias("digest"))


@op("approx_distinct", None)
def approx_distinct(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "lineitem").agg(F.approx_count_distinct("l_partkey").alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("sketch"))


@op("recursive", "WITH RECURSIVE r AS (SELECT 0 AS n UNION ALL SELECT n + 1 FROM r WHERE n < 50) SELECT CAST(n AS INT) AS n, (SELECT count(*) FROM part WHERE p_size = n) AS parts FROM r")
def recursive(s: SparkSession, d: str) -> DataFrame:
    table(s, d, "part").createOrReplaceTempView("recursive_part")
    return s.sql("WITH RECURSIVE r(n) AS (SELECT 0 UNION ALL SELECT n + 1 FROM r WHERE n < 50) SELECT n, count(p_size) AS parts FROM r LEFT JOIN recursive_part ON p_size = n GROUP BY n")


@op("subqueries", "SELECT c_custkey FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer) AND EXISTS (SELECT 1 FROM orders WHERE o_custkey = c.c_custkey AND o_totalprice > 400000)")
def subqueries(s: SparkSession, d: str) -> DataFrame:
    table(s, d, "customer").createOrReplaceTempView("sub_customer")
    table(s, d, "orders").createOrReplaceTempView("sub_orders")
    return s.sql("SELECT c_custkey FROM sub_customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM sub_customer) AND EXISTS (SELECT 1 FROM sub_orders o WHERE o.o_custkey = c.c_custkey AND o_totalprice > 400000)")


@op("null_safe", "SELECT count(*) AS n FROM documents d JOIN labels l ON d.doc_id = l.doc_id WHERE l.toxic IS NOT DISTINCT FROM l.quality")
def null_safe(s: SparkSession, d: str) -> DataFrame:
    return table(s, d, "documents", "doc_id").join(table(s, d, "labels"), "doc_id").where(F.col("toxic").eqNullSafe(F.col("quality"))).agg(F.count(F.lit(1)).alias("n"))
