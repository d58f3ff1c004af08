"""Plain relational operators around the methods, each as a query with its SQL."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str):
    def add(f):
        QUERIES[f.__name__] = f
        ORACLES[f.__name__] = sql
        return f

    return add


def read(spark, sf, table):
    return spark.read.parquet(f"{sf}/{table}.parquet")


def cents(c):
    return F.round(F.col(c) * 100).cast("bigint")


@query("SELECT l_returnflag, l_linestatus, CAST(sum(CAST(round(l_quantity) AS BIGINT)) AS BIGINT) AS qty, count(*) AS n, CAST(sum(CAST(round(l_extendedprice*100) AS BIGINT)) AS BIGINT) AS price FROM lineitem WHERE l_shipdate <= TIMESTAMP '1998-09-02' GROUP BY ALL")
def o_hash_aggregate(spark, sf):
    rows = read(spark, sf, "lineitem").where("l_shipdate <= timestamp_ntz'1998-09-02 00:00:00'")
    return rows.groupBy("l_returnflag", "l_linestatus").agg(F.sum(F.round("l_quantity").cast("bigint")).alias("qty"), F.count("*").alias("n"), F.sum(cents("l_extendedprice")).alias("price"))


@query("SELECT l_orderkey, l_linenumber, CAST(round(l_extendedprice * 100) AS BIGINT) * (100 - CAST(round(l_discount * 100) AS BIGINT)) AS revenue FROM lineitem WHERE l_discount BETWEEN 0.05 AND 0.07 AND l_quantity < 10")
def o_project_filter(spark, sf):
    return read(spark, sf, "lineitem").where("l_discount between 0.05 and 0.07 and l_quantity < 10").select("l_orderkey", "l_linenumber", (cents("l_extendedprice") * (100 - cents("l_discount"))).alias("revenue"))


@query("SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%ring' OR regexp_matches(p_name, '^[bc]') AND p_brand IN (SELECT min(p_brand) FROM part)")
def o_predicates(spark, sf):
    p = read(spark, sf, "part")
    first = p.agg(F.min("p_brand").alias("p_brand"))
    named = p.where("p_name like '%ring'").select("p_partkey", "p_name")
    return named.unionByName(p.where(F.col("p_name").rlike("^[bc]")).join(F.broadcast(first), "p_brand").select("p_partkey", "p_name")).distinct()


@query("SELECT r_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def o_broadcast_join(spark, sf):
    # nation and region are dimensions of a fixed size
    n, r = read(spark, sf, "nation"), read(spark, sf, "region")
    c = read(spark, sf, "customer").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return c.groupBy("r_name").agg(F.count("*").alias("n"))


@query("SELECT o_orderpriority, count(*) AS lines FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority")
def o_shuffled_join(spark, sf):
    return read(spark, sf, "orders").hint("shuffle_hash").join(read(spark, sf, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("lines"))


@query("SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
def o_left_join(spark, sf):
    return read(spark, sf, "customer").join(read(spark, sf, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("orders"))


@query("SELECT n_nationkey, s.n AS suppliers, c.n AS customers FROM nation FULL JOIN (SELECT s_nationkey, count(*) AS n FROM supplier GROUP BY 1) s ON s_nationkey = n_nationkey FULL JOIN (SELECT c_nationkey, count(*) AS n FROM customer GROUP BY 1) c ON c_nationkey = n_nationkey")
def o_full_join(spark, sf):
    s = read(spark, sf, "supplier").groupBy("s_nationkey").agg(F.count("*").alias("suppliers"))
    c = read(spark, sf, "customer").groupBy("c_nationkey").agg(F.count("*").alias("customers"))
    n = read(spark, sf, "nation").select("n_nationkey")
    return n.join(s, F.col("n_nationkey") == F.col("s_nationkey"), "full").join(c, F.col("n_nationkey") == F.col("c_nationkey"), "full").select("n_nationkey", "suppliers", "customers")


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')")
def o_semi_join(spark, sf):
    return read(spark, sf, "customer").join(read(spark, sf, "orders").where("o_orderstatus = 'F'"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')")
def o_anti_join(spark, sf):
    return read(spark, sf, "customer").join(read(spark, sf, "orders").where("o_orderpriority = '1-URGENT'"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("SELECT s_suppkey, count(*) AS cheaper FROM supplier JOIN part ON p_retailprice < s_acctbal / 10 GROUP BY s_suppkey")
def o_range_join(spark, sf):
    """An inequality counted through price buckets: whole buckets below by a running sum, the border bucket exactly."""
    s = read(spark, sf, "supplier").select("s_suppkey", (F.col("s_acctbal") / 10).alias("h")).withColumn("k", F.floor("h").cast("long"))
    p = read(spark, sf, "part").select(F.col("p_retailprice").alias("l")).withColumn("k", F.floor("l").cast("long"))
    sizes = p.groupBy("k").agg(F.count("*").alias("n"))
    below = s.select("s_suppkey", "k").join(sizes.select(F.col("k").alias("j"), "n"), F.col("j") < F.col("k")).groupBy("s_suppkey").agg(F.sum("n").alias("n"))
    border = s.join(p, "k").where("l < h").groupBy("s_suppkey").agg(F.count("*").alias("n"))
    return below.unionByName(border).groupBy("s_suppkey").agg(F.sum("n").alias("cheaper"))


@query("SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_orderkey) AS orders FROM lineitem GROUP BY l_suppkey")
def o_distinct_counts(spark, sf):
    return read(spark, sf, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_orderkey").alias("orders"))


@query("SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY CUBE (p_brand, p_type)")
def o_cube(spark, sf):
    return read(spark, sf, "part").cube("p_brand", "p_type").agg(F.count("*").alias("n"))


@query("SELECT l_returnflag, median(l_quantity) AS mid, round(quantile_cont(l_extendedprice, 0.9), 4) AS high FROM lineitem GROUP BY l_returnflag")
def o_ordered_set(spark, sf):
    return read(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.median("l_quantity").alias("mid"), F.round(F.percentile("l_extendedprice", 0.9), 4).alias("high"))


@query("SELECT c_nationkey, string_agg(c_mktsegment, ',' ORDER BY c_mktsegment) AS segments FROM (SELECT DISTINCT c_nationkey, c_mktsegment FROM customer) GROUP BY c_nationkey")
def o_collect(spark, sf):
    return read(spark, sf, "customer").groupBy("c_nationkey").agg(F.array_join(F.array_sort(F.collect_set("c_mktsegment")), ",").alias("segments"))


@query("SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS done, count(*) FILTER (WHERE o_orderstatus <> 'F') AS other FROM orders GROUP BY o_orderpriority")
def o_conditional(spark, sf):
    return read(spark, sf, "orders").groupBy("o_orderpriority").agg(F.count_if(F.col("o_orderstatus") == "F").alias("done"), F.count_if(F.col("o_orderstatus") != "F").alias("other"))


@query("SELECT o_custkey, o_orderkey, CAST(rk AS INTEGER) AS rk FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rk FROM orders) WHERE rk <= 3")
def o_top_per_group(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy(F.col("o_totalprice").desc(), "o_orderkey")
    return read(spark, sf, "orders").withColumn("rk", F.row_number().over(w)).where("rk <= 3").select("o_custkey", "o_orderkey", "rk")


@query("SELECT c_custkey, CAST(round(c_acctbal*100) AS BIGINT) - lag(CAST(round(c_acctbal*100) AS BIGINT)) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS gap FROM customer")
def o_gaps(spark, sf):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return read(spark, sf, "customer").select("c_custkey", (cents("c_acctbal") - F.lag(cents("c_acctbal")).over(w)).alias("gap"))


@query("SELECT o_orderkey, CAST(sum(CAST(round(o_totalprice*100) AS BIGINT)) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS moving FROM orders")
def o_frames(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-2, 0)
    return read(spark, sf, "orders").select("o_orderkey", F.sum(cents("o_totalprice")).over(w).alias("moving"))


@query("SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20 OFFSET 5")
def o_sort_limit(spark, sf):
    return read(spark, sf, "part").select("p_partkey", "p_retailprice").orderBy(F.col("p_retailprice").desc(), "p_partkey").offset(5).limit(20)


@query("SELECT text FROM documents UNION SELECT text FROM benchmark")
def o_union(spark, sf):
    return read(spark, sf, "documents").select("text").unionByName(read(spark, sf, "benchmark").select("text")).distinct()


@query("SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")
def o_except_all(spark, sf):
    return read(spark, sf, "customer").select(F.col("c_nationkey").alias("k")).exceptAll(read(spark, sf, "supplier").select("s_nationkey"))


@query("SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier")
def o_intersect_all(spark, sf):
    return read(spark, sf, "customer").select(F.col("c_nationkey").alias("k")).intersectAll(read(spark, sf, "supplier").select("s_nationkey"))


@query("SELECT p_brand, count(*) FILTER (WHERE p_size <= 10) AS small, count(*) FILTER (WHERE p_size > 10) AS large FROM part GROUP BY p_brand")
def o_pivot(spark, sf):
    p = read(spark, sf, "part").withColumn("s", F.when(F.col("p_size") <= 10, "small").otherwise("large"))
    return p.groupBy("p_brand").pivot("s", ["small", "large"]).count().na.fill(0)


@query("SELECT p_partkey, 'size' AS what, CAST(p_size AS BIGINT) AS v FROM part UNION ALL SELECT p_partkey, 'key', p_partkey FROM part")
def o_unpivot(spark, sf):
    return read(spark, sf, "part").select("p_partkey", F.col("p_size").cast("bigint").alias("size"), F.col("p_partkey").alias("key")).unpivot("p_partkey", ["size", "key"], "what", "v")


@query("SELECT doc_id, CAST(u.pos - 1 AS INTEGER) AS pos, u.line FROM documents, LATERAL (SELECT unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS pos) u")
def o_explode(spark, sf):
    return read(spark, sf, "documents").select("doc_id", F.posexplode(F.split("text", "\n")).alias("pos", "line"))


@query("SELECT c_custkey FROM customer c WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer d WHERE d.c_nationkey = c.c_nationkey)")
def o_correlated(spark, sf):
    c = read(spark, sf, "customer")
    mean = c.groupBy("c_nationkey").agg(F.avg("c_acctbal").alias("m"))
    return c.join(mean, "c_nationkey").where("c_acctbal > m").select("c_custkey")


@query("SELECT md5(text) AS h, count(*) AS n, min(doc_id) AS first FROM documents GROUP BY 1")
def o_exact_duplicates(spark, sf):
    return read(spark, sf, "documents").groupBy(F.md5("text").alias("h")).agg(F.count("*").alias("n"), F.min("doc_id").alias("first"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(epoch(date_trunc('day', ts)) AS BIGINT) AS day FROM events")
def o_json_dates(spark, sf):
    e = read(spark, sf, "events")
    return e.select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"), F.date_trunc("day", F.col("ts").cast("timestamp")).cast("long").alias("day"))


@query("SELECT d.doc_id, coalesce(l.quality, -1) AS quality FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id")
def o_nulls(spark, sf):
    return read(spark, sf, "documents").select("doc_id").join(read(spark, sf, "labels").select("doc_id", "quality"), "doc_id", "left").na.fill(-1, ["quality"])
