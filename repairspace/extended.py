"""Further registered queries: the algebra of worlds and regions, stored forms, constraints, SQL and function surface, leakage."""

from __future__ import annotations

from dataclasses import replace

import pandas as pd
from pyspark.sql import SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as O
from . import workloads as W
from .functions import distance as D
from .functions import formula as fm
from .knob import Knob
from .operators import aggregate as A
from .operators import candidates as C
from .operators import linkage as L
from .operators import repairs as R
from .operators import sets as S
from .plans.scratch import Scratch
from .relation import RepairTable
from .workloads import CUST, PART, SUPP, customers, query, read, rt_cust, rt_part, rt_supp

# -- worlds


@query(O.distribution(O.CUST, {}, "count(s.min_id)"))
def worlds_count(spark, sf):
    """The count distribution by its meaning: the plain count in every repair."""
    t = rt_cust(spark, sf, members=False)
    return R.run_in_worlds(t, ["ent_id"], lambda rows, key: rows.groupBy(key).agg(F.count("*").alias("value"))).groupBy("value").agg(F.round(F.sum("prob"), 6).alias("prob"))


WORLD_GROUPS = f"""WITH {O.line(O.PART, O.PART_AGG)}, {O.cells('t_rt', 0, 8)}, per AS (SELECT c.lo, c.hi, r.p_brand, count(DISTINCT r.pname) AS names FROM cell c JOIN t_rt r ON r.p_lo <= c.lo AND r.p_hi >= c.hi GROUP BY ALL)
SELECT p_brand, names, round(sum((hi - lo) / 8.0), 6) AS prob FROM per GROUP BY p_brand, names"""


@query(WORLD_GROUPS)
def worlds_grouped_distinct(spark, sf):
    """A query without an algorithm of its own (distinct names of each brand), executed in every repair."""
    t = rt_part(spark, sf, members=False)
    out = R.run_in_worlds(t, ["p_brand", "pname"], lambda rows, key: rows.groupBy(key, "p_brand").agg(F.countDistinct("pname").alias("names")))
    return out.groupBy("p_brand", "names").agg(F.round(F.sum("prob"), 6).alias("prob"))


RESTORE = (0.0, 500.0, 5000.0, 19999.0)


@query(f"WITH {O.line(O.SUPP, {})} SELECT x, count(*) AS clusters, count(*) AS equal FROM s_rt, (VALUES {', '.join(f'({x:.1f}::DOUBLE)' for x in RESTORE)}) g(x) WHERE p_lo <= x AND x < p_hi GROUP BY x")
def restore_check(spark, sf):
    """Clusters restored from the stored table without members, and how many of them a fresh clustering makes, too."""
    rows = W.suppliers(spark, sf)
    leaves = L.line_leaves(rows, id_col="s_suppkey", value="v", knob=SUPP)
    path = f"{Scratch(spark, 'restore').path}/table"
    replace(rt_supp(spark, sf, members=False), leaves=leaves).save(path)
    restored = R.restore_repairs(RepairTable.load(spark, path), RESTORE).select("x", F.col("members").alias("ids"))
    fresh = None
    for x in RESTORE:
        once = L.dedup_line_once(rows, id_col="s_suppkey", value="v", threshold=x).groupBy("cluster_id").agg(F.sort_array(F.collect_list("s_suppkey")).alias("ids")).select(F.lit(x).alias("x"), "ids")
        fresh = once if fresh is None else fresh.unionByName(once)
    own = restored.groupBy("x").agg(F.count("*").alias("clusters"))
    return own.join(restored.join(fresh, ["x", "ids"]).groupBy("x").agg(F.count("*").alias("equal")), "x")


SETS = W.SETS


@query(f"{SETS}, r AS (SELECT pname, p_lo, p_hi FROM t_rt WHERE price > 98000 UNION ALL SELECT pname, p_lo, p_hi FROM t_rt WHERE size_ > 1) SELECT pname, count(*) AS rows, round(sum({O.prob(0, 8)}), 6) AS expected FROM r GROUP BY pname")
def union_all_u(spark, sf):
    a, b = W._pair_tables(spark, sf)
    t = S.union_all(a, b)
    return t.df.groupBy(F.col("pn").alias("pname")).agg(F.count("*").alias("rows"), F.round(F.sum(t.probability()), 6).alias("expected"))


@query(f"{SETS}, m AS (SELECT a.pname, a.lo, a.hi, EXISTS (SELECT 1 FROM b WHERE b.pname = a.pname AND b.lo = a.lo) AS matched FROM a) SELECT pname, matched, round(sum((hi - lo) / 8.0), 6) AS prob FROM m GROUP BY pname, matched")
def left_outer_u(spark, sf):
    a, b = W._pair_tables(spark, sf)
    out = S.left_outer(a, b, ["pn"])
    return out.select(F.col("pn").alias("pname"), "matched", F.round(fm.measure_intervals(F.col("region"), PART), 6).alias("prob"))


@query(f"""{SETS}, pa AS (SELECT pname, sum((hi - lo) / 8.0) AS p FROM a GROUP BY pname), pm AS (SELECT a.pname, sum((a.hi - a.lo) / 8.0) AS p FROM a WHERE NOT EXISTS (SELECT 1 FROM b WHERE b.pname = a.pname AND b.lo = a.lo) GROUP BY a.pname)
SELECT pa.pname, round(pa.p, 6) AS own, round(1 - pa.p, 6) AS outside, round(coalesce(pm.p, 0), 6) AS without_other FROM pa LEFT JOIN pm USING (pname)""")
def region_algebra(spark, sf):
    """Measure of regions, of their complements and of their differences."""
    a, b = W._pair_tables(spark, sf)
    none = F.array().cast("array<struct<lo:double,hi:double>>")
    met = S.regions(a, ["pn"], "own").join(S.regions(b, ["pn"], "other"), "pn", "left")
    size = lambda r: F.round(fm.measure_intervals(r, PART), 6)
    return met.select(F.col("pn").alias("pname"), size(F.col("own")).alias("own"), size(fm.complement_intervals(F.col("own"), PART)).alias("outside"), size(fm.minus_intervals(F.col("own"), F.coalesce("other", none), PART)).alias("without_other"))


# -- summaries and states


@query(f"""WITH d AS ({O.distribution(O.CUST, {}, 'count(s.min_id)').replace('round(sum((hi - lo) / 40000.0), 6)', 'sum((hi - lo) / 40000.0)')}), r AS (SELECT CAST(value AS DOUBLE) AS value, sum(prob) OVER (ORDER BY value) AS upto FROM d)
SELECT share, min(value) AS value FROM r, (VALUES (0.1::DOUBLE), (0.5::DOUBLE), (0.9::DOUBLE)) s(share) WHERE upto >= share - 1e-12 GROUP BY share""")
def agg_quantiles(spark, sf):
    return A.quantiles(A.aggregate_distribution(rt_cust(spark, sf, members=False), "count"), [0.1, 0.5, 0.9])


@query(f"""WITH d AS ({O.distribution(O.CUST, {}, 'count(s.min_id)').replace('round(sum((hi - lo) / 40000.0), 6)', 'sum((hi - lo) / 40000.0)')}), m AS (SELECT min(value) + (max(value) - min(value)) // 2 AS least FROM d)
SELECT least, round(sum(prob) FILTER (WHERE value >= least), 6) AS prob FROM d, m GROUP BY least""")
def agg_tail(spark, sf):
    """How likely are more entities than the middle of the possible range?"""
    pdf = A.aggregate_distribution(rt_cust(spark, sf, members=False), "count")
    ends = pdf.agg(F.min("value").alias("a"), F.max("value").alias("b")).first()
    least = ends["a"] + (ends["b"] - ends["a"]) // 2
    return A.tail_probability(pdf, least).select(F.lit(least).cast("bigint").alias("least"), F.round("prob", 6).alias("prob"))


@query(O.distribution(O.PART, O.PART_AGG, "count(DISTINCT s.pname)"))
def agg_count_distinct(spark, sf):
    """States are sets of names, which no sweep can take back: dyadic nodes."""
    return W.DIST(A.aggregate_distribution(rt_part(spark, sf, members=False), "count_distinct", F.col("pname")))


#: A user's own state: which of the first 32 sizes of clusters occur, as bits.
SIZE_BITS = A.StateAlgebra({"b": lambda x: F.pow(F.lit(2.0), F.least(x, F.lit(31))).cast("bigint")}, {"b": F.bit_or}, lambda s: F.coalesce(s["b"], F.lit(0).cast("bigint")))


@query(O.distribution(O.SUPP, {}, "coalesce(bit_or(CAST(1 AS BIGINT) << CAST(least(s.size_, 31) AS BIGINT)), 0)"))
def agg_user_state(spark, sf):
    return W.DIST(A.aggregate_distribution(rt_supp(spark, sf, members=False), SIZE_BITS, F.col("size")))


# -- constraints


CONSTRAINED = f"""WITH {O.line(O.SUPP, {})}, r AS (SELECT min(p_lo) AS lo, max(p_lo) AS hi FROM s_rt WHERE size_ > 1)
SELECT min_id, size_ AS n_records, round((least(p_hi, hi) - greatest(p_lo, lo)) / (hi - lo) + 1e-9, 6) AS prob FROM s_rt, r WHERE greatest(p_lo, lo) < least(p_hi, hi)"""


@query(CONSTRAINED)
def constrained_pairs(spark, sf):
    """The space given that the suppliers that meet first are together and the ends of the cluster born last are apart."""
    t = rt_supp(spark, sf)
    leaves = L.line_leaves(W.suppliers(spark, sf), id_col="s_suppkey", value="v", knob=SUPP)
    nodes = t.df.where("size > 1")
    first = nodes.orderBy("p_lo", "min_id").first()["members"][:2]
    last = nodes.orderBy(F.desc("p_lo"), "min_id").limit(1).select("comp_id", F.explode(F.array("left", "right")).alias("pos"))
    ends = [r["rec_id"] for r in last.join(leaves, ["comp_id", "pos"]).select("rec_id").collect()]
    out = R.condition(t, must=[tuple(first)], cannot=[tuple(ends)])
    return out.with_probability().select("min_id", F.col("size").alias("n_records"), F.round(F.col("prob") + 1e-9, 6).alias("prob"))


@query(f"""WITH {O.line(O.SUPP, {'lo_v': 'min(m.v)', 'hi_v': 'max(m.v)'})}, w AS (SELECT least(coalesce(min(p_lo) FILTER (WHERE hi_v - lo_v > 30000), 20000), 20000) AS hi FROM s_rt)
SELECT min_id, size_ AS n_records, round((least(p_hi, hi) - p_lo) / hi + 1e-9, 6) AS prob FROM s_rt, w WHERE p_lo < least(p_hi, hi)""")
def constrained_width(spark, sf):
    """The space given that no cluster of suppliers is wider than 300.00."""
    rows = W.suppliers(spark, sf).withColumn("w", F.col("v"))
    t = L.build_line_linkage(rows, id_col="s_suppkey", value="v", knob=SUPP, merge={"balance": "min", "w": "max"}, name="s", members=False)
    out = R.condition(t, largest=("balance", "w", 30000))
    return out.with_probability().select("min_id", F.col("size").alias("n_records"), F.round(F.col("prob") + 1e-9, 6).alias("prob"))


# -- stored forms


def _saved(spark, sf, t: RepairTable) -> str:
    path = f"{Scratch(spark, 'saved').path}/table"
    t.save(path)
    return path


@query(f"WITH {O.line(O.CUST, O.CUST_AGG)} SELECT way, x, count(*) AS n, round(sum(balance), 2) AS total FROM c_rt, (VALUES (100.0::DOUBLE), (20000.0::DOUBLE), (39999.0::DOUBLE)) g(x), (VALUES ('index'), ('scan')) w(way) WHERE p_lo <= x AND x < p_hi GROUP BY way, x")
def extract_two_ways(spark, sf):
    """Extraction from a stored table by a scan and by its layout."""
    path = _saved(spark, sf, rt_cust(spark, sf, members=False))
    t, out = RepairTable.load(spark, path), None
    for x in (100.0, 20000.0, 39999.0):
        for way, rows in (("scan", t.at(tau_c=x)), ("index", RepairTable.lookup(spark, path, x))):
            one = rows.agg(F.count("*").alias("n"), F.round(F.sum("balance"), 2).alias("total")).select(F.lit(way).alias("way"), F.lit(x).alias("x"), "n", "total")
            out = one if out is None else out.unionByName(one)
    return out


@query(f"""WITH {O.line(O.CUST, O.CUST_AGG)}, {O.line(O.SUPP_NATION, O.SUPP_AGG)} SELECT x, y, count(*) AS n, round(sum(c.balance - s.balance), 2) AS total
FROM c_rt c JOIN n_rt s ON c.c_nationkey = s.s_nationkey AND c.balance > s.balance, (VALUES (100.0::DOUBLE, 19000.0::DOUBLE), (20000.0::DOUBLE, 50.0::DOUBLE)) g(x, y) WHERE c.p_lo <= x AND x < c.p_hi AND s.p_lo <= y AND y < s.p_hi GROUP BY x, y""")
def region_index_two_knobs(spark, sf):
    """Points of two knobs looked up in a stored grid of regions."""
    c = rt_cust(spark, sf, members=False).select("c_nationkey", "balance")
    s = W.rt_supp_nation(spark, sf, members=False).rename("balance", "owed").select("s_nationkey", "owed")
    t = c.join_boxes(s, "c_nationkey = s_nationkey and balance > owed")
    path = f"{Scratch(spark, 'regions').path}/index"
    R.RegionIndex.build(t, path)
    out = None
    for x, y in ((100.0, 19000.0), (20000.0, 50.0)):
        rows = R.RegionIndex(spark, path).lookup({"tau_c": x, "tau_s": y})
        one = rows.agg(F.count("*").alias("n"), F.round(F.sum(F.col("balance") - F.col("owed")), 2).alias("total")).select(F.lit(x).alias("x"), F.lit(y).alias("y"), "n", "total")
        out = one if out is None else out.unionByName(one)
    return out


@query(f"""WITH {O.line(O.CUST, {})}, p AS (SELECT r1.id AS a, r2.id AS b FROM c_rec r1 JOIN c_rec r2 ON r1.c_nationkey = r2.c_nationkey AND r1.c_mktsegment = r2.c_mktsegment AND r2.pos = r1.pos + 3)
SELECT p.a, p.b, round(coalesce(sum({O.prob(0, 40000)}), 0), 6) AS prob FROM p LEFT JOIN c_rt r ON list_contains(r.members, p.a) AND list_contains(r.members, p.b) GROUP BY p.a, p.b""")
def cluster_prob_stored(spark, sf):
    """Pairs three places apart, from the stored hierarchy: the greatest gap between two places is where they meet."""
    rows = customers(spark, sf)
    path = f"{Scratch(spark, 'hierarchy').path}/table"
    R.StoredHierarchy.build(rows, path, id_col="c_custkey", value="v", knob=CUST, block=["c_nationkey", "c_mktsegment"])
    w = Window.partitionBy("c_nationkey", "c_mktsegment").orderBy("v", "c_custkey")
    pairs = rows.select(F.col("c_custkey").alias("a"), F.lead("c_custkey", 3).over(w).alias("b")).where("b is not null")
    return R.StoredHierarchy(spark, path, CUST).probabilities(pairs).select("a", "b", F.round("prob", 6).alias("prob"))


@query("SELECT form, count(*) AS n, CAST(sum(n_nationkey) AS BIGINT) AS keys, min(n_name) AS first FROM nation, (VALUES ('csv'), ('json'), ('orc'), ('parquet')) f(form) GROUP BY form")
def file_formats(spark, sf):
    """The same rows written and read with an explicit schema in four formats."""
    rows, out = read(spark, sf, "nation"), None
    folder = Scratch(spark, "formats").path
    for form in ("csv", "json", "orc", "parquet"):
        options = {"header": "true"} if form == "csv" else {}
        rows.write.format(form).options(**options).mode("overwrite").save(f"{folder}/{form}")
        back = spark.read.format(form).options(**options).schema(rows.schema).load(f"{folder}/{form}")
        one = back.agg(F.count("*").alias("n"), F.sum("n_nationkey").alias("keys"), F.min("n_name").alias("first")).select(F.lit(form).alias("form"), "n", "keys", "first")
        out = one if out is None else out.unionByName(one)
    return out


# -- functions of the surface


@query(f"WITH {O.line(O.CUST, {})}, {O.cells('c_rt', 0, 40000)}, pt AS (SELECT lo AS t, row_number() OVER (ORDER BY lo) - 1 AS k FROM cell UNION ALL SELECT max(hi), count(*) FROM cell) SELECT r.min_id, r.size_ AS n_records, CAST(b.k - a.k AS BIGINT) AS cells FROM c_rt r JOIN pt a ON a.t = r.p_lo JOIN pt b ON b.t = r.p_hi")
def udtf_dyadic_nodes(spark, sf):
    """The dyadic nodes of every life by a table function: their widths add up to the number of cells."""
    from .sqlapi import register_table_functions

    register_table_functions(spark)
    counted = R.repair_ranks(rt_cust(spark, sf, members=False))
    counted.select("ent_id", "min_id", F.col("size").alias("n_records"), "a", "b").createOrReplaceTempView("rs_ranked")
    nodes = spark.sql("SELECT ent_id, min_id, n_records, n.level FROM rs_ranked, LATERAL rs_dyadic_nodes(a, b) n")
    return nodes.groupBy("ent_id", "min_id", "n_records").agg(F.sum(F.pow(F.lit(2.0), F.col("level"))).cast("bigint").alias("cells")).drop("ent_id")


@query(f"WITH {O.line(O.PART, {'gm': 'exp(avg(ln(m.p_retailprice)))'})} SELECT min_id, size_ AS n_records, round(gm, 4) AS price FROM t_rt")
def udaf_geometric_mean(spark, sf):
    """A user's own merge policy as a grouped-aggregate pandas function."""

    @F.pandas_udf("double")
    def geometric(v: pd.Series) -> float:
        import numpy as np

        return float(np.exp(np.log(v).mean()))

    t, prices = rt_part(spark, sf), read(spark, sf, "part").select("p_partkey", "p_retailprice")
    rows = t.df.select("ent_id", "min_id", F.col("size").alias("n_records"), F.explode("members").alias("p_partkey")).join(prices, "p_partkey")
    return rows.groupBy("ent_id", "min_id", "n_records").agg(F.round(geometric("p_retailprice"), 4).alias("price")).drop("ent_id")


@query(f"WITH {O.line(O.CUST, {})} SELECT c_nationkey, count(*) AS n, round(sum({O.prob(0, 40000)}), 6) AS expected FROM c_rt WHERE c_mktsegment = 'BUILDING' AND p_lo <= 5000 AND p_hi > 5000 GROUP BY c_nationkey")
def sql_lateral_clauses(spark, sf):
    """Boxes of a nested table unfolded by LATERAL in SQL."""
    rt_cust(spark, sf).nested().df.createOrReplaceTempView("rs_nested_customers")
    return spark.sql("""
        SELECT c_nationkey, count(*) AS n, round(sum((s.hi - s.lo) / 40000D), 6) AS expected FROM rs_nested_customers,
        LATERAL (SELECT c.box[0].lo AS lo, c.box[0].hi AS hi FROM (SELECT explode(support) AS c)) s
        WHERE c_mktsegment = 'BUILDING' AND s.lo <= 5000 AND s.hi > 5000 GROUP BY c_nationkey""")


@query(f"""WITH RECURSIVE {O.line(O.SUPP, {})}, up(x, l, r, birth) AS (SELECT l, l, r, p_lo FROM s_rt WHERE l = r UNION ALL SELECT u.x, n.l, n.r, n.p_lo FROM up u JOIN s_rt n ON n.p_lo > u.birth AND n.l <= u.l AND n.r >= u.r AND n.p_lo = (SELECT min(m.p_lo) FROM s_rt m WHERE m.l <= u.l AND m.r >= u.r AND (m.l < u.l OR m.r > u.r)))
SELECT CAST(depth AS BIGINT) AS depth, count(*) AS leaves FROM (SELECT x, count(*) - 1 AS depth FROM up GROUP BY x) GROUP BY depth""")
def recursive_depth(spark, sf):
    """Depth of the supplier hierarchy by walks from each leaf to its root, which double their steps in each round."""
    depths = R.node_depths(rt_supp(spark, sf, members=False))
    return depths.where("left = right").groupBy("depth").agg(F.count("*").alias("leaves"))


@query("SELECT c_nationkey, count(*) AS n, CAST(sum(CAST(round(c_acctbal * 100) AS BIGINT)) AS BIGINT) AS cents FROM customer WHERE (c_custkey * 7919) % 1000 < 100 GROUP BY c_nationkey")
def sampled_records(spark, sf):
    """A tenth of the records, drawn by arithmetic on the key: the same in every run and engine."""
    rows = read(spark, sf, "customer").where((F.col("c_custkey") * 7919) % 1000 < 100)
    return rows.groupBy("c_nationkey").agg(F.count("*").alias("n"), F.sum(W.cents("c_acctbal")).alias("cents"))


@query()
def sampled_split(spark, sf):
    """A random split with a seed; parts are disjoint and whole."""
    a, b = read(spark, sf, "customer").randomSplit([0.8, 0.2], seed=7)
    return a.agg(F.lit("fit").alias("part"), F.count("*").alias("n")).unionByName(b.agg(F.lit("rest").alias("part"), F.count("*").alias("n")))


@query("""WITH p AS (SELECT a.c_custkey AS a, b.c_custkey AS b, a.c_acctbal AS x, b.c_acctbal AS y, a.c_name AS n, b.c_name AS m FROM customer a JOIN customer b ON a.c_nationkey = b.c_nationkey AND a.c_mktsegment = b.c_mktsegment AND a.c_custkey < b.c_custkey)
SELECT a, b, CAST(abs(round(x * 100) - round(y * 100)) + 1000 * levenshtein(n, m) AS BIGINT) AS dist FROM p WHERE abs(round(x * 100) - round(y * 100)) + 1000 * levenshtein(n, m) < 50000""")
def weighted_edges(spark, sf):
    """Balance and name together: cents and a thousand for each edit."""
    rows = customers(spark, sf).select("c_custkey", "name", "c_nationkey", "c_mktsegment", "v")
    dist = lambda x, y: D.weighted([(D.abs_diff(x["v"], y["v"]), 1), (F.levenshtein(x["name"], y["name"]), 1000)]).cast("bigint")
    return C.class_pairs(rows, "c_custkey", ["c_nationkey", "c_mktsegment"], dist, 50000, near=("v", 50000))


@query("WITH p AS (SELECT a.vec_id AS a, b.vec_id AS b, 1 - list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda z: CAST(z[1] AS DOUBLE) * CAST(z[2] AS DOUBLE))) / sqrt(list_sum(list_transform(a.embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE))) * list_sum(list_transform(b.embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE)))) AS d FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id < b.vec_id) SELECT a, b, round(d, 5) AS dist FROM p WHERE d < 0.8")
def cosine_edges(spark, sf):
    v = read(spark, sf, "embeddings").select("vec_id", "label", "embedding")
    return C.vector_pairs(v, "vec_id", ["label"], "embedding", "cosine", 0.8, digits=5)


@query("WITH p AS (SELECT a.o_orderkey AS a, b.o_orderkey AS b, abs(date_diff('day', CAST(a.o_orderdate AS DATE), CAST(b.o_orderdate AS DATE))) AS d FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderkey < b.o_orderkey AND a.o_orderpriority = b.o_orderpriority) SELECT a, b, CAST(d AS INTEGER) AS dist FROM p WHERE d < 30")
def days_edges(spark, sf):
    """Orders of one customer and priority within 30 days."""
    o = read(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_orderpriority", F.col("o_orderdate").cast("date").alias("day"))
    return C.block_pairs(o, "o_orderkey", ["o_custkey", "o_orderpriority"], lambda x, y: D.days_apart(x["day"], y["day"]), 30)


# -- leakage


LEAK_GRID = (100, 250, 499)


@query(f"""WITH RECURSIVE documents AS (SELECT doc_id, text FROM main.documents UNION ALL SELECT -1 - item_id, text FROM benchmark), {O.SHINGLES}, grid(x) AS (VALUES {', '.join(f'({x})' for x in LEAK_GRID)}),
link AS (SELECT x, a, b FROM edge, grid WHERE dist <= x UNION SELECT x, b, a FROM edge, grid WHERE dist <= x),
reach(x, src, dst) AS (SELECT x, a, b FROM link WHERE a < 0 UNION SELECT r.x, r.src, l.b FROM reach r JOIN link l ON l.x = r.x AND l.a = r.dst)
SELECT CAST(g.x AS INTEGER) AS x, -1 - d.doc_id AS item_id, max(CASE WHEN r.dst >= 0 THEN 1 ELSE 0 END) > 0 AS leaked FROM grid g CROSS JOIN documents d LEFT JOIN reach r ON r.x = g.x AND r.src = d.doc_id WHERE d.doc_id < 0 GROUP BY g.x, d.doc_id""")
def benchmark_leakage(spark, sf):
    """Benchmark items that share a cluster with a document, at some knob values."""
    t = leakage_table(spark, sf)
    own = t.df.select("p_lo", "p_hi", F.explode("members").alias("id"), (F.exists("members", lambda m: m >= 0)).alias("leaked")).where("id < 0")
    grid = F.explode(F.array(*[F.lit(x) for x in LEAK_GRID])).alias("x")
    return own.select("*", grid).where("p_lo <= x and x < p_hi").select("x", (-1 - F.col("id")).alias("item_id"), "leaked")


def leakage_table(spark: SparkSession, sf: str) -> RepairTable:
    """Documents and benchmark items (with ids below zero) clustered together."""
    docs = read(spark, sf, "documents").select("doc_id", "text")
    both = docs.unionByName(read(spark, sf, "benchmark").select((-1 - F.col("item_id")).alias("doc_id"), "text"))
    words = both.select("doc_id", D.words(F.col("text")).alias("words"))
    links = C.prefix_links(words, "doc_id", D.shingle_hashes(F.col("words"), 3), 500)
    return L.build_linkage(both.select("doc_id"), links, id_col="doc_id", knob=Knob("tau_d", 0, 500), name="d")
