"""Registered queries over the given tables, one for each method, variant, baseline and workload, with their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as O
from .functions import distance as D
from .functions import formula as fm
from .knob import Discrete, Histogram, Knob, Triangular, TruncatedExponential, TruncatedNormal, Uniform
from .operators import aggregate as A
from .operators import candidates as C
from .operators import linkage as L
from .operators import merge as M
from .operators import nn as N
from .operators import repairs as R
from .plans.scratch import Scratch
from .relation import RepairTable, apply_alpha_pushdown
from .sources.datagen import make_dirty

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return add


def read(spark: SparkSession, sf: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{table}.parquet")


def cents(c: str):
    return F.round(F.col(c) * 100).cast("bigint")


# -- the dirty relations

SUPP, CUST, PART, CLAMP = Knob("tau_s", 0, 20000), Knob("tau_c", 0, 40000), Knob("tau_p", 0, 8), Knob("tau_p", 2, 6)
GROWTH = Knob("growth", 1, 6, closed="right")


def suppliers(spark, sf) -> DataFrame:
    return read(spark, sf, "supplier").select("s_suppkey", F.col("s_name").alias("name"), cents("s_acctbal").alias("v"), cents("s_acctbal").alias("balance"))


def customers(spark, sf) -> DataFrame:
    return read(spark, sf, "customer").select("c_custkey", F.col("c_name").alias("name"), "c_nationkey", "c_mktsegment", cents("c_acctbal").alias("v"), cents("c_acctbal").alias("balance"))


def parts(spark, sf) -> DataFrame:
    return read(spark, sf, "part").select("p_partkey", "p_name", F.col("p_name").alias("pname"), "p_brand", "p_type", F.col("p_size").cast("bigint").alias("v"), F.col("p_size").cast("bigint").alias("size_"), cents("p_retailprice").alias("price"))


def rt_supp(spark, sf, knob=SUPP, members=True) -> RepairTable:
    return L.build_line_linkage(suppliers(spark, sf), id_col="s_suppkey", value="v", knob=knob, merge={"balance": "avg", "name": "min"}, name="s", members=members)


def rt_cust(spark, sf, knob=CUST, members=True) -> RepairTable:
    return L.build_line_linkage(customers(spark, sf), id_col="c_custkey", value="v", knob=knob, block=["c_nationkey", "c_mktsegment"], merge={"balance": "avg", "name": "longest"}, name="c", members=members)


def rt_part(spark, sf, knob=PART, members=True) -> RepairTable:
    return L.build_line_linkage(parts(spark, sf), id_col="p_partkey", value="v", knob=knob, block=["p_brand", "p_type"], merge={"price": "avg", "size_": "avg", "pname": "min"}, name="p", members=members)


def rt_clamp(spark, sf) -> RepairTable:
    return L.build_line_linkage(parts(spark, sf), id_col="p_partkey", value="v", knob=CLAMP, block=["p_name"], merge={"price": "avg"}, name="p")


def _rows(t: RepairTable, *attrs) -> DataFrame:
    return t.df.select(*attrs, F.col("size").alias("n_records"), "min_id", F.round("p_lo", 6).alias("p_lo"), F.round("p_hi", 6).alias("p_hi"))


ROW = "size_ AS n_records, min_id, round(p_lo, 6) AS p_lo, round(p_hi, 6) AS p_hi"

# -- construction


@query(f"WITH {O.line(O.SUPP, O.SUPP_AGG)} SELECT round(balance, 4) AS balance, name, {ROW} FROM s_rt")
def line_linkage_supplier(spark, sf):
    return _rows(rt_supp(spark, sf, members=False), F.round("balance", 4).alias("balance"), "name")


@query(f"WITH {O.line(O.CUST, O.CUST_AGG)} SELECT c_nationkey, c_mktsegment, round(balance, 4) AS balance, name, {ROW} FROM c_rt")
def line_linkage_customer(spark, sf):
    return _rows(rt_cust(spark, sf, members=False), "c_nationkey", "c_mktsegment", F.round("balance", 4).alias("balance"), "name")


@query(f"WITH {O.line(O.PART, O.PART_AGG)} SELECT p_brand, p_type, round(price, 4) AS price, round(size, 4) AS size_avg, pname, {ROW} FROM t_rt")
def line_linkage_part(spark, sf):
    return _rows(rt_part(spark, sf, members=False), "p_brand", "p_type", F.round("price", 4).alias("price"), F.round("size_", 4).alias("size_avg"), "pname")


@query(f"WITH {O.line(O.CLAMP, {})} SELECT p_name, {ROW} FROM k_rt")
def line_linkage_part_clamped(spark, sf):
    return _rows(rt_clamp(spark, sf), "p_name")


def _cust_points(spark, sf):
    """Customers on the line of balances, their five nearest and the growth of their neighbourhoods."""
    rows = read(spark, sf, "customer").select("c_custkey", cents("c_acctbal").alias("v"))
    lists = Scratch(spark, "neighbours").write(N.line_knn(rows, "c_custkey", "v", 5), "lists")
    return rows, lists, N.line_growth(rows, "c_custkey", "v", lists)


@query(O.nn_table("max"))
def nn_customer_max(spark, sf):
    rows, lists, growth = _cust_points(spark, sf)
    return _rows(N.build_nn(rows, id_col="c_custkey", knob=GROWTH, max_size=5, lists=lists, growth=growth))


@query(O.nn_table("avg"))
def nn_customer_avg(spark, sf):
    rows, lists, growth = _cust_points(spark, sf)
    return _rows(N.build_nn(rows, id_col="c_custkey", knob=GROWTH, max_size=5, growth_agg="avg", lists=lists, growth=growth))


@query(O.nn_table("sum"))
def nn_customer_sum(spark, sf):
    rows, lists, growth = _cust_points(spark, sf)
    return _rows(N.build_nn(rows, id_col="c_custkey", knob=GROWTH, max_size=5, growth_agg="sum", lists=lists, growth=growth))


@query(f"WITH {O.CU}, {O.NN} SELECT CAST(size AS BIGINT) AS n_records, array_to_string(members, ',') AS members FROM sets")
def nn_compact_sets(spark, sf):
    sets = N.compact_sets(_cust_points(spark, sf)[1], 5)
    return sets.select(F.col("size").cast("bigint").alias("n_records"), F.array_join(F.transform("members", lambda m: m.cast("string")), ",").alias("members"))


@query(f"WITH {O.CU}, {O.NN} SELECT id, CAST(growth AS BIGINT) AS growth FROM growth")
def growth_customer(spark, sf):
    return _cust_points(spark, sf)[2]


@query(f"WITH {O.CU}, {O.NN} SELECT id, CAST(k AS INTEGER) AS rank, nbr, CAST(d AS BIGINT) AS dist FROM nn")
def knn_customer(spark, sf):
    return _cust_points(spark, sf)[1]


def doc_words(spark, sf) -> DataFrame:
    return read(spark, sf, "documents").select("doc_id", D.words(F.col("text")).alias("words"))


def doc_pairs(spark, sf):
    return C.prefix_pairs(doc_words(spark, sf), "doc_id", D.shingle_hashes(F.col("words"), 3), 500)


def doc_distances(spark, sf):
    """Distances of given pairs of documents."""
    sets = doc_words(spark, sf).select("doc_id", D.shingle_hashes(F.col("words"), 3).alias("set"))

    def measure(pairs: DataFrame) -> DataFrame:
        met = pairs.join(sets.select(F.col("doc_id").alias("a"), F.col("set").alias("s")), "a").join(sets.select(F.col("doc_id").alias("b"), F.col("set").alias("t")), "b")
        return met.select("a", "b", D.jaccard_thousandths(F.col("s"), F.col("t")).alias("dist"))

    return measure


@query(f"WITH {O.SHINGLES} SELECT a, b, dist FROM edge")
def doc_edges(spark, sf):
    return doc_pairs(spark, sf)


def rt_doc(spark, sf, knob=Knob("tau_d", 0, 500)) -> RepairTable:
    docs = read(spark, sf, "documents").select("doc_id", "text", "lang", "source", "n_chars")
    links = C.prefix_links(doc_words(spark, sf), "doc_id", D.shingle_hashes(F.col("words"), 3), 500)
    return L.build_linkage(docs, links, id_col="doc_id", knob=knob, merge={"lang": "majority", "source": "min", "n_chars": "avg"}, name="d")


DOC_GRID = f"""WITH RECURSIVE {O.SHINGLES}, grid(x) AS (VALUES (0), (100), (250), (400), (499)),
link AS (SELECT x, a, b FROM edge, grid WHERE dist <= x UNION SELECT x, b, a FROM edge, grid WHERE dist <= x),
reach(x, src, dst) AS (SELECT x, a, b FROM link UNION SELECT r.x, r.src, l.b FROM reach r JOIN link l ON l.x = r.x AND l.a = r.dst),
own AS (SELECT g.x, d.doc_id, least(d.doc_id, coalesce(min(r.dst), d.doc_id)) AS root FROM grid g CROSS JOIN documents d LEFT JOIN reach r ON r.x = g.x AND r.src = d.doc_id GROUP BY g.x, d.doc_id)
SELECT CAST(x AS INTEGER) AS x, count(DISTINCT root) AS entities, CAST(max(k) AS BIGINT) AS largest FROM (SELECT x, root, count(*) OVER (PARTITION BY x, root) AS k FROM own) GROUP BY x"""


@query(DOC_GRID)
def doc_linkage_grid(spark, sf):
    t = rt_doc(spark, sf)
    grid = F.explode(F.array(*[F.lit(x) for x in (0, 100, 250, 400, 499)])).alias("x")
    return t.df.select("p_lo", "p_hi", "size", grid).where("p_lo <= x and x < p_hi").groupBy("x").agg(F.count("*").alias("entities"), F.max("size").alias("largest"))


# -- baselines: one result at the expected knob value


@query(f"WITH {O.line(O.CUST, {})} SELECT c_nationkey, c_mktsegment, size_ AS n_records, min_id FROM c_rt WHERE p_lo <= 20000 AND p_hi > 20000")
def dedup_once_single(spark, sf):
    rows = customers(spark, sf)
    once = L.dedup_line_once(rows, id_col="c_custkey", value="v", threshold=CUST.mean(), block=["c_nationkey", "c_mktsegment"])
    return once.join(rows, "c_custkey").groupBy("c_nationkey", "c_mktsegment", "cluster_id").agg(F.count("*").alias("n_records"), F.min("c_custkey").alias("min_id")).drop("cluster_id")


@query(f"""WITH {O.CU}, {O.NN}, grown AS (SELECT s.size, s.members, max(g.growth) AS f FROM (SELECT size, members, unnest(members) AS id FROM sets) s JOIN growth g ON g.id = s.id GROUP BY s.size, s.members),
ok AS (SELECT size, members, unnest(members) AS id FROM grown WHERE f < 3.5), best AS (SELECT id, max(size) AS size FROM ok GROUP BY id),
one AS (SELECT DISTINCT coalesce(o.members, [c.id]) AS members FROM cu c LEFT JOIN best b ON b.id = c.id LEFT JOIN ok o ON o.id = b.id AND o.size = b.size)
SELECT members[1] AS min_id, CAST(len(members) AS BIGINT) AS n_records FROM one""")
def dedup_once_nn(spark, sf):
    rows, lists, growth = _cust_points(spark, sf)
    once = N.dedup_nn_once(rows, id_col="c_custkey", threshold=GROWTH.mean(), max_size=5, lists=lists, growth=growth)
    return once.select(F.get("members", F.lit(0)).alias("min_id"), F.col("size").alias("n_records"))


@query()
def complete_linkage_small(spark, sf):
    t = L.build_linkage(read(spark, sf, "documents").select("doc_id", "lang"), doc_pairs(spark, sf), id_col="doc_id", knob=Knob("tau_d", 0, 500), linkage="complete", merge={"lang": "majority"})
    return _rows(t, "lang")


@query()
def average_linkage_small(spark, sf):
    t = L.build_linkage(read(spark, sf, "documents").select("doc_id", "lang"), doc_pairs(spark, sf), id_col="doc_id", knob=Knob("tau_d", 0, 500), linkage="average", merge={"lang": "majority"}, measure=doc_distances(spark, sf))
    return _rows(t, "lang")


@query()
def cut_linkage_small(spark, sf):
    pairs, classes = C.prefix_classes(doc_words(spark, sf), "doc_id", D.shingle_hashes(F.col("words"), 3), 500)
    t = L.build_linkage(read(spark, sf, "documents").select("doc_id"), pairs, id_col="doc_id", knob=Knob("tau_d", 0, 500), linkage="cut", classes=classes)
    return _rows(t)


@query()
def dedup_once_complete(spark, sf):
    once = L.dedup_once_linkage(read(spark, sf, "documents").select("doc_id"), doc_pairs(spark, sf), id_col="doc_id", threshold=250, linkage="complete")
    return once.select(F.array_min("members").alias("min_id"), F.col("size").alias("n_records"))


@query()
def dedup_once_average(spark, sf):
    once = L.dedup_once_linkage(read(spark, sf, "documents").select("doc_id"), doc_pairs(spark, sf), id_col="doc_id", threshold=250, linkage="average", measure=doc_distances(spark, sf))
    return once.select(F.array_min("members").alias("min_id"), F.col("size").alias("n_records"))


@query()
def shrunk_reps_small(spark, sf):
    """Vectors of one label are candidates of each other; the pairs below the knob's top make the components."""
    rows = read(spark, sf, "embeddings").select("vec_id", "label", F.col("embedding").cast("array<double>").alias("x"))
    edges = C.vector_links(rows, "vec_id", ["label"], "x", "euclid", 1.0)
    return _rows(L.build_linkage(rows, edges, id_col="vec_id", knob=Knob("tau_e", 0, 1.0), linkage="shrunk_reps", vector="x"))


MERGES = ["median_low", "median_high", "min", "max", "sum", "count"]


@query(f"""WITH {O.line(O.PART, {})}, mem AS (SELECT x.p_brand, x.p_type, x.min_id, x.size_, m.v, m.p_name FROM t_rt x JOIN t_rec m ON x.p_brand = m.p_brand AND x.p_type = m.p_type AND m.pos BETWEEN x.l AND x.r),
name_n AS (SELECT p_brand, p_type, min_id, size_, p_name, count(*) AS k FROM mem GROUP BY ALL), maj AS (SELECT p_brand, p_type, min_id, size_, min_by(p_name, struct_pack(k := -k, n := p_name)) AS majority FROM name_n GROUP BY ALL)
SELECT min_id, size_ AS n_records, list_sort(list(v))[(len(list(v)) - 1) // 2 + 1] AS median_low, list_sort(list(v))[len(list(v)) // 2 + 1] AS median_high, min(v) AS min, max(v) AS max, CAST(sum(v) AS BIGINT) AS sum, count(*) AS count,
  min_by(p_name, struct_pack(n := -length(p_name), v := p_name)) AS longest, any_value(majority) AS majority, array_to_string(list_sort(list_distinct(list(p_name))), ',') AS names
FROM mem JOIN maj USING (p_brand, p_type, min_id, size_) GROUP BY p_brand, p_type, min_id, size_""")
def merge_policies(spark, sf):
    records = parts(spark, sf)
    t = L.build_line_linkage(records, id_col="p_partkey", value="v", knob=PART, block=["p_brand", "p_type"])
    base = t.df.select("ent_id", "members", "min_id", F.col("size").alias("n_records"))
    out = base
    for p in MERGES:
        out = out.join(M.merge_members(base, records, "p_partkey", {"v": p}).withColumnRenamed("v", p), "ent_id")
    for name, p in (("longest", "longest"), ("majority", "majority"), ("names", "concat_distinct")):
        out = out.join(M.merge_members(base, records, "p_partkey", {"p_name": p}).withColumnRenamed("p_name", name), "ent_id")
    return out.select("min_id", "n_records", *MERGES, "longest", "majority", "names")


# -- statistics and enumeration


@query(f"WITH {O.line(O.CUST, {})}, {O.cells('c_rt', 0, 40000)} SELECT (SELECT count(*) FROM c_rt) AS rows, (SELECT max(size_) FROM c_rt) AS largest, (SELECT count(*) FROM c_rt WHERE size_ > 1) AS inner_nodes, (SELECT count(*) FROM cell) AS repairs")
def space_stats(spark, sf):
    return R.space_stats(rt_cust(spark, sf, members=False))


@query(f"WITH {O.line(O.SUPP, {})}, {O.cells('s_rt', 0, 20000)} SELECT CAST(row_number() OVER (ORDER BY lo) - 1 AS BIGINT) AS repair_id, lo, hi, round((hi - lo) / 20000.0, 6) AS prob FROM cell")
def list_repairs(spark, sf):
    return R.list_repairs(rt_supp(spark, sf, members=False)).withColumn("prob", F.round("prob", 6))


@query(f"WITH d AS ({O.distribution(O.CUST, {}, 'count(s.min_id)')}) SELECT min(value) AS fewest, max(value) AS most FROM d")
def entity_count_range(spark, sf):
    return R.entity_count_range(rt_cust(spark, sf, members=False))


def _supplier_pairs(spark, sf, weight: str) -> DataFrame:
    places = L.line_leaves(suppliers(spark, sf), id_col="s_suppkey", value="v", knob=SUPP)
    return R.pair_frequency(rt_supp(spark, sf, members=False), weight, places, digits=6)


@query(f"WITH {O.line(O.SUPP, {})}, m AS (SELECT unnest(members) AS id, members, p_lo, p_hi FROM s_rt), p AS (SELECT id AS a, unnest(list_filter(members, lambda x: x > id)) AS b, p_lo, p_hi FROM m) SELECT a, b, round(sum({O.prob(0, 20000)}), 6) AS freq FROM p GROUP BY a, b")
def pair_frequency(spark, sf):
    return _supplier_pairs(spark, sf, "prob")


@query(f"WITH {O.line(O.SUPP, {})}, {O.cells('s_rt', 0, 20000)}, m AS (SELECT unnest(members) AS id, members, p_lo, p_hi FROM s_rt), p AS (SELECT id AS a, unnest(list_filter(members, lambda x: x > id)) AS b, p_lo, p_hi FROM m) SELECT a, b, round(count(*) / (SELECT count(*) FROM cell), 6) AS freq FROM p JOIN cell c ON c.lo >= p.p_lo AND c.hi <= p.p_hi GROUP BY a, b")
def pair_frequency_repairs(spark, sf):
    return _supplier_pairs(spark, sf, "repairs")


@query(f"WITH {O.line(O.SUPP, {})} SELECT count(*) > 0 AS together FROM s_rt WHERE list_has_all(members, [0, 1, 2])")
def ever_together(spark, sf):
    return R.ever_together(rt_supp(spark, sf), [0, 1, 2])


@query(f"WITH {O.line(O.SUPP, {})}, {O.cells('s_rt', 0, 20000)} SELECT count(r.min_id) AS repairs, round(count(r.min_id) / count(DISTINCT c.lo), 6) AS share FROM cell c LEFT JOIN s_rt r ON r.p_lo <= c.lo AND r.p_hi >= c.hi AND list_has_all(r.members, [0, 1])")
def together_share(spark, sf):
    return R.together_share(rt_supp(spark, sf), [0, 1]).withColumn("share", F.round("share", 6))


@query(f"WITH {O.line(O.SUPP, {})}, {O.cells('s_rt', 0, 20000)} SELECT CAST(row_number() OVER (ORDER BY lo) - 1 AS BIGINT) AS repair_id, n_rows, n_recs FROM (SELECT c.lo, count(*) AS n_rows, CAST(sum(r.size_) AS BIGINT) AS n_recs FROM cell c JOIN s_rt r ON r.p_lo <= c.lo AND r.p_hi >= c.hi GROUP BY c.lo)")
def materialize_repairs(spark, sf):
    rows = R.materialize_repairs(rt_supp(spark, sf))
    return rows.groupBy("repair_id").agg(F.countDistinct("ent_id").alias("n_rows"), F.count("*").alias("n_recs"))


# -- relational algebra


@query(f"WITH {O.line(O.CUST, O.CUST_AGG)} SELECT min_id, size_ AS n_records, round(balance, 4) AS balance, round({O.prob(0, 40000)}, 6) AS prob FROM c_rt WHERE balance > 500000")
def u_select(spark, sf):
    t = rt_cust(spark, sf, members=False).where("balance > 500000")
    return t.with_probability().select("min_id", F.col("size").alias("n_records"), F.round("balance", 4).alias("balance"), F.round("prob", 6).alias("prob"))


@query(f"WITH {O.line(O.PART, O.PART_AGG)} SELECT pname, '{{' || array_to_string(members, ',') || '}}' AS lineage, round({O.prob(0, 8)}, 6) AS prob FROM t_rt")
def u_project_bag(spark, sf):
    t = rt_part(spark, sf).select("pname")
    return t.with_probability().select("pname", fm.members_text(F.col("members")).alias("lineage"), F.round("prob", 6).alias("prob"))


UNION_OF = f"""WITH {O.line(O.PART, O.PART_AGG)}, {O.cells('t_rt', 0, 8)}, live AS (SELECT DISTINCT r.pname, c.lo, c.hi FROM t_rt r JOIN cell c ON r.p_lo <= c.lo AND r.p_hi >= c.hi),
pr AS (SELECT pname, sum((hi - lo) / 8.0) AS prob FROM live GROUP BY pname)"""


@query(UNION_OF + """, lin AS (SELECT pname, array_to_string(list_sort(list_distinct(list('{' || array_to_string(members, ',') || '}'))), ' | ') AS lineage FROM t_rt GROUP BY pname) SELECT pname, lineage, round(prob, 6) AS prob FROM lin JOIN pr USING (pname)""")
def u_project_distinct(spark, sf):
    t = rt_part(spark, sf).select_distinct("pname")
    unique = F.array_distinct(F.col("lineage"))
    return t.df.select("pname", fm.lineage_text(unique).alias("lineage"), F.round(t.probability(), 6).alias("prob"))


@query(UNION_OF + " SELECT pname, round(prob, 6) AS prob FROM pr")
def u_project_distinct_windowed(spark, sf):
    t = rt_part(spark, sf, members=False)
    return t.distinct_intervals("pname").groupBy("pname").agg(F.round(F.sum(PART.mass(F.col("p_lo"), F.col("p_hi"))), 6).alias("prob"))


TWO = f"WITH {O.line(O.CUST, O.CUST_AGG)}, {O.line(O.PART, O.PART_AGG)}, met AS (SELECT c.balance, t.price, c.members AS cm, t.members AS tm, c.p_lo AS cl, c.p_hi AS ch, t.p_lo AS tl, t.p_hi AS th FROM c_rt c JOIN t_rt t ON c.balance / 10 >= t.price)"


#: Cents of a bucket of prices in the affordability join.
PRICE_BUCKET = 1000.0


def _afforded() -> tuple:
    return F.col("balance") / 10, F.col("price")


def _affordable_sides(spark, sf) -> tuple[RepairTable, RepairTable]:
    """Customer entities and part entities, which a tenth of their balance may pay for, over two knobs."""
    return rt_cust(spark, sf, members=False).select("balance"), rt_part(spark, sf, members=False).select("price")


@query(TWO + f" SELECT round(balance, 4) AS balance, round(price, 4) AS price, '{{' || array_to_string(cm, ',') || '}}' AS l1, '{{' || array_to_string(tm, ',') || '}}' AS l2, round({O.prob(0, 40000, 'cl', 'ch')} * {O.prob(0, 8, 'tl', 'th')} + 1e-9, 6) AS prob FROM met")
def u_join_two_knobs(spark, sf):
    c, p = rt_cust(spark, sf).select("balance"), rt_part(spark, sf).select("price")
    met = c.join_rows(p, at_least=(*_afforded(), PRICE_BUCKET), texts=True)
    return met.select(F.round("balance", 4).alias("balance"), F.round("price", 4).alias("price"), F.col("text_1").alias("l1"), F.col("text_2").alias("l2"), F.round(F.col("prob") + 1e-9, 6).alias("prob"))


SELF = f"WITH {O.line(O.PART, O.PART_AGG)}, met AS (SELECT a.pname, a.min_id AS m1, b.min_id AS m2, a.size_ AS s1, b.size_ AS s2, greatest(a.p_lo, b.p_lo) AS p_lo, least(a.p_hi, b.p_hi) AS p_hi FROM t_rt a JOIN t_rt b ON a.pname = b.pname AND (a.min_id <> b.min_id OR a.size_ <> b.size_ OR a.p_lo <> b.p_lo) AND a.p_lo < b.p_hi AND b.p_lo < a.p_hi)"
SELF_LINEAGE = SELF.replace("a.min_id AS m1,", "list_sort(['{' || array_to_string(a.members, ',') || '}', '{' || array_to_string(b.members, ',') || '}']) AS ln, a.min_id AS m1,")


def _selfjoin(spark, sf) -> RepairTable:
    t = rt_part(spark, sf).with_column("m1", F.col("min_id")).with_column("e1", F.col("ent_id")).select("pname", "m1", "e1")
    u = rt_part(spark, sf).with_column("m2", F.col("min_id")).with_column("e2", F.col("ent_id")).rename("pname", "qname").select("qname", "m2", "e2")
    return t.join(u, (F.col("pname") == F.col("qname")) & (F.col("e1") != F.col("e2")))


@query(SELF_LINEAGE + f" SELECT pname, array_to_string(ln, ' & ') AS lineage, round({O.prob(0, 8)}, 6) AS prob FROM met")
def u_selfjoin_rows(spark, sf):
    """Every pair with its lineage and probability."""
    own = rt_part(spark, sf)
    # clustered once for both sides
    own = own.restricted(Scratch(spark, "selfjoin").write(own.df.select("pname", "ent_id", "p_lo", "p_hi", "members"), "rows"))
    t = own.with_column("e1", F.col("ent_id")).select("pname", "e1")
    u = own.with_column("e2", F.col("ent_id")).rename("pname", "qname").select("qname", "e2")
    met = t.join_rows(u, F.col("e1") != F.col("e2"), texts=True, key=("pname", "qname"))
    lineage = F.concat(F.least("text_1", "text_2"), F.lit(" & "), F.greatest("text_1", "text_2"))
    return met.select("pname", lineage.alias("lineage"), F.round("prob", 6).alias("prob"))


@query(SELF + f" SELECT pname, count(*) AS n, round(sum({O.prob(0, 8)}), 6) AS expected FROM met GROUP BY pname")
def u_selfjoin_same_knob(spark, sf):
    t = _selfjoin(spark, sf)
    return t.df.select("pname", t.probability().alias("p")).groupBy("pname").agg(F.count("*").alias("n"), F.round(F.sum("p"), 6).alias("expected"))


def rt_supp_nation(spark, sf, members=True) -> RepairTable:
    rows = suppliers(spark, sf).join(read(spark, sf, "supplier").select("s_suppkey", "s_nationkey"), "s_suppkey")
    return L.build_line_linkage(rows, id_col="s_suppkey", value="v", knob=SUPP, block=["s_nationkey"], merge={"balance": "avg"}, name="s", members=members)


@query(f"""WITH {O.line(O.CUST, O.CUST_AGG)}, {O.line(O.SUPP_NATION, O.SUPP_AGG)}, met AS (SELECT c.c_nationkey AS k, c.p_lo AS cl, c.p_hi AS ch, s.p_lo AS sl, s.p_hi AS sh FROM c_rt c JOIN n_rt s ON c.c_nationkey = s.s_nationkey WHERE c.balance > s.balance),
ct AS (SELECT * FROM (SELECT k, t AS lo, lead(t) OVER (PARTITION BY k ORDER BY t) AS hi FROM (SELECT k, cl AS t FROM met UNION SELECT k, ch FROM met)) WHERE hi IS NOT NULL),
cs AS (SELECT * FROM (SELECT k, t AS lo, lead(t) OVER (PARTITION BY k ORDER BY t) AS hi FROM (SELECT k, sl AS t FROM met UNION SELECT k, sh FROM met)) WHERE hi IS NOT NULL),
live AS (SELECT DISTINCT m.k, ct.lo AS a, ct.hi AS b, cs.lo AS c, cs.hi AS d FROM met m JOIN ct ON m.k = ct.k AND m.cl <= ct.lo AND m.ch >= ct.hi JOIN cs ON m.k = cs.k AND m.sl <= cs.lo AND m.sh >= cs.hi)
SELECT k AS nation, round(sum((b - a) / 40000.0 * (d - c) / 20000.0), 6) AS prob FROM live GROUP BY k""")
def u_compose_spj(spark, sf):
    """Join over two knobs on the nation, selection and a duplicate-free projection; the probability is of a union of boxes."""
    c = rt_cust(spark, sf, members=False).select("c_nationkey", "balance")
    s = rt_supp_nation(spark, sf, members=False).rename("balance", "owed").select("s_nationkey", "owed")
    out = A.joined_exists(c, s, ("c_nationkey", "s_nationkey"), ("balance", "owed"))
    return out.select(F.col("key").alias("nation"), F.round("prob", 6).alias("prob"))


@query(f"WITH {O.line(O.CUST, {})} SELECT min_id, size_ AS n_records, c_nationkey, c_mktsegment, round({O.prob(0, 40000)}, 6) AS prob FROM c_rt")
def row_probability(spark, sf):
    return rt_cust(spark, sf, members=False).with_probability().select("min_id", F.col("size").alias("n_records"), "c_nationkey", "c_mktsegment", F.round("prob", 6).alias("prob"))


@query(UNION_OF + " SELECT pname, round(prob, 6) AS prob FROM pr WHERE prob >= 0.9 - 1e-12")
def alpha_distinct(spark, sf):
    t = rt_part(spark, sf).select_distinct("pname").alpha_certain(0.9)
    return t.df.select("pname", F.round(t.probability(), 6).alias("prob"))


# -- densities


def _density(d, lo, hi):
    def run(spark, sf):
        t = rt_part(spark, sf, Knob("tau_p", 0, 8, d), members=False)
        return t.with_probability().groupBy("p_lo", "p_hi").agg(F.count("*").alias("n"), F.round(F.max("prob"), 6).alias("prob"))

    return run


def _density_sql(cdf) -> str:
    return f"WITH {O.line(O.PART, {})} SELECT p_lo, p_hi, count(*) AS n, round(({cdf('p_hi')}) - ({cdf('p_lo')}), 6) AS prob FROM t_rt GROUP BY p_lo, p_hi"


QUERIES["density_histogram"] = _density(Histogram((0.0, 2.0, 5.0, 8.0), (1.0, 2.0, 1.0)), 0, 8)
ORACLES["density_histogram"] = _density_sql(lambda x: f"(least({x}, 2) / 2 * 1 + (greatest(least({x}, 5), 2) - 2) / 3 * 2 + (greatest({x}, 5) - 5) / 3 * 1) / 4")
QUERIES["density_triangular"] = _density(Triangular(3.0), 0, 8)
ORACLES["density_triangular"] = _density_sql(lambda x: f"CASE WHEN {x} <= 3 THEN {x} * {x} / 24.0 ELSE 1 - (8 - {x}) * (8 - {x}) / 40.0 END")
QUERIES["density_exponential"] = _density(TruncatedExponential(0.5), 0, 8)
ORACLES["density_exponential"] = _density_sql(lambda x: f"(1 - exp(-0.5 * {x})) / (1 - exp(-4.0))")
QUERIES["density_discrete"] = _density(Discrete((1.0, 3.0, 6.0), (0.2, 0.5, 0.3)), 0, 8)
ORACLES["density_discrete"] = _density_sql(lambda x: f"CASE WHEN {x} >= 8 THEN 1.0 ELSE (CASE WHEN {x} > 1 THEN 0.2 ELSE 0 END) + (CASE WHEN {x} > 3 THEN 0.5 ELSE 0 END) + (CASE WHEN {x} > 6 THEN 0.3 ELSE 0 END) END")
QUERIES["density_normal"] = _density(TruncatedNormal(4.0, 2.0), 0, 8)


# -- aggregates

DIST = lambda df: df.withColumn("prob", F.round("prob", 6))
for _s in ("cells", "sweep", "dyadic"):
    QUERIES[f"agg_count_{_s}"] = lambda spark, sf, s=_s: DIST(A.aggregate_distribution(rt_cust(spark, sf, members=False), "count", strategy=s))
    ORACLES[f"agg_count_{_s}"] = O.distribution(O.CUST, {}, "count(s.min_id)")
QUERIES["agg_sum"] = lambda spark, sf: DIST(A.aggregate_distribution(rt_part(spark, sf, members=False), "sum", F.col("size")))
ORACLES["agg_sum"] = O.distribution(O.PART, {}, "CAST(sum(s.size_) AS BIGINT)")
QUERIES["agg_avg"] = lambda spark, sf: DIST(A.aggregate_distribution(rt_part(spark, sf, members=False), "avg", F.col("size"), scale=6))
ORACLES["agg_avg"] = O.distribution(O.PART, {}, "round(avg(s.size_), 6)")
QUERIES["agg_var"] = lambda spark, sf: DIST(A.aggregate_distribution(rt_part(spark, sf, members=False), "var", F.col("size"), scale=4))
ORACLES["agg_var"] = O.distribution(O.PART, {}, "round(greatest(sum(s.size_ * s.size_) / count(s.size_) - (sum(s.size_) / count(s.size_)) * (sum(s.size_) / count(s.size_)), 0.0), 4)")
QUERIES["agg_min"] = lambda spark, sf: DIST(A.aggregate_distribution(rt_supp(spark, sf, members=False), "min", F.col("balance"), scale=4))
ORACLES["agg_min"] = O.distribution(O.SUPP, O.SUPP_AGG, "round(min(s.balance), 4)")
QUERIES["agg_max"] = lambda spark, sf: DIST(A.aggregate_distribution(rt_supp(spark, sf, members=False), "max", F.col("size")))
ORACLES["agg_max"] = O.distribution(O.SUPP, {}, "max(s.size_)")
QUERIES["agg_after_filter"] = lambda spark, sf: DIST(A.aggregate_distribution(rt_cust(spark, sf, members=False).where("size >= 3"), "count"))
ORACLES["agg_after_filter"] = O.distribution(O.CUST, {}, "count(s.min_id)", "size_ >= 3")


#: Cells of the affordability join: strips of the part knob, in each a running count of signed corners along the other knob.
TWO_CELLS = TWO + """, ev AS (SELECT cl AS u, tl AS v, 1 AS w, hash(cm, tm) AS h FROM met UNION ALL SELECT ch, tl, -1, hash(cm, tm) FROM met UNION ALL SELECT cl, th, -1, hash(cm, tm) FROM met UNION ALL SELECT ch, th, 1, hash(cm, tm) FROM met),
us AS (SELECT DISTINCT u FROM (SELECT u FROM ev UNION ALL SELECT 0.0 UNION ALL SELECT 40000.0)), vs AS (SELECT DISTINCT v FROM (SELECT v FROM ev UNION ALL SELECT 0.0 UNION ALL SELECT 8.0)),
strip AS (SELECT s.v AS strip, e.u, sum(e.w) AS w, sum(e.w * CAST(e.h AS HUGEINT)) AS h FROM vs s JOIN ev e ON e.v <= s.v GROUP BY s.v, e.u),
per AS (SELECT g.strip, g.u, sum(coalesce(p.w, 0)) OVER o AS value, sum(coalesce(p.h, 0)) OVER o AS sig FROM (SELECT vs.v AS strip, us.u FROM vs CROSS JOIN us) g LEFT JOIN strip p ON p.strip = g.strip AND p.u = g.u WINDOW o AS (PARTITION BY g.strip ORDER BY g.u)),
sized AS (SELECT value, sig, (lead(u) OVER (PARTITION BY strip ORDER BY u) - u) / 40000.0 * (SELECT min(x.v) - strip FROM vs x WHERE x.v > strip) / 8.0 AS mass FROM per)"""


@query(TWO_CELLS + " SELECT CAST(value AS BIGINT) AS value, round(sum(mass) + 1e-9, 6) AS prob FROM sized WHERE mass IS NOT NULL GROUP BY value")
def agg_over_join_2d(spark, sf):
    """How many affordable pairs there are, over both knobs."""
    out = A.joined_count_distribution(*_affordable_sides(spark, sf), _afforded())
    return out.withColumn("prob", F.round(F.col("prob") + 1e-9, 6))  # halves are common here


@query(f"""WITH d AS ({O.distribution(O.CUST, {}, 'count(s.min_id)').replace('round(sum((hi - lo) / 40000.0), 6)', 'sum((hi - lo) / 40000.0)')}), r AS (SELECT CAST(value AS DOUBLE) AS value, prob, sum(prob) OVER (ORDER BY value) AS upto FROM d)
SELECT min(value) AS min, max(value) AS max, round(sum(value * prob), 4) AS mean, round(sum(value * value * prob) - sum(value * prob) * sum(value * prob), 2) AS variance, min(value) FILTER (WHERE upto >= 0.025 - 1e-12) AS lo, min(value) FILTER (WHERE upto >= 0.975 - 1e-12) AS hi FROM r""")
def agg_summary_ci(spark, sf):
    s = A.distribution_summary(A.aggregate_distribution(rt_cust(spark, sf, members=False), "count"), 0.95)
    return s.withColumn("mean", F.round("mean", 4)).withColumn("variance", F.round("variance", 2))


@query(f"""WITH {O.line(O.CUST, {})}, pt AS (SELECT c_nationkey, p_lo AS t FROM c_rt UNION SELECT c_nationkey, p_hi FROM c_rt UNION SELECT c_nationkey, 0.0 FROM c_rt UNION SELECT c_nationkey, 40000.0 FROM c_rt),
cell AS (SELECT * FROM (SELECT c_nationkey, t AS lo, lead(t) OVER (PARTITION BY c_nationkey ORDER BY t) AS hi FROM pt) WHERE hi IS NOT NULL),
per AS (SELECT c.c_nationkey, c.lo, c.hi, count(r.min_id) AS value FROM cell c LEFT JOIN c_rt r ON r.c_nationkey = c.c_nationkey AND r.p_lo <= c.lo AND r.p_hi >= c.hi GROUP BY ALL)
SELECT c_nationkey, value, round(sum((hi - lo) / 40000.0), 6) AS prob FROM per GROUP BY c_nationkey, value""")
def agg_grouped(spark, sf):
    return DIST(A.group_distribution(rt_cust(spark, sf, members=False), ["c_nationkey"], "count"))


@query(f"WITH {O.line(O.PART, {})} SELECT p_brand, p_type, round(sum({O.prob(0, 8)}), 6) AS expected FROM t_rt GROUP BY ROLLUP (p_brand, p_type)")
def agg_expected_rollup(spark, sf):
    return A.expected_agg(rt_part(spark, sf, members=False), ["p_brand", "p_type"], how="rollup").withColumn("expected", F.round("expected", 6))


# -- queries about repairs


@query(f"WITH {O.line(O.CUST, O.CUST_AGG)} SELECT c_nationkey, c_mktsegment, round(balance, 4) AS balance, name FROM c_rt WHERE p_lo <= 20000 AND p_hi > 20000")
def extract_mid(spark, sf):
    return rt_cust(spark, sf, members=False).at(tau_c=20000.0).withColumn("balance", F.round("balance", 4))


@query(f"WITH {O.line(O.PART, O.PART_AGG)} SELECT DISTINCT pname FROM t_rt WHERE p_lo <= 4.1 AND p_hi > 4.1")
def extract_after_distinct(spark, sf):
    return rt_part(spark, sf).select_distinct("pname").at(tau_p=4.1)


BEST = f"WITH {O.line(O.CUST, O.CUST_AGG)}, {O.cells('c_rt', 0, 40000)}, best AS (SELECT lo, hi FROM cell ORDER BY round((hi - lo) / 40000.0, 12) DESC, lo LIMIT 1)"


@query(BEST + " SELECT c_nationkey, c_mktsegment, min_id, size_ AS n_records, round(balance, 4) AS balance FROM c_rt JOIN best b ON p_lo <= b.lo AND p_hi >= b.hi")
def most_probable_instance(spark, sf):
    return R.most_probable_instance(rt_cust(spark, sf, members=False)).select("c_nationkey", "c_mktsegment", "min_id", F.col("size").alias("n_records"), F.round("balance", 4).alias("balance"))


@query(BEST + " SELECT lo, hi, round((hi - lo) / 40000.0, 6) AS prob FROM best")
def most_probable_region(spark, sf):
    return R.most_probable_region(rt_cust(spark, sf, members=False)).withColumn("prob", F.round("prob", 6))


@query(TWO_CELLS + " SELECT round(max(p) + 1e-9, 8) AS prob FROM (SELECT sum(mass) AS p FROM sized WHERE mass IS NOT NULL GROUP BY value, sig)")
def most_probable_join(spark, sf):
    """The probability of the likeliest setting of the affordability join."""
    return R.most_probable_joined(*_affordable_sides(spark, sf), _afforded()).agg(F.round(F.max("prob") + 1e-9, 8).alias("prob"))


@query(f"WITH {O.line(O.CUST, {})}, {O.cells('c_rt', 0, 40000)} SELECT lo, hi, round((hi - lo) / 40000.0, 6) AS prob FROM cell ORDER BY round((hi - lo) / 40000.0, 12) DESC, lo LIMIT 10")
def top_repairs(spark, sf):
    return R.top_repairs(rt_cust(spark, sf, members=False), 10).select("lo", "hi", F.round("prob", 6).alias("prob"))


def _alpha(name, make, spec, alpha, cols, sql_cols):
    lo, hi = spec["lo"], spec["hi"]
    QUERIES[name] = lambda spark, sf: make(spark, sf, members=False).alpha_certain(alpha).df.select(*cols, "min_id", F.col("size").alias("n_records"))
    ORACLES[name] = f"WITH {O.line(spec, {})} SELECT {sql_cols} min_id, size_ AS n_records FROM {spec['p']}_rt WHERE {O.prob(lo, hi)} >= {alpha} - 1e-12"


_alpha("alpha_half", rt_cust, O.CUST, 0.5, ["c_nationkey", "c_mktsegment"], "c_nationkey, c_mktsegment,")
_alpha("alpha_half_part", rt_part, O.PART, 0.5, ["p_brand", "p_type"], "p_brand, p_type,")
_alpha("alpha_one_consistent", rt_cust, O.CUST, 1.0, ["c_nationkey", "c_mktsegment"], "c_nationkey, c_mktsegment,")
_alpha("majority_clusters", rt_supp, O.SUPP, 0.5, [], "")


@query(f"WITH {O.line(O.SUPP, {})}, {O.cells('s_rt', 0, 20000)}, k AS (SELECT r.min_id, r.size_, count(*) AS n FROM s_rt r JOIN cell c ON r.p_lo <= c.lo AND r.p_hi >= c.hi GROUP BY r.min_id, r.size_, r.l, r.r) SELECT min_id, size_ AS n_records FROM k WHERE 2 * n >= (SELECT count(*) FROM cell)")
def majority_by_repairs(spark, sf):
    return R.majority_clusters(rt_supp(spark, sf, members=False), "repairs").df.select("min_id", F.col("size").alias("n_records"))


@query(TWO + f" SELECT round(balance, 4) AS balance, round(price, 4) AS price, round({O.prob(0, 40000, 'cl', 'ch')} * {O.prob(0, 8, 'tl', 'th')} + 1e-9, 6) AS prob FROM met WHERE {O.prob(0, 40000, 'cl', 'ch')} * {O.prob(0, 8, 'tl', 'th')} >= 0.5 - 1e-12")
def alpha_join_pushed(spark, sf):
    c, p = rt_cust(spark, sf).select("balance"), rt_part(spark, sf).select("price")
    t = apply_alpha_pushdown(c, p, None, 0.5, at_least=(F.col("balance") / 10, F.col("price"), PRICE_BUCKET))
    return t.df.select(F.round("balance", 4).alias("balance"), F.round("price", 4).alias("price"), F.round(t.probability() + 1e-9, 6).alias("prob"))


TOGETHER = f"WITH {O.line(O.SUPP, {})} SELECT round(coalesce(sum({O.prob(0, 20000)}), 0), 6) AS prob FROM s_rt WHERE list_has_all(members, [0, 1])"
for _m in ("scan", "smallest", "ancestor"):
    QUERIES[f"cluster_prob_{_m}"] = lambda spark, sf, m=_m: R.cluster_probability(rt_supp(spark, sf), [0, 1], m).withColumn("prob", F.round("prob", 6))
    ORACLES[f"cluster_prob_{_m}"] = TOGETHER


@query(f"""WITH {O.line(O.CUST, {})}, p AS (SELECT g.c_nationkey * 100000 + g.pos AS pair, r1.id AS a, r2.id AS b FROM c_gap g JOIN c_rec r1 ON r1.c_nationkey = g.c_nationkey AND r1.c_mktsegment = g.c_mktsegment AND r1.pos = g.pos JOIN c_rec r2 ON r2.c_nationkey = g.c_nationkey AND r2.c_mktsegment = g.c_mktsegment AND r2.pos = g.pos + 1)
SELECT p.a, p.b, round(coalesce(sum({O.prob(0, 40000)}), 0), 6) AS prob FROM p LEFT JOIN c_rt r ON list_contains(r.members, p.a) AND list_contains(r.members, p.b) GROUP BY p.a, p.b""")
def cluster_prob_batch(spark, sf):
    rows = customers(spark, sf)
    w = Window.partitionBy("c_nationkey", "c_mktsegment").orderBy("v", "c_custkey")
    pairs = rows.withColumn("b", F.lead("c_custkey").over(w)).where("b is not null").select(F.struct(F.col("c_custkey").alias("a"), "b").alias("pair"), F.array("c_custkey", "b").alias("ids"))
    return R.cluster_probabilities(rt_cust(spark, sf), pairs).select("pair.a", "pair.b", F.round("prob", 6).alias("prob"))


@query(f"WITH {O.line(O.PART, {})} SELECT p_brand, p_type, min_id, size_ AS n_records, round((least(p_hi, 5) - greatest(p_lo, 2)) / 3.0, 6) AS prob FROM t_rt WHERE greatest(p_lo, 2) < least(p_hi, 5)")
def conditioned_space(spark, sf):
    t = R.condition(rt_part(spark, sf, members=False), where_cell=(2.0, 5.0))
    return t.with_probability().select("p_brand", "p_type", "min_id", F.col("size").alias("n_records"), F.round("prob", 6).alias("prob"))


# -- uncertain merging

OUTCOMES = [("avg", 0.5), ("median_high", 0.5)]
UM = f"""WITH {O.line(O.PART, {'o1': 'avg(CAST(round(m.p_retailprice*100) AS BIGINT))', 'o2': 'CAST(list_sort(list(CAST(round(m.p_retailprice*100) AS BIGINT)))[len(list(m.id)) // 2 + 1] AS DOUBLE)'})},
um AS (SELECT p_brand, p_type, min_id, size_, p_lo, p_hi, price, sum(q) AS q FROM (SELECT *, o1 AS price, 0.5 AS q FROM t_rt UNION ALL SELECT *, o2, 0.5 FROM t_rt) GROUP BY ALL)"""


def _uncertain(spark, sf) -> RepairTable:
    records = parts(spark, sf)
    return M.build_uncertain_merge(rt_part(spark, sf), records, "p_partkey", "price", OUTCOMES)


@query(UM + f" SELECT p_brand, p_type, min_id, size_ AS n_records, round(price, 4) AS price, round({O.prob(0, 8)} * q, 6) AS prob FROM um")
def uncertain_merge(spark, sf):
    return _uncertain(spark, sf).with_probability().select("p_brand", "p_type", "min_id", F.col("size").alias("n_records"), F.round("price", 4).alias("price"), F.round("prob", 6).alias("prob"))


@query(UM + f""", e AS (SELECT price, p_lo AS t FROM um UNION SELECT price, p_hi FROM um), c AS (SELECT * FROM (SELECT price, t AS lo, lead(t) OVER (PARTITION BY price ORDER BY t) AS hi FROM e) WHERE hi IS NOT NULL),
live AS (SELECT c.price, c.lo, c.hi, CASE WHEN max(q) >= 1 - 1e-12 THEN 1.0 ELSE 1 - exp(sum(ln(1 - least(q, 0.999999999999)))) END AS p FROM c JOIN um ON um.price = c.price AND um.p_lo <= c.lo AND um.p_hi >= c.hi GROUP BY c.price, c.lo, c.hi)
SELECT round(price, 4) AS price, round(sum(p * (hi - lo) / 8.0), 5) AS prob FROM live GROUP BY price""")
def uncertain_merge_distinct(spark, sf):
    out = M.projected_probability(_uncertain(spark, sf), "price")
    return out.select(F.round("price", 4).alias("price"), F.round("prob", 5).alias("prob"))


@query(UM + " SELECT p_brand, p_type, min_id, round(price, 4) AS price FROM um WHERE p_lo <= 2.5 AND p_hi > 2.5")
def uncertain_merge_extract(spark, sf):
    t = _uncertain(spark, sf).with_column("min_id", F.col("min_id"))
    return t.at(tau_p=2.5).select("p_brand", "p_type", "min_id", F.round("price", 4).alias("price"))


@query(f"WITH {O.line(O.PART, {})}, mem AS (SELECT x.p_brand, x.p_type, x.l, x.r, x.min_id, x.size_, x.p_lo, x.p_hi, m.p_name FROM t_rt x JOIN t_rec m ON x.p_brand = m.p_brand AND x.p_type = m.p_type AND m.pos BETWEEN x.l AND x.r) SELECT min_id, size_ AS n_records, p_name, round(count(*) / size_ * {O.prob(0, 8)}, 6) AS prob FROM mem GROUP BY p_brand, p_type, l, r, min_id, size_, p_lo, p_hi, p_name")
def members_as_outcomes(spark, sf):
    t = M.members_as_outcomes(rt_part(spark, sf), parts(spark, sf), "p_partkey", "p_name")
    return t.with_probability().select("min_id", F.col("size").alias("n_records"), "p_name", F.round("prob", 6).alias("prob"))


@query()
def mc_distribution(spark, sf):
    return A.sample_distribution(_uncertain(spark, sf), "avg", F.round("price", 0), draws=50)


# -- dirty data, isolated matching, accuracy


@query(f"WITH {O.dirty(10)} SELECT key, name, nation, cents, segment, key % 10000000 AS truth FROM dirty")
def dirty_customer(spark, sf):
    return make_dirty(read(spark, sf, "customer"), 10)


DIRTY_LINE = dict(p="d", table="dirty", id="key", v="cents", block=["nation", "segment"], lo=0, hi=400)


@query(f"WITH {O.dirty(10)}, {O.line(DIRTY_LINE, {})} SELECT nation, segment, {ROW} FROM d_rt")
def line_linkage_dirty(spark, sf):
    t = L.build_line_linkage(make_dirty(read(spark, sf, "customer"), 10), id_col="key", value="cents", knob=Knob("tau_d", 0, 400), block=["nation", "segment"])
    return _rows(t, "nation", "segment")


@query(f"""WITH {O.dirty(10)}, {O.line(DIRTY_LINE, {})}, cl AS (SELECT unnest(members) AS id, nation || segment || l AS c FROM d_rt WHERE p_lo <= 200 AND p_hi > 200), t AS (SELECT id, c, id % 10000000 AS truth FROM cl),
h AS (SELECT sum(n * (n - 1) / 2) AS v FROM (SELECT count(*) AS n FROM t GROUP BY c, truth)), s AS (SELECT sum(n * (n - 1) / 2) AS v FROM (SELECT count(*) AS n FROM t GROUP BY c)), g AS (SELECT sum(n * (n - 1) / 2) AS v FROM (SELECT count(*) AS n FROM t GROUP BY truth))
SELECT round(h.v / s.v, 6) AS precision, round(h.v / g.v, 6) AS recall FROM h, s, g""")
def precision_recall(spark, sf):
    rows = make_dirty(read(spark, sf, "customer"), 10)
    once = L.dedup_line_once(rows, id_col="key", value="cents", threshold=200.0, block=["nation", "segment"])
    out = R.pairwise_precision_recall(once.select(F.col("key").alias("id"), "cluster_id"), rows.select(F.col("key").alias("id"), F.col("truth").alias("truth_id")))
    return out.select(F.round("precision", 6).alias("precision"), F.round("recall", 6).alias("recall"))


#: Agreement shares of matches and of others, by which balances within 90.00 alone are likely matches.
MU = {"near": (0.9, 0.05), "name": (0.3, 0.25)}
MATCH = f"""WITH {O.dirty(10)}, p AS (SELECT a.key AS a, b.key AS b, abs(a.cents - b.cents) < 9000 AS near, a.name = b.name AS name FROM dirty a JOIN dirty b ON a.nation = b.nation AND a.segment = b.segment AND a.key < b.key AND abs(a.cents - b.cents) < 20000),
pm AS (SELECT a, b, 1 / (1 + exp(-(ln(0.1 / 0.9) + CASE WHEN near THEN ln(0.9 / 0.05) ELSE ln((1 - 0.9) / (1 - 0.05)) END + CASE WHEN name THEN ln(0.3 / 0.25) ELSE ln((1 - 0.3) / (1 - 0.25)) END))) AS prob FROM p)"""


def _match(spark, sf):
    rows = make_dirty(read(spark, sf, "customer"), 10).select("key", "name", "cents", "nation", "segment", F.xxhash64("nation", "segment").alias("block"))
    also = {"name": lambda x, y: x["name"] == y["name"], "block": lambda x, y: x["block"]}
    pairs = C.block_pairs(rows, "key", ["nation", "segment"], lambda x, y: F.abs(x["cents"] - y["cents"]), 20000, also=also)
    return R.pair_match_probability(pairs.select("a", "b", "block", (F.col("dist") < 9000).alias("near"), "name"), MU, 0.1)


@query(MATCH + " SELECT a, b, round(prob, 6) AS prob FROM pm")
def pair_match_baseline(spark, sf):
    return _match(spark, sf).select("a", "b", F.round("prob", 6).alias("prob"))


@query(MATCH + ", lk AS (SELECT a, b FROM pm WHERE prob >= 0.5 UNION ALL SELECT b, a FROM pm WHERE prob >= 0.5) SELECT x.b AS a, x.a AS b, y.b AS c FROM lk x JOIN lk y ON x.a = y.a AND x.b < y.b LEFT JOIN pm t ON t.a = x.b AND t.b = y.b WHERE coalesce(t.prob, 0) <= 0.1")
def inconsistent_triples(spark, sf):
    return R.inconsistent_triples(_match(spark, sf), 0.5, 0.1, within="block")


# -- facts through entities, base queries


@query(f"WITH {O.line(O.CUST, {})}, o AS (SELECT o_custkey AS id, count(*) AS k, CAST(sum(CAST(round(o_totalprice*100) AS BIGINT)) AS BIGINT) AS total FROM orders GROUP BY o_custkey) SELECT r.min_id, r.size_ AS n_records, r.c_nationkey, r.c_mktsegment, CAST(coalesce(sum(o.k), 0) AS BIGINT) AS orders, round({O.prob(0, 40000)}, 6) AS prob FROM (SELECT *, unnest(members) AS id FROM c_rt) r LEFT JOIN o ON o.id = r.id GROUP BY r.l, r.min_id, r.size_, r.c_nationkey, r.c_mktsegment, r.p_lo, r.p_hi")
def orders_per_entity(spark, sf):
    t = rt_cust(spark, sf)
    # facts are summed per record before clusters are unfolded
    facts = read(spark, sf, "orders").groupBy(F.col("o_custkey").alias("id")).agg(F.count("*").alias("k"))
    rows = t.with_probability().select("ent_id", "min_id", F.col("size").alias("n_records"), "c_nationkey", "c_mktsegment", "prob", F.explode("members").alias("id"))
    out = rows.join(facts, "id", "left").groupBy("ent_id", "min_id", "n_records", "c_nationkey", "c_mktsegment", "prob").agg(F.coalesce(F.sum("k"), F.lit(0)).alias("orders"))
    return out.drop("ent_id").withColumn("prob", F.round("prob", 6))


@query(f"WITH {O.line(O.PART, {})}, f AS (SELECT l_partkey AS id, CAST(sum(CAST(round(l_extendedprice*100) AS BIGINT)) AS BIGINT) AS rev FROM lineitem GROUP BY l_partkey) SELECT r.p_brand, round(sum(f.rev * {O.prob(0, 8)}), 2) AS expected FROM (SELECT *, unnest(members) AS id FROM t_rt) r JOIN f ON f.id = r.id WHERE r.size_ > 1 GROUP BY r.p_brand")
def revenue_per_entity(spark, sf):
    t = rt_part(spark, sf)
    facts = read(spark, sf, "lineitem").groupBy(F.col("l_partkey").alias("id")).agg(F.sum(cents("l_extendedprice")).alias("rev"))
    rows = t.with_probability().where("size > 1").select("p_brand", "prob", F.explode("members").alias("id"))
    return rows.join(facts, "id").groupBy("p_brand").agg(F.round(F.sum(F.col("rev") * F.col("prob")), 2).alias("expected"))


@query(f"WITH {O.line(O.PART, O.PART_AGG)} SELECT pname FROM t_rt")
def base_select(spark, sf):
    return rt_part(spark, sf, members=False).df.select("pname")


@query(f"WITH {O.line(O.PART, O.PART_AGG)} SELECT a.pname, count(*) AS n FROM t_rt a JOIN t_rt b ON a.pname = b.pname AND (a.min_id <> b.min_id OR a.size_ <> b.size_ OR a.p_lo <> b.p_lo) GROUP BY a.pname")
def base_join(spark, sf):
    t = rt_part(spark, sf, members=False).df.select("pname", "ent_id")
    return t.join(t.select("pname", F.col("ent_id").alias("e2")), "pname").where("ent_id <> e2").groupBy("pname").agg(F.count("*").alias("n"))


@query(f"WITH {O.line(O.PART, O.PART_AGG)} SELECT DISTINCT pname FROM t_rt")
def base_project(spark, sf):
    return rt_part(spark, sf, members=False).df.select("pname").distinct()


# -- other pairs


@query("WITH p AS (SELECT a.vec_id AS a, b.vec_id AS b, sqrt(list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda z: (CAST(z[1] AS DOUBLE) - CAST(z[2] AS DOUBLE)) * (CAST(z[1] AS DOUBLE) - CAST(z[2] AS DOUBLE))))) AS d FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id <> b.vec_id), r AS (SELECT a, b, d, row_number() OVER (PARTITION BY a ORDER BY d, b) AS k FROM p) SELECT a AS id, b AS nbr, round(d, 5) AS dist FROM r WHERE k = 1")
def euclid_nn(spark, sf):
    v = read(spark, sf, "embeddings").select("vec_id", "label", "embedding")
    return N.nearest_in_blocks(v, "vec_id", "embedding", ["label"]).select("id", "nbr", F.round("dist", 5).alias("dist"))


@query("WITH g AS (SELECT p_partkey AS id, p_brand, p_type, list_distinct(list_transform(range(1, greatest(length(p_name) - 1, 1) + 1), lambda i: substr(p_name, i, 2))) AS s FROM part), x AS (SELECT a.id AS a, b.id AS b, len(list_intersect(a.s, b.s)) AS i, len(a.s) AS n, len(b.s) AS m FROM g a JOIN g b ON a.p_brand = b.p_brand AND a.p_type = b.p_type AND a.id < b.id) SELECT a, b, CAST((1000 * (n + m - 2 * i)) // (n + m - i) AS BIGINT) AS dist FROM x WHERE (1000 * (n + m - 2 * i)) // (n + m - i) < 500")
def qgram_edges(spark, sf):
    p = read(spark, sf, "part").select("p_partkey", "p_brand", "p_type", D.qgrams(F.col("p_name"), 2).alias("s"))
    return C.class_pairs(p, "p_partkey", ["p_brand", "p_type"], lambda x, y: D.jaccard_thousandths(x["s"], y["s"]), 500)


@query("SELECT a.p_partkey AS a, b.p_partkey AS b, CAST(levenshtein(a.p_name, b.p_name) AS INTEGER) AS dist FROM part a JOIN part b ON a.p_brand = b.p_brand AND a.p_type = b.p_type AND a.p_partkey < b.p_partkey WHERE levenshtein(a.p_name, b.p_name) < 5")
def edit_edges(spark, sf):
    p = read(spark, sf, "part").select("p_partkey", "p_brand", "p_type", "p_name")
    return C.class_pairs(p, "p_partkey", ["p_brand", "p_type"], lambda x, y: D.edit(x["p_name"], y["p_name"], 5), 5, salt=2)


@query(TWO + " SELECT count(*) AS n, count(*) FILTER (WHERE balance / 10 >= 2 * price) AS twice FROM met")
def range_join_counts(spark, sf):
    c, p = rt_cust(spark, sf, members=False).df.select("balance"), rt_part(spark, sf, members=False).df.select("price")
    met = C.range_join_ge(c, F.col("balance") / 10, p, F.col("price"), PRICE_BUCKET)
    return met.agg(F.count("*").alias("n"), F.count(F.when(F.col("balance") / 10 >= 2 * F.col("price"), 1)).alias("twice"))


# -- streams and leftovers


def _drain(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """All results of a bounded stream, through the memory sink."""
    import uuid

    spark, table = stream.sparkSession, f"{name}_{uuid.uuid4().hex}"
    q = stream.writeStream.format("memory").queryName(table).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(table)


def _drained_state(stream: DataFrame, name: str) -> DataFrame:
    """(key, value) of the last operator's state once a bounded stream has ended: read by tasks from the shared folder, never at the driver."""
    path = Scratch(stream.sparkSession, name).path
    q = stream.writeStream.format("noop").option("checkpointLocation", path).outputMode("update").trigger(availableNow=True).start()
    q.awaitTermination()
    return stream.sparkSession.read.format("statestore").load(path).select("key", "value")


def _event_files(spark, sf):
    from .plans.scratch import Scratch

    folder = f"{Scratch(spark, 'events').path}/in"
    read(spark, sf, "events").repartitionByRange(10, "ts").sortWithinPartitions("ts").write.parquet(folder)
    return folder


@query("SELECT event_type, CAST(epoch(time_bucket(INTERVAL 1 HOUR, ts)) AS BIGINT) AS start, count(*) AS n FROM events GROUP BY ALL")
def stream_window_counts(spark, sf):
    from .streaming.windows import read_events, window_counts

    out = _drain(window_counts(read_events(spark, _event_files(spark, sf)), late="3650 days"), "windows", "complete")
    return out.select("event_type", F.col("w.start").cast("long").alias("start"), "n")


USER_LINE = dict(p="u", table="usr", id="user_id", v="cents", block=[], lo=0, hi=500)


@query(f"""WITH usr AS (SELECT user_id, CAST(round(sum(value) * 100) AS BIGINT) AS cents FROM events GROUP BY user_id), {O.line(USER_LINE, {})}, m AS (SELECT min_id, size_ AS n_records, p_lo, p_hi, unnest(members) AS user_id FROM u_rt)
SELECT min_id, n_records, CAST(epoch(time_bucket(INTERVAL 1 HOUR, e.ts)) AS BIGINT) AS start, round(sum({O.prob(0, 500)}) + 1e-9, 6) AS expected FROM m JOIN events e USING (user_id) GROUP BY min_id, n_records, p_lo, 3""")
def stream_entity_counts(spark, sf):
    """Hourly events of each candidate entity of users; the drained stream's windows are all there, open ones too."""
    from .streaming.windows import entity_counts, read_events

    users = read(spark, sf, "events").groupBy("user_id").agg(F.round(F.sum("value") * 100).cast("bigint").alias("v"))
    t = L.build_line_linkage(users, id_col="user_id", value="v", knob=Knob("tau_u", 0, 500))
    state = _drained_state(entity_counts(read_events(spark, _event_files(spark, sf)), t, late="3650 days"), "entities")
    (window, entity), total = state.schema["key"].dataType.names, state.schema["value"].dataType.names[0]
    out = state.select(F.col("key")[window].alias("w"), F.col("key")[entity].alias("ent_id"), F.col("value")[total].alias("expected"))
    out = out.join(t.df.select("ent_id", "min_id", F.col("size").alias("n_records")), "ent_id")
    return out.select("min_id", "n_records", F.col("w.start").cast("long").alias("start"), F.round(F.col("expected") + 1e-9, 6).alias("expected"))


@query("WITH e AS (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before, event_id FROM events), s AS (SELECT user_id, sum(CASE WHEN before IS NULL OR ts - before >= INTERVAL 30 MINUTE THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM e), g AS (SELECT user_id, k, count(*) AS n FROM s GROUP BY user_id, k) SELECT user_id, n, count(*) AS sessions FROM g GROUP BY user_id, n")
def events_sessions(spark, sf):
    e = read(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    s = e.groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n"))
    return s.groupBy("user_id", "n").agg(F.count("*").alias("sessions"))


@query("WITH e AS (SELECT *, event_type = 'purchase' AS bought FROM events) SELECT a.event_id, max_by(b.event_id, struct_pack(t := b.ts, i := b.event_id)) AS last_before FROM e a LEFT JOIN e b ON b.user_id = a.user_id AND NOT b.bought AND (b.ts < a.ts OR b.ts = a.ts AND b.event_id < a.event_id) WHERE a.bought GROUP BY a.event_id")
def asof_events(spark, sf):
    """The last other event of the user before each purchase: one window, no join."""
    e = read(spark, sf, "events").withColumn("bought", F.col("event_type") == "purchase")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(~F.col("bought"), F.col("event_id")), ignorenulls=True).over(w)
    return e.select("event_id", "bought", last.alias("last_before")).where("bought").drop("bought")


def _pair_tables(spark, sf):
    t = rt_part(spark, sf, members=False).with_column("pn", F.col("pname"))
    return t.where("price > 98000").select("pn"), t.where("size > 1").select("pn")


SETS = f"""WITH {O.line(O.PART, O.PART_AGG)}, {O.cells('t_rt', 0, 8)}, a AS (SELECT DISTINCT r.pname, c.lo, c.hi FROM t_rt r JOIN cell c ON r.p_lo <= c.lo AND r.p_hi >= c.hi WHERE r.price > 98000), b AS (SELECT DISTINCT r.pname, c.lo, c.hi FROM t_rt r JOIN cell c ON r.p_lo <= c.lo AND r.p_hi >= c.hi WHERE r.size_ > 1)"""


def _world_sets(spark, sf):
    from .operators.sets import live_cells

    a, b = _pair_tables(spark, sf)
    cells = A.cells_of(rt_part(spark, sf, members=False))
    return live_cells(a, cells, ["pn"]), live_cells(b, cells, ["pn"])


def _set_query(name, how, op):
    def run(spark, sf):
        from .operators import sets as S

        a, b = _world_sets(spark, sf)
        return getattr(S, how)(a, b).groupBy(F.col("pn").alias("pname")).agg(F.round(F.sum(PART.mass(F.col("t"), F.col("next"))), 6).alias("prob"))

    QUERIES[name] = run
    ORACLES[name] = f"{SETS}, r AS (SELECT * FROM a {op} SELECT * FROM b) SELECT pname, round(sum((hi - lo) / 8.0), 6) AS prob FROM r GROUP BY pname"


_set_query("union_u", "union", "UNION")
_set_query("intersect_u", "intersect", "INTERSECT")
_set_query("minus_u", "minus", "EXCEPT")


@query(f"{SETS} SELECT pname, round(sum((hi - lo) / 8.0), 6) AS prob FROM a WHERE EXISTS (SELECT 1 FROM b WHERE b.pname = a.pname AND b.lo = a.lo) GROUP BY pname")
def semi_u(spark, sf):
    a, b = _world_sets(spark, sf)
    return a.join(b, ["pn", "t", "next"], "left_semi").groupBy(F.col("pn").alias("pname")).agg(F.round(F.sum(PART.mass(F.col("t"), F.col("next"))), 6).alias("prob"))


@query(f"{SETS} SELECT pname, round(sum((hi - lo) / 8.0), 6) AS prob FROM a WHERE NOT EXISTS (SELECT 1 FROM b WHERE b.pname = a.pname AND b.lo = a.lo) GROUP BY pname")
def anti_u(spark, sf):
    a, b = _world_sets(spark, sf)
    return a.join(b, ["pn", "t", "next"], "left_anti").groupBy(F.col("pn").alias("pname")).agg(F.round(F.sum(PART.mass(F.col("t"), F.col("next"))), 6).alias("prob"))


@query(f"WITH {O.line(O.CUST, O.CUST_AGG)} SELECT c_nationkey, count(*) AS n, round(sum({O.prob(0, 40000)}), 6) AS expected FROM c_rt WHERE p_lo <= 20000 AND p_hi > 20000 GROUP BY c_nationkey")
def sql_surface(spark, sf):
    """Extraction and probability in plain SQL over a view and the SQL functions."""
    from . import sqlapi

    sqlapi.register(spark, customer_entities=rt_cust(spark, sf, members=False))
    return spark.sql("SELECT c_nationkey, count(*) AS n, round(sum(rs_prob_uniform(p_lo, p_hi, 0D, 40000D)), 6) AS expected FROM customer_entities WHERE rs_contains(p_lo, p_hi, 20000D) GROUP BY c_nationkey")


@query("SELECT CAST(floor(a.d / 100.0) AS BIGINT) AS bin, count(*) AS n FROM (SELECT CAST(round(c_acctbal*100) AS BIGINT) - lag(CAST(round(c_acctbal*100) AS BIGINT)) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS d FROM customer) a WHERE d BETWEEN 0 AND 40000 - 1 GROUP BY 1")
def density_from_sample(spark, sf):
    """A histogram of gaps between neighbouring balances, from which a density can be taken."""
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    gaps = read(spark, sf, "customer").select((cents("c_acctbal") - F.lag(cents("c_acctbal")).over(w)).alias("d")).where("d between 0 and 39999")
    h = Histogram.from_sample(gaps, "d", 400, 0, 40000)
    rows = [(i, int(n)) for i, n in enumerate(h.weights) if n]
    return spark.createDataFrame(rows, "bin bigint, n bigint")
