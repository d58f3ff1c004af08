"""SQL texts, for any engine with window functions, that give what the registered queries give."""

from __future__ import annotations

CUST = dict(p="c", table="customer", id="c_custkey", v="CAST(round(c_acctbal*100) AS BIGINT)", block=["c_nationkey", "c_mktsegment"], lo=0, hi=40000)
SUPP = dict(p="s", table="supplier", id="s_suppkey", v="CAST(round(s_acctbal*100) AS BIGINT)", block=[], lo=0, hi=20000)
SUPP_NATION = SUPP | dict(p="n", block=["s_nationkey"])
PART = dict(p="t", table="part", id="p_partkey", v="CAST(p_size AS BIGINT)", block=["p_brand", "p_type"], lo=0, hi=8)
CLAMP = dict(p="k", table="part", id="p_partkey", v="CAST(p_size AS BIGINT)", block=["p_name"], lo=2, hi=6)

CUST_AGG = {"balance": "avg(m.v)", "name": "min_by(m.c_name, struct_pack(n := -length(m.c_name), v := m.c_name))"}
SUPP_AGG = {"balance": "avg(m.v)", "name": "min(m.s_name)"}
PART_AGG = {"price": "avg(CAST(round(m.p_retailprice*100) AS BIGINT))", "size": "avg(m.v)", "pname": "min(m.p_name)"}


def line(spec: dict, aggs: dict[str, str] | None = None, tag: str = "") -> str:
    """CTEs of a repair table of one attribute; the last is <p><tag>_rt."""
    p, block = spec["p"] + tag, spec["block"]
    part = f"PARTITION BY {', '.join(block)}" if block else ""
    cols = "".join(f"{b}, " for b in block)
    own = lambda a: "".join(f"{a}.{b}, " for b in block)
    on = lambda a, b: " AND ".join([f"{a}.{x} = {b}.{x}" for x in block] or ["TRUE"])
    lo, hi = f"CAST({spec['lo']} AS DOUBLE)", f"CAST({spec['hi']} AS DOUBLE)"
    extra = "".join(f", {e} AS {a}" for a, e in (aggs or {}).items())
    return f"""
{p}_rec AS (SELECT *, {spec['id']} AS id, {spec['v']} AS v, row_number() OVER ({part} ORDER BY {spec['v']}, {spec['id']}) AS pos, count(*) OVER ({part}) AS n FROM {spec['table']}),
{p}_gap AS (SELECT {cols} pos, n, lead(v) OVER ({part} ORDER BY pos) - v AS g FROM {p}_rec),
{p}_node AS (
  SELECT DISTINCT {cols} l, r, g FROM (
    SELECT {own('a')} a.g, coalesce(max(c.pos) FILTER (WHERE c.pos < a.pos), 0) + 1 AS l, coalesce(min(c.pos) FILTER (WHERE c.pos > a.pos), a.n) AS r
    FROM {p}_gap a LEFT JOIN {p}_gap c ON {on('a', 'c')} AND c.g > a.g WHERE a.g < {spec['hi']} GROUP BY {own('a')} a.pos, a.g, a.n)
  UNION ALL SELECT {cols} pos, pos, CAST(NULL AS BIGINT) FROM {p}_rec),
{p}_life AS (
  SELECT {own('n')} n.l, n.r, greatest(coalesce(CAST(n.g AS DOUBLE), {lo}), {lo}) AS p_lo, least(coalesce(CAST(gl.g AS DOUBLE), {hi}), coalesce(CAST(gr.g AS DOUBLE), {hi}), {hi}) AS p_hi
  FROM {p}_node n LEFT JOIN {p}_gap gl ON {on('gl', 'n')} AND gl.pos = n.l - 1 LEFT JOIN {p}_gap gr ON {on('gr', 'n')} AND gr.pos = n.r),
{p}_rt AS (
  SELECT {own('x')} x.l, x.r, CAST(x.r - x.l + 1 AS BIGINT) AS size_, x.p_lo, x.p_hi, min(m.id) AS min_id, list_sort(list(m.id)) AS members{extra}
  FROM {p}_life x JOIN {p}_rec m ON {on('x', 'm')} AND m.pos BETWEEN x.l AND x.r WHERE x.p_lo < x.p_hi GROUP BY {own('x')} x.l, x.r, x.p_lo, x.p_hi)"""


def cells(rt: str, lo: float, hi: float, name: str = "cell") -> str:
    return f"""
{name}_pt AS (SELECT p_lo AS t FROM {rt} UNION SELECT p_hi FROM {rt} UNION SELECT CAST({lo} AS DOUBLE) UNION SELECT CAST({hi} AS DOUBLE)),
{name} AS (SELECT * FROM (SELECT t AS lo, lead(t) OVER (ORDER BY t) AS hi FROM {name}_pt) WHERE hi IS NOT NULL)"""


def prob(lo: float, hi: float, a: str = "p_lo", b: str = "p_hi") -> str:
    return f"(({b} - {lo}) / {float(hi - lo)} - ({a} - {lo}) / {float(hi - lo)})"


def distribution(spec: dict, aggs: dict, value: str, where: str = "TRUE") -> str:
    rt = f"{spec['p']}_rt"
    return f"""WITH {line(spec, aggs)}, sel AS (SELECT * FROM {rt} WHERE {where}), {cells('sel', spec['lo'], spec['hi'])},
per AS (SELECT c.lo, c.hi, {value} AS value FROM cell c LEFT JOIN sel s ON s.p_lo <= c.lo AND s.p_hi >= c.hi GROUP BY c.lo, c.hi)
SELECT value, round(sum((hi - lo) / {float(spec['hi'] - spec['lo'])}), 6) AS prob FROM per GROUP BY value"""


NN = """pr AS (SELECT a.id, b.id AS nbr, abs(a.v - b.v) AS d FROM cu a JOIN cu b ON a.id <> b.id),
nn AS (SELECT * FROM (SELECT id, nbr, d, row_number() OVER (PARTITION BY id ORDER BY d, nbr) AS k FROM pr) WHERE k <= 5),
near AS (SELECT id, min(d) AS m FROM pr GROUP BY id),
growth AS (SELECT p.id, count(*) FILTER (WHERE p.d < 2 * n.m) AS growth FROM pr p JOIN near n ON p.id = n.id GROUP BY p.id),
lst AS (SELECT id, list(nbr ORDER BY k) AS ns, list(d ORDER BY k) AS ds FROM nn GROUP BY id),
cand AS (SELECT s.size, list_sort(list_prepend(id, ns[1:s.size - 1])) AS members, (len(ns) < s.size OR ds[s.size - 1] < ds[s.size]) AS strict FROM lst, (VALUES (2), (3), (4), (5)) s(size) WHERE len(ns) >= s.size - 1),
sets AS (SELECT size, members FROM cand GROUP BY size, members HAVING count(*) = size AND bool_and(strict))"""
CU = "cu AS (SELECT c_custkey AS id, CAST(round(c_acctbal*100) AS BIGINT) AS v FROM customer)"


def nn_table(how: str) -> str:
    return f"""WITH {CU}, {NN},
grown AS (SELECT s.size, s.members, {how}(g.growth) AS f FROM (SELECT size, members, unnest(members) AS id FROM sets) s JOIN growth g ON g.id = s.id GROUP BY s.size, s.members),
every AS (SELECT CAST(1 AS INTEGER) AS size, [id] AS members, CAST(0 AS DOUBLE) AS f FROM cu UNION ALL SELECT size, members, CAST(f AS DOUBLE) FROM grown),
lived AS (SELECT e.size, e.members, greatest(e.f, CAST(1 AS DOUBLE)) AS p_lo, least(coalesce(min(CAST(g.f AS DOUBLE)), CAST(6 AS DOUBLE)), CAST(6 AS DOUBLE)) AS p_hi FROM every e LEFT JOIN grown g ON g.size > e.size AND list_contains(g.members, e.members[1]) GROUP BY e.size, e.members, e.f)
SELECT CAST(size AS BIGINT) AS n_records, members[1] AS min_id, round(p_lo, 6) AS p_lo, round(p_hi, 6) AS p_hi FROM lived WHERE p_lo < p_hi"""


def dirty(share: int) -> str:
    copy = "CAST(cents + (key * 7919) % 401 - 200 AS BIGINT)"
    broken = "substr(name, 1, CAST(key % length(name) AS BIGINT)) || '#' || substr(name, CAST(key % length(name) AS BIGINT) + 2)"
    return f"""base AS (SELECT c_custkey AS key, c_name AS name, c_nationkey AS nation, CAST(round(c_acctbal*100) AS BIGINT) AS cents, c_mktsegment AS segment FROM customer),
dirty AS (SELECT * FROM base UNION ALL SELECT key + 10000000, {broken}, nation, {copy}, segment FROM base WHERE key % 100 < {share}
  UNION ALL SELECT key + 20000000, {broken}, nation, {copy}, segment FROM base WHERE key % 1000 < {share})"""


SHINGLES = """w AS (SELECT doc_id, list_filter(string_split_regex(lower(coalesce(text, '')), '[^\\p{L}\\p{N}]+'), lambda x: x <> '') AS w FROM documents),
sh AS (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] ELSE list_distinct(list_transform(range(1, greatest(len(w) - 2, 1) + 1), lambda i: array_to_string(w[i:i + 2], ' '))) END AS s FROM w),
tok AS (SELECT doc_id, len(s) AS n, unnest(s) AS t FROM sh),
inter AS (SELECT a.doc_id AS a, b.doc_id AS b, any_value(a.n) AS na, any_value(b.n) AS nb, count(*) AS i FROM tok a JOIN tok b ON a.t = b.t AND a.doc_id < b.doc_id GROUP BY a.doc_id, b.doc_id),
edge AS (SELECT a, b, CAST((1000 * (na + nb - 2 * i)) // (na + nb - i) AS BIGINT) AS dist FROM inter WHERE (1000 * (na + nb - 2 * i)) // (na + nb - i) < 500)"""
