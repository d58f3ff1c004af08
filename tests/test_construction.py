import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from repairspace import Discrete, Histogram, Knob, Triangular, TruncatedExponential, TruncatedNormal
from repairspace.operators import aggregate as A
from repairspace.operators import linkage as L
from repairspace.operators import nn as N
from repairspace.operators import repairs as R
from repairspace.operators import tree as T
from repairspace.operators.components import connected_components
from repairspace.plans.scratch import Scratch


def parts_at(n, merges, x):
    parent = list(range(n))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for h, i, j in merges:
        if h <= x:
            parent[find(i)] = find(j)
    groups = {}
    for i in range(n):
        groups.setdefault(find(i), set()).add(i)
    return {frozenset(g) for g in groups.values()}


@pytest.mark.parametrize("seed", range(6))
def test_tree_is_lossless(seed):
    rng = random.Random(seed)
    n, lo, hi = rng.randint(1, 14), rng.choice([0, 2]), 9
    merges = [(rng.randint(0, 10), *rng.sample(range(n), 2)) for _ in range(rng.randint(0, 25))] if n > 1 else []
    order, nodes = T.merge_tree(n, merges, lo, hi)
    assert sorted(order) == list(range(n)) and len(nodes) <= 2 * n - 1
    for x in np.arange(lo, hi, 0.5):
        live = {frozenset(order[a : b + 1]) for a, b, birth, death in nodes if birth <= x < death}
        assert live == parts_at(n, [m for m in merges if m[0] < hi], x)


def test_ties_make_one_node():
    _, nodes = T.merge_tree(3, [(1, 0, 1), (1, 1, 2)], 0, 5)
    assert nodes == [(0, 0, 0, 1), (0, 2, 1, 5), (1, 1, 0, 1), (2, 2, 0, 1)]


@pytest.mark.parametrize("linkage", ["complete", "average"])
def test_agglomeration_against_plain(linkage):
    rng = np.random.default_rng(3)
    x = rng.random((12, 2))
    d = np.linalg.norm(x[:, None] - x[None], axis=2)
    clusters, want = [[i] for i in range(12)], []
    how = np.max if linkage == "complete" else np.mean
    while len(clusters) > 1:
        h, i, j = min((how(d[np.ix_(a, b)]), i, j) for i, a in enumerate(clusters) for j, b in enumerate(clusters) if i < j)
        want.append(h)
        clusters[i] = clusters[i] + clusters.pop(j)
    assert np.allclose([m[0] for m in T.agglomerate(d, linkage, np.inf)], want)


def test_line_and_edge_linkage_agree_and_are_lossless(spark):
    rng = random.Random(5)
    rows = [(i, rng.randint(0, 400), i % 3) for i in range(120)] + [(500, None, 1), (None, 3, 1)]
    df = spark.createDataFrame(rows, "id long, v long, b long")
    knob = Knob("t", 1, 6)
    line = L.build_line_linkage(df, id_col="id", value="v", knob=knob)
    clean = df.where("id is not null and v is not null")
    edges = N.band_pairs(clean, "id", "v", 6.0)
    linked = L.build_linkage(clean, edges, id_col="id", knob=knob)
    key = lambda t: sorted((tuple(r.members), r.p_lo, r.p_hi) for r in t.df.collect())
    assert key(line) == key(linked)
    for x in (1.0, 2.0, 3.5, 5.0):
        own = {frozenset(r.members) for r in line.df.where((F.col("p_lo") <= x) & (F.col("p_hi") > x)).collect()}
        once = {}
        for r in L.dedup_line_once(df, id_col="id", value="v", threshold=x).collect():
            once.setdefault(r.cluster_id, set()).add(r.id)
        assert own == {frozenset(s) for s in once.values()}
    sparse = sorted((r.dist for r in L.spanning_forest(edges).collect()))
    assert len(sparse) <= edges.count()
    total = A.aggregate_distribution(line, "count").agg(F.sum(F.col("value") * F.col("prob"))).first()[0]
    assert total == pytest.approx(A.expected_agg(line, []).first()["expected"])
    assert sum(r.prob for r in R.list_repairs(line).collect()) == pytest.approx(1)


def test_empty_and_single(spark):
    df = spark.createDataFrame([(1, 5)], "id long, v long")
    assert [(r.p_lo, r.p_hi) for r in L.build_line_linkage(df, id_col="id", value="v", knob=Knob("t", 0, 3)).df.collect()] == [(0, 3)]
    none = L.build_line_linkage(df.limit(0), id_col="id", value="v", knob=Knob("t", 0, 3))
    assert none.df.count() == 0
    assert [(r.value, r.prob) for r in A.aggregate_distribution(none, "count").collect()] == [(0, 1.0)]


def test_compact_sets_against_brute_force(spark):
    rng = random.Random(9)
    values = rng.sample(range(2000), 60)
    df = spark.createDataFrame(list(enumerate(values)), "id long, v long")
    edges = N.band_pairs(df, "id", "v", 5000)
    got = {tuple(r.members) for r in N.compact_sets(N.knn(edges, 4), 4).collect()}
    want = set()
    order = sorted(range(60), key=values.__getitem__)
    for i in range(60):
        for k in (2, 3, 4):
            s = order[i : i + k]
            if len(s) == k and all(max(abs(values[a] - values[b]) for b in s if b != a) < min(abs(values[a] - values[c]) for c in range(60) if c not in s) for a in s):
                want.add(tuple(sorted(s)))
    # sets with a tie inside a member's list are seen too, those with a tie at the border are not
    assert got == want


@pytest.mark.parametrize("density", [Histogram((0.0, 4.0, 10.0), (3.0, 1.0)), Triangular(3.0), TruncatedExponential(0.4), TruncatedNormal(5.0, 2.0), Discrete((1.0, 4.0), (0.4, 0.6))])
def test_density_columns_equal_numbers(spark, density):
    k = Knob("t", 0, 10, density)
    rows = [(0.0, 1.5), (1.0, 4.0), (4.0, 10.0), (0.0, 10.0)]
    got = spark.createDataFrame(rows, "a double, b double").select("a", "b", k.mass(F.col("a"), F.col("b")).alias("m")).collect()
    for r in got:
        assert r.m == pytest.approx(k.mass_of(r.a, r.b), abs=1e-9)
    assert k.mass_of(0, 10) == pytest.approx(1)


def test_components(spark):
    rng = random.Random(4)
    edges = [(rng.randint(0, 60), rng.randint(0, 60)) for _ in range(45)] + [(i, i + 1) for i in range(100, 160)] + [(200, 200 + i) for i in range(1, 40)]
    df = spark.createDataFrame([*edges, (None, 3)], "a long, b long")
    got = {r.node: r.root for r in connected_components(df, Scratch(spark, "t")).collect()}
    nodes = sorted({x for e in edges for x in e if e[0] != e[1]})
    at = {x: i for i, x in enumerate(nodes)}
    for group in parts_at(len(nodes), [(0, at[a], at[b]) for a, b in edges if a != b], 1):
        own = {nodes[i] for i in group}
        assert {got[x] for x in own} == {min(own)}


def test_pairs_of_sets_with_many_copies(spark):
    """All pairs come out, while only one set of each class is joined and single linkage gets one link for each copy."""
    import itertools
    import random

    from repairspace.operators.candidates import prefix_links, prefix_pairs

    r = random.Random(3)
    base = [sorted(r.sample(range(60), r.randint(1, 30))) for _ in range(40)]
    near = [sorted({*s[1:], r.randrange(60)}) for s in base]
    sets = dict(enumerate(base + near + [base[0]] * 30 + [[]]))
    df = spark.createDataFrame(list(sets.items()), "id long, s array<long>")
    for most in (200, 500, 900):
        want = set()
        for (a, x), (b, y) in itertools.combinations(sets.items(), 2):
            both = len({*x} & {*y})
            union = len({*x} | {*y})
            if x and y and (d := 1000 * (union - both) // union) < most:
                want.add((a, b, d))
        assert {tuple(p) for p in prefix_pairs(df, "id", F.col("s"), most).collect()} == want
    links = prefix_links(df, "id", F.col("s"), 500)
    assert links.where("dist = 0").count() < 60  # 465 pairs among the 31 copies alone


def test_hashed_shingles_tell_what_text_shingles_tell(spark):
    from repairspace.functions import distance as D

    texts = ["", "a", "a b", "a b c", "a b c a b c a", "b a a a a", "ab c d"]
    df = spark.createDataFrame([(t,) for t in texts], "text string").select(D.words(F.col("text")).alias("words"))
    rows = df.select(F.size(D.shingle_hashes(F.col("words"), 3)).alias("n"), F.size(D.word_shingles(F.col("words"), 3)).alias("m")).collect()
    assert [x["n"] for x in rows] == [x["m"] for x in rows] == [0, 1, 1, 1, 3, 2, 1]


def test_records_without_links_form_no_groups(spark):
    """They are rows of the plan itself, alike to those of components."""
    df = spark.createDataFrame([(i, i * 1.5, "x" if i else None, i) for i in range(6)], "id long, v double, s string, k int")
    edges = spark.createDataFrame([(1, 2, 3.0)], "a long, b long, dist double")
    merge = {"v": "avg", "s": "majority", "k": "count"}
    t = L.build_linkage(df, edges, id_col="id", knob=Knob("t", 0, 10), linkage="complete", merge=merge)
    rows = {tuple(r["members"]): (r["left"], r["right"], r["size"], r["min_id"], r["p_lo"], r["p_hi"], r["v"], r["s"], r["k"]) for r in t.df.collect()}
    assert rows[(0,)] == (0, 0, 1, 0, 0.0, 10.0, 0.0, None, 1) and rows[(5,)] == (0, 0, 1, 5, 0.0, 10.0, 7.5, "x", 1)
    assert rows[(1, 2)] == (0, 1, 2, 1, 3.0, 10.0, 2.25, "x", 2) and rows[(2,)][4:6] == (0.0, 3.0) and len(rows) == 7
    assert "Union" in t.df._jdf.queryExecution().optimizedPlan().toString()


def test_nearest_vectors_with_copies_and_ties(spark):
    """No pair of a block becomes a row; ties and copies go to the smaller id."""
    r = random.Random(2)
    rows = [(i, i % 2, [float(r.randrange(4)) for _ in range(3)]) for i in range(90)] + [(200, 7, [1.0, 2.0, 3.0]), (201, None, [1.0]), (202, 0, None)]
    out = N.nearest_in_blocks(spark.createDataFrame(rows, "id long, label int, x array<float>"), "id", "x", ["label"])
    want = {(i, *min((sum((p - q) ** 2 for p, q in zip(x, y, strict=True)) ** 0.5, j) for j, k, y in rows[:90] if k == b and j != i)[::-1]) for i, b, x in rows[:90]}
    assert {tuple(t) for t in out.collect()} == want
    assert "Join" not in out._jdf.queryExecution().optimizedPlan().toString()
