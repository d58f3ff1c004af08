import random
from dataclasses import replace

import numpy as np
import pytest
from pyspark.sql import functions as F

from repairspace import extended, experiments, workloads as W
from repairspace.functions import formula as fm
from repairspace.knob import Knob, Triangular
from repairspace.operators import aggregate as A
from repairspace.operators import linkage as L
from repairspace.operators import nn as N
from repairspace.operators import repairs as R
from repairspace.operators.components import connected_components
from repairspace.operators.tree import agglomerate, merge_tree, merged
from repairspace.plans.scratch import Scratch


def test_line_nodes_against_merge_tree():
    rng = random.Random(1)
    for _ in range(200):
        values = np.sort(np.array([rng.randint(0, 25) for _ in range(rng.randint(1, 30))]))
        lo, hi = rng.choice([(0, 3), (1, 5), (0, 30)])
        comp = np.cumsum(np.r_[0, np.diff(values) >= hi])
        left, right, birth, death = L.line_nodes(values, comp, lo, hi)
        _, nodes = merge_tree(len(values), [(float(b - a), i, i + 1) for i, (a, b) in enumerate(zip(values, values[1:]))], lo, hi)
        assert sorted(zip(left.tolist(), right.tolist(), birth.tolist(), death.tolist())) == sorted(nodes)


def test_merge_policies_over_ranges():
    rng = random.Random(2)
    ids = np.array(rng.sample(range(1000), 40))
    left = np.array([rng.randint(0, 39) for _ in range(60)])
    right = np.array([rng.randint(a, 39) for a in left])
    for values in ([rng.choice([None, 1, 2, 7]) for _ in ids], [rng.choice([None, "a", "bb", "cc"]) for _ in ids]):
        policies = ["count", "min", "max", "latest", "first_by(id)", "majority", "concat_distinct", "median_low"]
        for p in [*policies, *(["longest"] if "a" in values else ["avg", "sum"])]:
            want = [merged(values[a : b + 1], p, ids.tolist()[a : b + 1]) for a, b in zip(left, right)]
            assert L._merged_ranges(values, ids, p, left, right) == want, p


def test_one_large_component_without_members(spark, monkeypatch):
    monkeypatch.setattr(L, "CLUSTER_ROWS", 5_000)
    monkeypatch.setattr(L, "OUTPUT_ROWS", 7_000)
    rows = spark.range(40_000).select("id", (F.col("id") * F.col("id")).alias("v"), F.lit(0).alias("b"))
    t = L.build_line_linkage(rows, id_col="id", value="v", knob=Knob("k", 0, 1e9), block=["b"], merge={"v": "max"}, members=False)
    got = t.df.agg(F.count("*").alias("n"), F.max("size").alias("size"), F.countDistinct("comp_id").alias("c"), F.max("v").alias("v")).first()
    assert (got.n, got["size"], got.c, got.v) == (79_999, 40_000, 1, 39_999**2)


def test_neighbours_on_a_line_against_all_pairs(spark):
    rng = random.Random(3)
    rows = [(i, rng.choice([rng.randint(0, 50), rng.randint(0, 10**6), 7])) for i in range(300)]
    df = spark.createDataFrame([*rows, (1000, None)], "id long, v long")
    lists = N.line_knn(df, "id", "v", 3)
    got = {(r.id, r["rank"]): (r.nbr, r.dist) for r in lists.collect()}
    growth = {r.id: r.growth for r in N.line_growth(df, "id", "v", lists).collect()}
    for i, v in rows:
        best = sorted((abs(v - w), j) for j, w in rows if j != i)
        assert [got[i, k + 1] for k in range(3)] == [(j, d) for d, j in best[:3]]
        assert growth[i] == sum(d < 2 * best[0][0] for d, _ in best)


def test_agglomeration_ties_and_true_distances(spark, sf):
    rng = random.Random(4)
    for _ in range(50):
        n = rng.randint(2, 12)
        d = np.array([[rng.randint(1, 9) for _ in range(n)] for _ in range(n)], float)
        d = np.minimum(d, d.T)
        for how in ("complete", "average"):
            clusters, out, last = {i: [i] for i in range(n)}, [], 0.0
            while len(clusters) > 1:
                of = max if how == "complete" else (lambda x: sum(x) / len(x))
                h, i, j = min((round(of([d[a, b] for a in clusters[i] for b in clusters[j]]), 9), i, j) for i in clusters for j in clusters if i < j)
                if not h < 7:
                    break
                last = max(last, h)
                out.append((last, i, j))
                clusters[i] = clusters[i] + clusters.pop(j)
            got = agglomerate(d, how, 7.0)
            assert [g[1:] for g in got] == [o[1:] for o in out] and np.allclose([g[0] for g in got], [o[0] for o in out])
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id")
    with pytest.raises(ValueError):
        L.build_linkage(docs, W.doc_pairs(spark, sf), id_col="doc_id", knob=Knob("t", 0, 500), linkage="average")


def test_average_linkage_of_a_chain(spark):
    # 0-1 and 1-2 are edges below the top, 0-2 is not: its true distance counts
    docs = spark.createDataFrame([(i,) for i in range(4)], "id long")
    edges = spark.createDataFrame([(0, 1, 100.0), (1, 2, 200.0)], "a long, b long, dist double")
    far = spark.createDataFrame([(0, 2, 550.0)], "a long, b long, dist double")
    t = L.build_linkage(docs, edges, id_col="id", knob=Knob("t", 0, 500), linkage="average", measure=lambda pairs: pairs.join(far, ["a", "b"]))
    assert {(tuple(r.members), r.p_lo, r.p_hi) for r in t.df.collect()} == {((0,), 0, 100), ((1,), 0, 100), ((2,), 0, 375), ((3,), 0, 500), ((0, 1), 100, 375), ((0, 1, 2), 375, 500)}


def test_union_mass_against_cells():
    rng, knobs = random.Random(5), [Knob("x", 0, 10), Knob("y", 0, 8, Triangular(3.0)), Knob("z", 0, 4)]
    for d in (1, 2, 3):
        boxes = [[tuple(sorted(rng.sample(range(5), 2))) for _ in range(d)] for _ in range(6)]
        want = 0.0
        for cell in np.ndindex(*[4] * d):
            if any(all(b[i][0] <= c < b[i][1] for i, c in enumerate(cell)) for b in boxes):
                want += np.prod([k.mass_of(c, c + 1) for k, c in zip(knobs, cell)])
        for most in (8_000_000, 3):
            assert abs(fm.union_mass(boxes, knobs[:d], most) - want) < 1e-12


def test_three_knobs_by_running_sums(spark):
    rows = [(1, [(0.0, 2.0), (1.0, 3.0), (0.0, 4.0)]), (2, [(1.0, 4.0), (0.0, 2.0), (2.0, 4.0)]), (3, [(0.0, 4.0), (0.0, 4.0), (1.0, 3.0)])]
    support = "array<struct<box:array<struct<lo:double,hi:double>>,picks:array<struct<var:bigint,outcome:int>>>>"
    df = spark.createDataFrame([(i, [(b, [])], [[("r", [i])]]) for i, b in rows], f"x long, support {support}, lineage {fm.LINEAGE}")
    t = W.RepairTable(df, [Knob(n, 0, 4) for n in "abc"], ["x"], "nested")
    want: dict = {}
    for cell in np.ndindex(4, 4, 4):
        n = sum(x for x, b in rows if all(b[i][0] <= c < b[i][1] for i, c in enumerate(cell))) or None
        want[n] = want.get(n, 0) + 1 / 64
    got = {r.value: r.prob for r in A.aggregate_distribution(t, "sum", F.col("x")).collect()}
    assert got == pytest.approx(want)
    live: dict = {}
    for cell in np.ndindex(4, 4, 4):
        key = tuple(x for x, b in rows if all(b[i][0] <= c < b[i][1] for i, c in enumerate(cell)))
        live[key] = live.get(key, 0) + 1 / 64
    assert R.most_probable_cells(t).agg(F.max("prob")).first()[0] == pytest.approx(max(live.values()))


def test_stored_hierarchy_over_many_blocks(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(R.StoredHierarchy, "BLOCK", 4)
    rng = random.Random(6)
    values = sorted(rng.sample(range(3000), 150))
    df = spark.createDataFrame(list(enumerate(values)), "id long, v long")
    knob = Knob("k", 0, 60)
    R.StoredHierarchy.build(df, str(tmp_path), id_col="id", value="v", knob=knob)
    pairs = [(rng.randrange(150), rng.randrange(150)) for _ in range(300)]
    got = {(r.a, r.b): r.prob for r in R.StoredHierarchy(spark, str(tmp_path), knob).probabilities(spark.createDataFrame(sorted(set(pairs)), "a long, b long")).collect()}
    for a, b in pairs:
        lo, hi = min(a, b), max(a, b)
        meet = max([values[i + 1] - values[i] for i in range(lo, hi)], default=0)
        assert got[a, b] == pytest.approx(max(0.0, 1 - meet / 60))


def test_sql_functions_over_boxes(spark):
    from repairspace import sqlapi

    sqlapi.register(spark)
    box = "array(named_struct('lo', 1D, 'hi', 3D), named_struct('lo', 0D, 'hi', 2D))"
    axes = "array(named_struct('lo', 0D, 'hi', 4D), named_struct('lo', 0D, 'hi', 8D))"
    row = spark.sql(f"SELECT rs_box_contains({box}, array(1D, 1D)) a, rs_box_contains({box}, array(3D, 1D)) b, rs_box_prob_uniform({box}, {axes}) p, rs_measure({box}) m, rs_box_possible(rs_box_and({box}, array(named_struct('lo', 2D, 'hi', 9D), named_struct('lo', 2D, 'hi', 9D)))) q, rs_region_contains({box}, 0.5D) r").first()
    assert (row.a, row.b, row.p, row.m, row.q, row.r) == (True, False, 0.125, 4.0, False, True)


def test_measures_of_an_experiment(spark, sf):
    got = experiments.measure(spark, sf, repeats=1)
    assert got["records"] == 180 and got["rows_bytes"] > 0 and all(got[k] > 0 for k in ("cluster_s", "extract_s", "recluster_s", "self_join_s", "project_plain_s"))
    assert extended.LEAK_GRID


def test_components_of_stars_paths_and_hubs(spark):
    r = random.Random(5)
    order = r.sample(range(60), 60)
    cases = {
        "random": [(r.randrange(300), r.randrange(300)) for _ in range(250)],
        "path": list(zip(order, order[1:], strict=False)),
        "hub": [(900, i) for i in range(100)],
        "joined stars": [(0, i) for i in range(1, 30)] + [(100, i) for i in range(101, 130)] + [(120, 20)],
        "nulls": [(None, 1), (2, 2), (3, 4), (4, 3), (4, None)],
        "empty": [],
    }
    for name, edges in cases.items():
        least: dict[int, int] = {}

        def root(x):
            while least.setdefault(x, x) != x:
                x = least[x]
            return x

        for a, b in edges:
            if a is not None and b is not None and a != b:
                x, y = root(a), root(b)
                least[max(x, y)] = min(x, y)
        got = connected_components(spark.createDataFrame(edges, "a long, b long"), Scratch(spark, "components")).collect()
        assert sorted(map(tuple, got)) == sorted((x, root(x)) for x in list(least)), name


def test_open_triples_in_their_blocks(spark):
    """Made in one task for each block, without a join of paths; the same as by that join, whatever the order of ids."""
    import random

    from repairspace.operators.repairs import inconsistent_triples

    r = random.Random(5)
    pairs = [(min(a, b) * 7 % 101 + 1000 * k, max(a, b) * 7 % 101 + 1000 * k, r.choice([0.05, 0.3, 0.6, 0.9]), k) for k in range(4) for a in range(25) for b in range(a) if r.random() < 0.5]
    probs = spark.createDataFrame([(min(a, b), max(a, b), p, k) for a, b, p, k in pairs], "a long, b long, prob double, k long").repartition(3)
    plain = sorted(map(tuple, inconsistent_triples(probs.drop("k"), 0.5, 0.1).collect()))
    blocks = inconsistent_triples(probs, 0.5, 0.1, within="k")
    assert plain and sorted(map(tuple, blocks.collect())) == plain
    assert "Join" not in blocks._jdf.queryExecution().optimizedPlan().toString()


def test_depths_of_a_deep_hierarchy(spark):
    """Gaps that grow by one make a chain of clusters deeper than Spark's limit for recursion in SQL."""
    n = 400
    at = [sum(range(i + 1)) for i in range(n)]
    df = spark.createDataFrame([(i, v) for i, v in enumerate(at)], "id long, v long")
    t = L.build_line_linkage(df, id_col="id", value="v", knob=Knob("t", 0, n), members=False)
    depths = {(r["left"], r["right"]): r["depth"] for r in R.node_depths(t).collect()}
    assert depths[(0, n - 1)] == 0 and depths[(n - 1, n - 1)] == 1
    assert all(depths[(i, i)] == n - i for i in range(1, n)) and depths[(0, 0)] == n - 1


def test_pair_frequency_by_places(spark, monkeypatch):
    monkeypatch.setattr(R, "CHUNK", 4)
    rng = random.Random(5)
    values = [v for v in rng.sample(range(400), 25) for _ in range(rng.choice([1, 1, 3]))]
    rows = spark.createDataFrame([(int(i), v) for i, v in enumerate(values)], "id long, v long")
    knob = Knob("tau", 0, 30)
    t = L.build_line_linkage(rows, id_col="id", value="v", knob=knob)
    places = L.line_leaves(rows, id_col="id", value="v", knob=knob)
    for weight in ("prob", "repairs"):
        plain = {(r["a"], r["b"]): r["freq"] for r in R.pair_frequency(t, weight).collect()}
        got = R.pair_frequency(replace(t, df=t.df.drop("members")), weight, places).collect()
        assert len(got) == len(plain) > 50
        assert all(abs(plain[r["a"], r["b"]] - r["freq"]) < 1e-9 for r in got)
