"""Pairs of rows by classes of equal values and by tiles of vectors."""

import random

import numpy as np
from pyspark.sql import functions as F

from repairspace.functions import distance as D
from repairspace.operators import candidates as C


def test_pairs_of_classes_against_pairs_of_rows(spark, monkeypatch):
    monkeypatch.setattr(C, "CLASS_PART", 3)
    rng = random.Random(3)
    rows = [(i, rng.choice("pq"), rng.choice([0, 5, 9, 30, 31, None]), rng.choice(["abc", "abd", "xyz", None])) for i in range(90)]
    rows += [(200, None, 5, "abc"), (7, "p", 31, "abc"), (7, "q", 5, "abc")]  # a null block and an id in several rows
    df = spark.createDataFrame(rows, "id long, k string, v long, name string")
    dist = lambda x, y: D.abs_diff(x["v"], y["v"]) + F.levenshtein(x["name"], y["name"])
    want = sorted(tuple(r) for r in C.block_pairs(df, "id", ["k"], dist, 6).select("a", "b", "dist").collect())
    assert len(want) > 200
    for more in ({}, {"near": ("v", 6)}, {"salt": 3}, {"near": ("v", 6), "salt": 2}):
        got = C.class_pairs(df, "id", ["k"], dist, 6, **more).select("a", "b", "dist").collect()
        assert sorted(tuple(r) for r in got) == want


def test_cosine_by_tiles_against_the_column(spark):
    x = np.random.default_rng(4).normal(size=(60, 5))
    x[40:50] = x[0]
    rows = [(i, int(i % 2), v.tolist()) for i, v in enumerate(x)] + [(90, 0, [0.0] * 5), (91, 0, None)]
    df = spark.createDataFrame(rows, "id long, k int, x array<double>")
    plain = C.block_pairs(df.where("id < 90"), "id", ["k"], lambda u, w: D.cosine(u["x"], w["x"]), 0.8)
    # distances of equal vectors may come out just below zero, which the plain form drops
    want = {(r["a"], r["b"]): r["dist"] for r in plain.collect()}
    got = C.vector_pairs(df, "id", ["k"], "x", "cosine", 0.8, tile=7).collect()
    assert len({(r["a"], r["b"]) for r in got}) == len(got) and all(r["a"] < r["b"] for r in got)
    assert want.keys() <= {(r["a"], r["b"]) for r in got}
    assert all(abs(want.get((r["a"], r["b"]), 0.0) - r["dist"]) < 1e-12 for r in got)


def test_links_of_vectors_keep_components(spark):
    x = np.random.default_rng(6).normal(size=(50, 3))
    x[30:45] = x[1]
    df = spark.createDataFrame([(i, int(i % 2), v.tolist()) for i, v in enumerate(x)], "id long, k int, x array<double>")
    plain = {(r["a"], r["b"]): r["dist"] for r in C.block_pairs(df, "id", ["k"], lambda u, w: D.euclid(u["x"], w["x"]), 1.0).collect()}
    pairs = {(r["a"], r["b"]): r["dist"] for r in C.vector_pairs(df, "id", ["k"], "x", "euclid", 1.0, tile=6).collect()}
    assert pairs == plain and len(plain) > 40
    links = [(r["a"], r["b"]) for r in C.vector_links(df, "id", ["k"], "x", "euclid", 1.0).collect()]
    assert set(links) < set(plain)

    def roots(edges):
        root = list(range(50))
        for _ in range(50):
            for a, b in edges:
                root[a] = root[b] = min(root[a], root[b])
        return root

    assert roots(links) == roots(plain)


def test_shrunk_representatives_of_copies():
    from repairspace.operators.tree import shrunk_representatives

    x = np.random.default_rng(8).normal(size=(30, 3))
    rows = np.r_[x, np.repeat(x[:1], 500, axis=0)]
    merges = shrunk_representatives(rows, 4, 0.3, 1e9)
    assert len(merges) == len(rows) - 1 and merges[:500] == [(0.0, 0, 30 + i) for i in range(500)]
    assert all(a[0] <= b[0] for a, b in zip(merges, merges[1:]))
    # without copies: the plain search for the closest pair
    clusters = {i: x[[i]] for i in range(30)}
    best = min((float(np.linalg.norm(x[i] - x[j])), i, j) for i in clusters for j in clusters if i < j)
    assert shrunk_representatives(x, 4, 0.3, 1e9)[0] == best
