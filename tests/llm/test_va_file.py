import math
import random

import pytest

from repairspace.llm import va_file as V


def brute(rows, k, every):
    first = {}
    usable = [(i, [math.floor(x * 256) for x in v]) for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(x) for x in v)]
    out = []
    for i, q in usable:
        if i % every == 0:
            first[i] = min(q, first.get(i, q))
    for i, q in first.items():
        scored = sorted((-sum(a * b for a, b in zip(q, v)), j) for j, v in usable if j != i)[:k]
        out += [(i, n + 1, j, -s) for n, (s, j) in enumerate(scored)]
    return sorted(out)


@pytest.mark.parametrize("block", [16, 4096])
def test_against_brute_force(spark, monkeypatch, block):
    rng = random.Random(block)
    monkeypatch.setattr(V, "QUERY_BLOCK", block)
    rows = [(i, [rng.gauss(0, 0.2) for _ in range(8)]) for i in range(400)]
    rows += [(1000 + i, rows[0][1]) for i in range(30)]  # ties
    rows += [(2000, None), (2001, [None] * 8), (2002, [float("nan")] * 8), (2003, [float("inf")] * 8), (None, [0.1] * 8), (2010, [0.5]), (2011, [])]
    rows += [(20, rows[5][1]), (20, rows[20][1]), (20, rows[20][1]), (3000, rows[20][1]), *[(20, [0.01 * n] * 8) for n in range(9)], *[(4000, rows[7][1])] * 7]  # repeated ids
    df = spark.createDataFrame([(i, v, 1) for i, v in rows], "vec_id long, embedding array<float>, score int")
    import numpy as np

    exact = [(i, v if v is None else [None if x is None else float(np.float32(x)) for x in v]) for i, v in rows]
    got = V.top_k(df, 5, 10).collect()
    assert sorted(tuple(r)[:4] for r in got) == brute(exact, 5, 10)
    assert sum(r.n_read for r in got) / len(got) < 120  # of some 420 classes


def test_query_against_brute_force_and_vectors_read(spark, sf):
    import numpy as np

    from repairspace.llm.queries import op4_va_file

    rows = [(r.vec_id, [float(np.float32(x)) for x in r.embedding]) for r in spark.read.parquet(f"{sf}/embeddings.parquet").collect()]
    assert sorted(tuple(r) for r in op4_va_file(spark, sf).collect()) == brute(rows, 5, 50)
    read = V.top_k(spark.read.parquet(f"{sf}/embeddings.parquet")).agg({"n_read": "max"}).first()[0]
    assert read < len(rows) / 4


def test_few_rows(spark):
    df = spark.createDataFrame([(0, [0.5]), (1, [0.5])], "vec_id long, embedding array<float>")
    assert [tuple(r) for r in V.top_k(df).collect()] == [(0, 1, 1, 128 * 128, 1)]
    assert V.top_k(df.limit(0)).collect() == []
    assert V.top_k(df.where("vec_id = 0")).collect() == []
