import numpy as np

from repairspace.llm import quality as Q


def test_pooled_features_and_neighbours():
    shape = Q.QualityShape(buckets=64, dims=8)
    cache = Q._Tokens(shape.buckets)
    vectors = np.arange(64 * 8, dtype=np.float32).reshape(64, 8)
    texts = ["one two two ,, X9", "", "ALL CAPS!!"]
    found = [Q.TOKEN.findall(t) for t in texts]
    codes = np.array([cache[t] for f in found for t in f], np.int64)
    x = Q.pooled(codes, np.array([len(f) for f in found]), vectors)
    assert not x[1].any()
    ids = [cache[t] & 0xFFFFFFFF for t in found[0]]
    assert np.allclose(x[0, :8], vectors[ids].mean(axis=0))
    assert np.isclose(x[0, -3], 1 / 5) and np.isclose(x[2, 8 + 2], 2 / 3)


def test_word_vectors_gather_all_neighbours(spark):
    shape = Q.QualityShape(buckets=128, dims=16)
    texts = ["a b c a", "b a", None, "", "c"] * 7
    df = spark.createDataFrame([(t,) for t in texts], "text string").repartition(4)
    got = Q.word_vectors(df, shape)
    places, signs = Q.index_vectors(shape)
    dense = np.zeros((128, 16))
    for i in range(128):
        dense[i, places[i]] = signs[i]
    cache, want = Q._Tokens(128), np.zeros((128, 16))
    for t in texts:
        ids = [cache[w] & 0xFFFFFFFF for w in (t or "").split()]
        for a, b in zip(ids, ids[1:]):
            want[a] += dense[b]
            want[b] += dense[a]
    norm = np.linalg.norm(want, axis=1, keepdims=True)
    assert np.allclose(got, np.divide(want, norm, out=np.zeros_like(want), where=norm > 0), atol=1e-5)


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    extra = spark.createDataFrame([(None, None), (-1, ""), (-2, None), (-2, "x")], "doc_id long, text string")
    model = Q.fit(docs, labels)
    scored = model.score(docs.select("doc_id", "text").unionByName(extra)).select("row.doc_id", "score")
    rows = {r[0]: r[1] for r in scored.collect()}
    assert all(0 <= s <= 1 for s in rows.values()) and len(rows) == 1000 + 3
    import zlib

    truth = [(r.doc_id, r.quality) for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 3 == 1]
    right = np.mean([(rows[d] >= 0.5) == bool(q) for d, q in truth])
    assert len(truth) > 80 and right >= 0.95


def test_without_labels_or_documents(spark):
    docs = spark.createDataFrame([(1, "a b"), (2, None)], "doc_id long, text string")
    labels = spark.createDataFrame([(1, 1), (2, None), (None, 0), (1, 7)], "doc_id long, quality int")
    assert {r.score for r in Q.fit(docs, labels.limit(0)).score(docs).collect()} == {0.5}
    assert len(Q.fit(docs, labels).score(docs).collect()) == 2
    assert Q.fit(docs.limit(0), labels).score(docs.limit(0)).collect() == []


def test_repeated_ids_learn_alike_however_rows_are_dealt(spark):
    shape = Q.QualityShape(buckets=256, dims=16, max_train=40)
    kinds = ["good words in a plain sentence", "$$ buy !! now ## 99"]
    rows = [(i, f"{kinds[i % 2]} {i} {k}") for i in range(60) for k in range(1 + 40 * (i < 3))]
    labels = spark.createDataFrame([(i, 1 - i % 2) for i in range(60)], "doc_id long, quality int")
    scores = []
    for parts, order in ((1, 1), (7, -1)):
        docs = spark.createDataFrame(rows[::order], "doc_id long, text string").repartition(parts)
        model = Q.fit(docs, labels, shape)
        assert model.network is not None
        scores.append({r.text: r.score for r in model.score(docs).select("row.text", "score").collect()})
    assert scores[0].keys() == scores[1].keys() and all(abs(scores[0][t] - scores[1][t]) < 1e-6 for t in scores[0])
