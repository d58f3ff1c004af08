import pytest

corpus_pipeline = pytest.importorskip("corpus_pipeline")


def test_stages_and_their_effects(spark, tmp_path):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, labels = docs.columns, {r.doc_id: r.quality for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        before = {r.doc_id: r for r in docs.collect()}
        out = stage(spark, docs, sf)
        out.write.parquet(f"{tmp_path}/{name}")
        out = spark.read.parquet(f"{tmp_path}/{name}")
        if k < len(corpus_pipeline.STAGES) - 1:
            assert out.columns == columns
        rows = {r.doc_id: r for r in out.collect()}
        if name == "quality":
            assert sum(labels.get(d) == 1 for d in before if d not in rows) <= 2
            assert sum(labels.get(d) == 0 for d in rows) <= 2
        if name == "near_dedup":
            assert len({r.text for r in rows.values()}) == len(rows) and {r.text for r in before.values()} >= {r.text for r in rows.values()}
        if name == "repeats":
            seen = {}
            for d, r in rows.items():
                raw = r.text.encode()
                for p in range(0, len(raw) - 400):
                    seen.setdefault(raw[p : p + 400], set()).add(d)
            assert all(len(s) == 1 for s in seen.values())
        if name == "packing":
            assert set(rows) == set(before)
        docs = out


def test_run_equals_its_stages(spark):
    got = corpus_pipeline.run(spark, "/root/testdata/sf0.001").collect()
    by_sequence = {}
    for r in got:
        by_sequence.setdefault(r.sequence_id, []).append(r)
        assert len(r.ids) == r.length
    for own in by_sequence.values():
        at = 0
        for r in sorted(own, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 2048


def test_empty_documents(spark, tmp_path):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    odd = spark.createDataFrame([(None, None, None, None, None), (1, None, "en", "a", 0), (2, "", None, None, None)], docs.schema)
    for start in (docs.limit(0), odd):
        rows = start
        for name, stage in corpus_pipeline.STAGES:
            rows = stage(spark, rows, sf)
            path = f"{tmp_path}/{name}-{start.count()}"
            rows.write.parquet(path)
            rows = spark.read.parquet(path)


def test_passages_of_short_words_are_cut(spark):
    tight = " ".join("abcdefghijklmnopqrstuvwxyz"[k * 7 % 26] for k in range(51))
    few = " ".join(f"unusual{k}words" for k in range(12))
    assert len(tight) == 101 and 101 < len(few) < 240
    rows = [(i, f"{a} {tight} {b} {few} {c}") for i, (a, b, c) in enumerate([("start", "middle of one", "end"), ("Begin", "centre of another", "stop")])]
    docs = spark.createDataFrame([(i, t, len(t)) for i, t in rows], "doc_id long, text string, n_chars long")
    for r in corpus_pipeline.repeats(spark, docs, "").collect():
        assert tight not in r.text and few in r.text and r.n_chars == len(r.text)
