import base64
import hashlib

import zlib

from test_suffix_array import brute

from repairspace.llm import queries as Q
from repairspace.llm.chosen_path import shingle_set


def test_archive_query_with_nulls_and_extra_columns(spark, tmp_path):
    rows = [(None, "u", "x", 1), (1, None, None, 2), (2, "u", "", 3), (3, "v", "x", 4)]
    spark.createDataFrame(rows, "page_id long, url string, html string, payload int").write.parquet(f"{tmp_path}/pages.parquet")
    got = {r.page_id: (r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in Q.op1_warc(spark, str(tmp_path)).collect()}
    digest = lambda t: base64.b32encode(hashlib.sha1(t).digest()).decode()
    assert got[2] == (0, digest(b""), "response", None) and got[1] == (0, digest(b""), "revisit", 2)
    assert got[3] == (1, digest(b"x"), "response", None) and got[None] == (1, digest(b"x"), "revisit", 3)


def test_every_query_has_its_contract_columns():
    assert sorted(int(n[2:].split("_")[0]) for n in Q.QUERIES) == list(range(1, 11))
    assert set(Q.ORACLES) <= set(Q.QUERIES)


def documents(spark, sf):
    return sorted((r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect())


def test_repeated_strings_of_the_query(spark, sf):
    docs = documents(spark, sf)
    got = sorted(Q.op10_suffix_array(spark, sf).collect())
    assert [tuple(r)[1:5] for r in got] == brute([t for _, t in docs], 400)
    assert all(len((r.text or "").encode()) <= r.n_bytes - r.n_removed for r in got)


def test_many_equal_rows_of_the_query(spark, tmp_path):
    text = " ".join(f"word{k * k}" for k in range(300))
    rows = [(1, text)] * 1000 + [(2, "x" + text[100:900]), (3, "short")]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {(r.doc_id, r.n_removed) for r in Q.op10_suffix_array(spark, str(tmp_path)).collect()}
    assert got == {(1, len(text)), (2, 800), (3, 0)}


def test_components_of_the_query(spark, sf):
    docs = documents(spark, sf)
    sets = [shingle_set(t, 2) for _, t in docs]
    root = list(range(len(docs)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, a in enumerate(sets):
        for j in range(i):
            both = len(a & sets[j])
            if both and 100 * both >= 80 * (len(a) + len(sets[j]) - both):
                x, y = find(i), find(j)
                root[max(x, y)] = min(x, y)
    want = [(d, len(s), docs[find(i)][0], find(i) == i) for i, ((d, _), s) in enumerate(zip(docs, sets))]
    assert sorted(tuple(r) for r in Q.op8_chosen_path(spark, sf).collect()) == want


def test_sequences_and_shards_of_the_queries(spark, sf):
    docs = documents(spark, sf)
    by_sequence, by_doc = {}, {}
    for r in Q.op3_packing(spark, sf).collect():
        by_sequence.setdefault(r.sequence_id, []).append(r)
        by_doc.setdefault(r.doc_id, []).append(r)
    for own in by_sequence.values():
        ends = [0]
        for r in sorted(own, key=lambda r: r.offset):
            assert r.offset == ends[-1]
            ends.append(r.offset + r.length)
        assert ends[-1] <= 2048
    assert sorted(by_doc) == [d for d, _ in docs]
    for own in by_doc.values():
        assert sum(r.length for r in own) == own[0].doc_tokens
    tokens = sum(r.length for own in by_doc.values() for r in own)
    assert len(by_sequence) * 2048 < 1.2 * tokens + 2048
    shards = {}
    rows = Q.op5_sharding(spark, sf).collect()
    assert sorted((r.doc_id, r["size"], r.text_crc32) for r in rows) == [(d, len((t or "").encode()) + 8, zlib.crc32((t or "").encode())) for d, t in docs]
    for r in rows:
        shards.setdefault(r["shard"], []).append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in shards.values())


def test_licences_of_the_query_are_inherited(spark, sf):
    rows = {r.doc_id: r for r in Q.op9_licences(spark, sf).collect()}
    paths = {r.doc_id: r.path for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", Q.document_path().alias("path")).collect()}
    assert sorted(rows) == sorted(paths)
    stated = {paths[d].rpartition("/")[0] for d, r in rows.items() if r.basis == "own" and "/LICENSE-" in paths[d]}
    for d, r in rows.items():
        above = [a for a in stated if paths[d].startswith(a + "/")]
        assert (r.basis == "inherited") == (bool(above) and r.basis != "own")
        assert r.basis != "inherited" or r.licence_dir == max(above, key=len)
