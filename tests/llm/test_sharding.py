import zlib

from repairspace.llm import sharding as S


def test_every_row_placed_once_and_bytes_near_equal(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang")
    extra = spark.createDataFrame([(None, "x", "a"), (None, None, "b"), (5, None, None), (5, None, None), (7, "é", "c"), (8, "", "")], "doc_id long, text string, lang string")
    got = S.shard(docs.unionByName(extra), shards=7).collect()
    rows = docs.unionByName(extra).collect()
    want = sorted(((r.doc_id, len((r.text or "").encode()) + 8, zlib.crc32((r.text or "").encode())) for r in rows), key=str)
    assert sorted(((r.doc_id, r["size"], r.text_crc32) for r in got), key=str) == want
    loads = {}
    for r in got:
        loads.setdefault(r["shard"], []).append(r)
    for own in loads.values():
        assert sorted(r.slot for r in own) == list(range(len(own)))
    sums = [sum(r["size"] for r in own) for own in loads.values()]
    assert len(sums) == 7 and max(sums) < 1.05 * min(sums)


def test_empty_table(spark):
    assert S.shard(spark.createDataFrame([], "doc_id long, text string")).collect() == []


def test_versions_and_rebalancing(spark, tmp_path):
    sizes = [(i * 7919) % 97 + 1 for i in range(512)]
    one = S.first_map(sizes, 8)
    one.save(spark, f"file://{tmp_path}/map")
    two = S.rebalance(one, sizes, shards=9)
    two.save(spark, f"file://{tmp_path}/map")
    assert S.ShardMap.load(spark, f"file://{tmp_path}/map") == two
    assert S.ShardMap.load(spark, f"file://{tmp_path}/map", 1) == one
    moved = [i for i in range(512) if one.shard_of[i] != two.shard_of[i]]
    assert 0 < len(moved) < 512 / 6 and sum(two.shard_of[i] == 8 for i in moved) > 0.8 * len(moved)
    assert max(two.loads()) < 1.05 * min(two.loads())
    hot = [s * (20 if one.shard_of[i] == 0 else 1) for i, s in enumerate(sizes)]
    three = S.rebalance(one, hot)
    assert max(three.loads()) < 1.05 * min(three.loads())
    assert S.rebalance(one, sizes).shard_of == one.shard_of
