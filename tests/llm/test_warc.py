import hashlib
import io
import zlib

import pyarrow as pa
import pytest

from repairspace.llm import warc as A


def rows():
    return [
        (1, "http://a/\r\nx", "<p>é</p>"), (2, "http://b", None), (3, None, ""), (4, "http://d", "<p>é</p>"), (5, "http://e", "z" * 70_000),
        (6, "http://f", "z" * 70_000), (7, "http://g", "WARC/1.1\r\n\r\n\r\nx"), (None, "http://n", "only"), (8, "http://h", "small"), (9, "http://i", "small"), (9, "http://i", "small"),
    ]


@pytest.mark.parametrize("compression", ["gzip", "none"])
@pytest.mark.parametrize("least", [0, 6])
def test_round_trip(spark, tmp_path, compression, least):
    pages = spark.createDataFrame([(*r, "extra") for r in rows()], "page_id long, url string, html string, record_type string").repartition(3)
    A.write_archives(pages, f"file://{tmp_path}/w", least, compression)
    got = {}
    back = A.read_archives(spark, f"file://{tmp_path}/w").collect()
    assert len(back) == len(rows())
    for r in back:
        got.setdefault(r.record_id.rpartition(":")[2], r)
    best = {}
    for i, _, h in rows():
        if i is not None and len((h or "").encode()) >= least:
            best[h or ""] = max(i, best.get(h or "", -1))
    for i, _, h in rows():
        raw = (h or "").encode()
        r = got[str(i) if i is not None else ""]
        assert r.payload_bytes == len(raw) and r.payload_digest == A.base32_sha1(raw)
        if i is None or len(raw) < least or best[h or ""] == i:
            assert r.record_type == "response" and r.payload == raw and r.refers_to is None
        else:
            assert r.record_type == "revisit" and r.payload is None and r.refers_to == f"urn:page:{best[h or '']}"


def test_pushdown_and_skipped_payloads(spark, tmp_path):
    pages = spark.createDataFrame(rows(), "page_id long, url string, html string")
    A.write_archives(pages, f"file://{tmp_path}/w")
    found = A.read_archives(spark, f"file://{tmp_path}/w", payload="none").where("record_type = 'revisit'")
    assert {r.record_type for r in found.collect()} == {"revisit"}
    assert all(r.payload is None for r in A.read_archives(spark, f"file://{tmp_path}/w", payload="none").collect())
    reader = A.ArchiveReader({"path": f"file://{tmp_path}/w", "payload": "none"})
    assert list(reader.pushFilters([A.EqualTo(("record_type",), "revisit"), A.EqualTo(("file",), "x")])) == [A.EqualTo(("file",), "x")]
    kept = [r for p in reader.partitions() for b in reader.read(p) for r in b.to_pylist()]
    assert kept and {r["record_type"] for r in kept} == {"revisit"}


def test_members_of_other_writers_and_damage():
    data = [A.record("response", f"urn:page:{i}", "u", b"p" * n, n, A.base32_sha1(b"p" * n), None) for i, n in enumerate((0, 10, 50_000))]
    plain = b"".join(data)

    def members(x):
        packer = zlib.compressobj(6, zlib.DEFLATED, 31)
        return packer.compress(x) + packer.flush()

    for name, raw in (("a.warc", plain), ("b.warc.gz", b"".join(map(members, data))), ("c.warc.gz", b"".join(map(A.gzip_member, data)))):
        for payload in ("all", "none"):
            got = list(A.read_records(pa.BufferReader(raw), name, [], payload, True))
            assert [g["payload_bytes"] for g in got] == [0, 10, 50_000]
        assert [g["record_id"] for g in A.read_records(pa.BufferReader(raw), name, [("record_id", {"urn:page:2"})], "all", True)] == ["urn:page:2"]
    with pytest.raises(ValueError):
        list(A.read_records(pa.BufferReader(plain[:-60]), "a.warc", [], "all", True))
    assert hashlib.sha1(b"").digest() and io


def test_long_http_heads_and_members_of_many_records():
    def web(i, head, payload):
        block = b"HTTP/1.1 200 OK\r\nX-Long: " + b"h" * head + b"\r\n\r\n" + payload
        return f"WARC/1.1\r\nWARC-Type: response\r\nWARC-Record-ID: <r{i}>\r\nWARC-Payload-Digest: sha1:{A.base32_sha1(payload)}\r\nContent-Type: application/http\r\nContent-Length: {len(block)}\r\n\r\n".encode() + block + b"\r\n\r\n"

    payloads = [b"short", b"", b"q" * 100_000, b"\r\n\r\nx", b"last"]
    plain = b"".join(web(i, n, p) for i, (n, p) in enumerate(zip((6000, 0, 4070, 70_000, 10), payloads)))
    bare = b"WARC/1.1\r\nWARC-Type: response\r\nWARC-Record-ID: <r9>\r\nContent-Type: application/http\r\nContent-Length: 9\r\n\r\nno end of\r\n\r\n"
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    one = packer.compress(plain + bare) + packer.flush()
    for name, raw in (("a.warc", plain + bare), ("b.warc.gz", one), ("c.warc.gz", A.gzip_member(plain + bare)), ("d.warc.gz", one + A.gzip_member(plain) + one)):
        for kinds in ("all", "none"):
            got = list(A.read_records(pa.BufferReader(raw), name, [], kinds, True))
            assert [g["record_id"] for g in got] == [f"r{i}" for i in (0, 1, 2, 3, 4, 9, *((0, 1, 2, 3, 4) * 2 + (9,) if name[0] == "d" else ()))]
            if kinds == "all":
                assert [g["payload"] for g in got[:6]] == [*payloads, b"no end of"]
        picked = list(A.read_records(pa.BufferReader(raw), name, [("record_id", {"r4"})], "all", True))
        assert picked and all(g["payload"] == b"last" for g in picked)
    with pytest.raises(ValueError):
        list(A.read_records(pa.BufferReader(one[:-40]), "b.warc.gz", [], "all", True))


def test_empty_table(spark, tmp_path):
    A.write_archives(spark.createDataFrame([], "page_id long, url string, html string"), f"file://{tmp_path}/w")
    assert A.read_archives(spark, f"file://{tmp_path}/w").collect() == []
