import random
import zlib

import numpy as np
from repairspace import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from repairspace.llm import packing as P

PATH = _tokenizer_assets.path("byte_bpe_50k.json")


def texts():
    rng = random.Random(3)
    vocabulary = ["".join(rng.choice("abcdeé ñ1") for _ in range(rng.randint(1, 7))) for _ in range(300)]
    out = [" ".join(rng.choice(vocabulary) for _ in range(rng.choice([1, 5, 60, 300, 900]))) for _ in range(120)]
    return out + [None, "", "a<|endoftext|>b", "x" * 9000, "\n\n  tab\t ", out[0], out[0]]


@pytest.mark.parametrize("length,windows", [(64, 2), (256, 16)])
def test_pieces_cover_all_ids_once(spark, length, windows):
    rows = list(enumerate(texts()))
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    shape = P.PackShape(PATH, length=length, open_windows=windows, merge_partitions=2)
    got = P.pack(df, shape).collect()
    own = Tokenizer.from_file(PATH)
    by_doc, by_sequence = {}, {}
    for r in got:
        by_doc.setdefault(r.doc_id, []).append(r)
        by_sequence.setdefault(r.sequence_id, []).append(r)
    for doc, text in rows:
        ids = [*own.encode(text or "", add_special_tokens=False).ids, 1]
        at = 0
        for r in sorted(by_doc[doc], key=lambda r: r.start):
            assert (r.start, r.doc_tokens) == (at, len(ids)) and r.ids == ids[at : at + r.length]
            assert r.ids_crc32 == zlib.crc32(np.array(r.ids, "<u4").tobytes())
            at += r.length
        assert at == len(ids)
    for parts in by_sequence.values():
        at = 0
        for r in sorted(parts, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= length
    total = sum(r.length for r in got)
    assert len(by_sequence) * length < 1.25 * total + 2 * windows * length
    full = P.sequences(P.pack(df, shape), length).collect()
    assert {len(s.ids) for s in full if s.n_tokens & (s.n_tokens - 1)} == {length}


def test_encoder_equals_its_library():
    own, encode = Tokenizer.from_file(PATH), P.Encoder(PATH)
    assert encode.fast is not None
    for t in texts():
        assert encode(t or "") == own.encode(t or "", add_special_tokens=False).ids


def test_empty_table(spark):
    assert P.pack(spark.createDataFrame([], "doc_id long, text string"), P.PackShape(PATH)).collect() == []
