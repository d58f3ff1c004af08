import hashlib
import random

import pytest
from pyspark.sql import functions as F

from repairspace.llm import suffix_array as S


def brute(texts, length):
    raw = [(t or "").encode() for t in texts]
    seen = {}
    for i, t in enumerate(raw):
        for p in range(len(t) - length + 1):
            seen.setdefault(t[p : p + length], []).append((i, p))
    out = []
    gone = [set() for _ in raw]
    for places in seen.values():
        if len(places) > 1:
            for i, p in places:
                gone[i].update(range(p, p + length))
    for t, g in zip(raw, gone):
        runs = sum(1 for x in g if x - 1 not in g)
        out.append((len(t), len(g), runs, hashlib.sha256(bytes(c for k, c in enumerate(t) if k not in g)).hexdigest()))
    return out


def run(spark, texts, length):
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, kept string")
    got = S.remove_repeats(df, length).select("row.doc_id", "n_bytes", "n_removed", F.size("spans").alias("n_spans"), F.sha2("kept", 256).alias("sha"))
    return [tuple(r)[1:] for r in got.orderBy("doc_id").collect()]


def words(rng, n):
    return " ".join("".join(rng.choice("abcdé") for _ in range(rng.randint(1, 4))) for _ in range(n))


@pytest.mark.parametrize("seed", range(6))
def test_against_brute_force(spark, monkeypatch, seed):
    rng = random.Random(seed)
    if seed % 2:  # many small runs and ranges, cores that span ranges
        monkeypatch.setattr(S, "RUN_ENTRIES", 40)
        monkeypatch.setattr(S, "BLOCK_ENTRIES", 8)
        monkeypatch.setattr(S, "SAMPLE_STEP", 2)
        monkeypatch.setattr(S, "PART_ENTRIES", 12)
    length = rng.choice([12, 20, 40])
    passages = [words(rng, 12) for _ in range(4)]
    texts = [None, "", "é", "ab" * 40, "a" * 100]
    for _ in range(70):
        t = words(rng, rng.randint(0, 30))
        for _ in range(rng.randint(0, 3)):
            p = rng.choice(passages)
            cut = rng.randint(0, len(p) // 2)
            t += rng.choice([" ", ""]) + p[cut:] + rng.choice([" ", ""]) + words(rng, rng.randint(0, 6))
        texts.append(t)
    texts += texts[-6:] + [texts[-1]] * 3
    assert run(spark, texts, length) == brute(texts, length)


def test_empty_table_and_long_text(spark):
    assert run(spark, [], 10) == []
    rng = random.Random(1)
    long = words(rng, 40_000)
    texts = [long, "y" + long[1000:3000], "short"]
    got = run(spark, texts, 400)
    assert [g[1] > 0 for g in got] == [True, True, False]


def test_loser_tree_merges_and_knows_prefixes():
    rng = random.Random(2)
    runs = [sorted(bytes(rng.choice(b"ab") for _ in range(8)) for _ in range(rng.randint(0, 30))) for _ in range(7)]

    def stream(keys):
        last = None
        for k in keys:
            yield (S.common_prefix(last, k) if last else 0), k, 0
            last = k

    out = list(S.merge_runs([stream(r) for r in runs]))
    assert [k for _, k, _ in out] == sorted(k for r in runs for k in r)
    for (_, a, _), (c, b, _) in zip(out, out[1:]):
        assert c == S.common_prefix(a, b)
