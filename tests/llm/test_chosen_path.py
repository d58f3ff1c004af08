import random

import pytest

from repairspace.llm import chosen_path as C


def brute(rows, words, percent):
    sets = [C.shingle_set(t, words) for _, t in rows]
    parent = list(range(len(rows)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(d, least.get(find(i), d))
    return sorted(((d, len(s), d if not s else least.get(find(i))) for i, ((d, _), s) in enumerate(zip(rows, sets))), key=str)


def edited(rng, words, share, vocabulary):
    return [rng.choice(vocabulary) if rng.random() < share else w for w in words]


@pytest.mark.parametrize("words,node_size", [(2, 256), (2, 16), (5, 32)])
def test_against_brute_force(spark, words, node_size):
    rng = random.Random(words * node_size)
    vocabulary = ["".join(rng.choice("abcdefgh") for _ in range(4)) for _ in range(400)]
    rows, texts = [], []
    for _ in range(25):
        base = [rng.choice(vocabulary) for _ in range(rng.choice([3, 8, 30, 120]))]
        texts.append(base)
        for _ in range(rng.choice([0, 1, 4, 40])):
            texts.append(edited(rng, base, rng.choice([0.01, 0.04, 0.08]), vocabulary))
    rng.shuffle(texts)
    rows = [(i, " ".join(t).upper() if i % 5 == 0 else "\t".join(t)) for i, t in enumerate(texts)]
    rows += [(9001, None), (9002, ""), (9003, "  \n"), (9004, "one"), (9005, "ONE"), (None, rows[3][1]), (rows[4][0], rows[4][1]), (9006, "É"), (9007, "é"), (9008, "a b")]
    df = spark.createDataFrame([(d, t, 1) for d, t in rows], "doc_id long, text string, component_id int")
    shape = C.JoinShape(words=words, node_size=node_size)
    got = C.near_duplicates(df, shape).collect()
    assert sorted(((r.doc_id, r.n_shingles, r.component_id) for r in got), key=str) == brute(rows, words, 80)
    assert all(r.kept == (r.doc_id == r.component_id) for r in got)


def test_empty_table(spark):
    df = spark.createDataFrame([], "doc_id long, text string")
    assert C.near_duplicates(df).collect() == []


def test_repeated_rows_of_near_copies(spark):
    words = [f"w{k}" for k in range(200)]
    near = " ".join(words), " ".join([*words[:-1], "other"])
    rows = [(i, near[i % 2]) for i in (4, 5) for _ in range(400)] + [(9, "quite another text of some words"), (9, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    got = C.near_duplicates(docs, C.JoinShape(words=2)).collect()
    assert len(got) == len(rows)
    assert {(r.doc_id, r.component_id, r.kept) for r in got} == {(4, 4, True), (5, 4, False), (9, 9, True)}
