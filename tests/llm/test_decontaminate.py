import re

import pytest

from repairspace.llm import decontaminate as D

def template(text):
    raw = re.split(r"[ \t\n\v\f\r]+", text or "")
    raw = [t for t in raw if t]
    tokens = [t.strip(D.MARKS) for t in raw]
    kinds = []
    for i, t in enumerate(tokens):
        if t[:1].isdigit():
            kinds.append("n")
        elif i and t.lower() in D.UNITS and tokens[i - 1][:1].isdigit():
            kinds.append("u")
        elif i and t[:1] != t[:1].lower() and raw[i - 1][-1] not in ".!?":
            kinds.append("a")
        else:
            kinds.append("")
    return [t.lower() for t in tokens], kinds


def brute(docs, items, shape=D.LeakShape()):
    out = {}
    n = shape.size
    for item, text in items:
        iv, ik = template(text)
        for doc, body in dict.fromkeys(docs):
            dv, dk = template(body)
            diagonals = {}
            for p in range(len(iv) - n + 1):
                if sum(k == "" for k in ik[p : p + n]) < shape.least_literals:
                    continue
                key = [(k, v if k == "" else "") for k, v in zip(ik[p : p + n], iv[p : p + n])]
                for q in range(len(dv) - n + 1):
                    if key == [(k, v if k == "" else "") for k, v in zip(dk[q : q + n], dv[q : q + n])]:
                        diagonals.setdefault(q - p, set()).add(p)
            for d, starts in diagonals.items():
                cover = {p + j for p in starts for j in range(n)}
                slots = {(ik[p], iv[p], dv[p + d]) for p in cover if ik[p]}
                if len(cover) < min(shape.least_tokens, len(iv)):
                    continue
                if len({s[:2] for s in slots}) == len(slots) == len({(s[0], s[2]) for s in slots}):
                    w, t, e = out.get((doc, item), (0, 0, False))
                    out[(doc, item)] = (w + len(starts), max(t, len(cover)), e or all(s[1] == s[2] for s in slots))
    return [(*k, *v) for k, v in out.items()]


ITEM = "A train leaves the old station at 40 km per hour with Alice on board and after 3 hours she meets Bob who left at 40 km per hour."


def cases():
    other = ITEM.replace("40 km", "55 miles").replace("3", "7").replace("Alice", "Carol").replace("Bob", "Dave")
    broken = ITEM.replace("Alice on board and after 3 hours she meets Bob who left at 40 km", "Eve on board and after 9 hours she meets Eve who left at 41 km")
    docs = [(1, "intro words. " + ITEM + " Tail."), (2, "Some text " + other), (3, "Some text " + broken), (4, None), (5, ""), (6, "nothing to see in this text at all, really nothing"), (7, ITEM[:60]), (8, ITEM.upper()), (None, ITEM), (1, "intro words. " + ITEM + " Tail.")]
    items = [(10, ITEM), (11, "too short"), (12, None), (13, "The éclair costs 5 dollars at Zürich and 6 dollars at Genf but nobody there wants to buy it today")]
    docs.append((9, "x y z The éclair costs 8 dollars at Bern and 9 dollars at Basel but nobody there wants to buy it today"))
    return docs, items


@pytest.mark.parametrize("small", [True, False])
def test_leaks_against_brute_force(spark, small):
    docs, items = cases()
    shape = D.LeakShape(broadcast_windows=1_000_000 if small else 0)
    df = spark.createDataFrame([(d, t, 1) for d, t in docs], "doc_id long, text string, at int")
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = sorted((tuple(r) for r in D.find_leaks(df, bench, shape).collect()), key=str)
    assert got == sorted(brute(docs, items, shape), key=str)
    found = {(r[0], r[1]): r[4] for r in got}
    assert found[(1, 10)] and found[(2, 10)] is False and (3, 10) not in found and (9, 13) in found
    kept = {r.doc_id for r in D.drop_leaks(df, bench, shape).collect()}
    assert kept == {3, 4, 5, 6, 7, 8} - {k[0] for k in found}


def test_empty_tables(spark):
    docs, items = cases()
    df = spark.createDataFrame(docs, "doc_id long, text string")
    bench = spark.createDataFrame(items, "item_id long, text string")
    assert D.find_leaks(df.limit(0), bench).collect() == []
    assert D.find_leaks(df, bench.limit(0)).collect() == []
    assert D.drop_leaks(df, bench.limit(0)).count() == len(docs)


def test_exact_copies_of_short_items(spark):
    items = [
        (1, "What is the capital of the old northern kingdom"), (2, "seven blue whales"), (3, "ALICE BOB CAROL DAVE ERIN FRANK GRACE HEIDI IVAN JUDY KARL LAURA MIKE NINA OSCAR"),
        (4, "Which of these words does not stand in the last line here"), (5, "1 2 3 4 5 6 7 8 9 10 11 12 13 14"),
    ]
    docs = [(10 * i, f"Question: {t} and then more") for i, t in items] + [(60, "seven blue sharks, what is the capital of the old northern town"), (70, "1 2 3 4 5 6 7 8 9 10 11 12")]
    df = spark.createDataFrame([*docs, docs[0]], "doc_id long, text string")
    bench = spark.createDataFrame(items, "item_id long, text string")
    for shape in (D.LeakShape(), D.LeakShape(broadcast_windows=0)):
        got = {(r.doc_id, r.item_id): (r.n_tokens, r.exact) for r in D.find_leaks(df, bench, shape).collect()}
        assert got == {(10, 1): (9, True), (20, 2): (3, True), (30, 3): (15, True), (40, 4): (12, True), (50, 5): (14, True)}
