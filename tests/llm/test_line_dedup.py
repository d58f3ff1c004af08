import random

import pytest

from repairspace.llm import line_dedup as L


def brute(rows, shape):
    seen = {}
    order = sorted(range(len(rows)), key=lambda i: (rows[i][0] is not None, rows[i][0] or 0))
    for i in order:
        text = rows[i][1] or ""
        for n, (s, e) in enumerate(L.units(text, shape.unit)):
            plain = L.normalise(text[s:e])
            if plain and len(plain.split(" ")) >= shape.least_words:
                seen.setdefault(plain, []).append((i, n))
    gone = [set() for _ in rows]
    for places in seen.values():
        for i, n in places[1:]:
            gone[i].add(n)
    return gone


@pytest.mark.parametrize("unit,least", [("line", 1), ("line", 3), ("paragraph", 1)])
def test_against_brute_force(spark, unit, least):
    rng = random.Random(least)
    pool = [" ".join(rng.choice("aA bB c Éé d".split()) for _ in range(rng.randint(1, 6))) for _ in range(30)]
    rows = [(i, rng.choice(["\n", "\n\n", "\n \n"]).join(rng.choice(pool) + rng.choice(["", " ", "\t x"]) for _ in range(rng.randint(0, 7)))) for i in range(60)]
    rows += [(1000, None), (1001, ""), (1002, "\n\n"), (None, pool[0] + "\nown line of this row alone here"), (1003, rows[3][1])]
    df = spark.createDataFrame([(i, t, 0) for i, t in rows], "doc_id long, text string, removed int")
    shape = L.LineShape(unit, least)
    got = {r.row.doc_id: r for r in L.remove_repeated_units(df, shape).collect()}
    assert len(got) == len(rows)
    for (i, text), gone in zip(rows, brute(rows, shape)):
        r = got[i]
        text = text or ""
        places = list(L.units(text, unit))
        assert {g.unit for g in r.removed} == gone and r.n_units == len(places)
        assert all((g.start, g.end) == places[g.unit] for g in r.removed)
        if not gone:
            assert r.kept == text
        else:
            left = [text[s:e] for n, (s, e) in enumerate(places) if n not in gone]
            if unit == "line":
                assert r.kept == "\n".join(left)
            else:
                assert [r.kept[s:e] for s, e in L.units(r.kept, unit)] == (left or [""])


def test_empty_table(spark):
    assert L.remove_repeated_units(spark.createDataFrame([], "doc_id long, text string")).collect() == []


def test_query_removes_short_lines_and_lines_without_blanks(spark, tmp_path):
    from repairspace.llm.queries import op7_lines

    long = "没有空格的一行文字也是重复的一行" * 4
    rows = [(1, f"Home\n{long}\nown a"), (2, f"All rights reserved\nHOME\n\n{long}"), (3, "all  rights reserved\n\nown b")]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    got = {r.doc_id: (r.n_units, r.n_removed, r.removed_chars) for r in op7_lines(spark, str(tmp_path)).collect()}
    assert got == {1: (3, 0, 0), 2: (4, 2, 4 + len(long)), 3: (3, 1, len("all  rights reserved"))}
