from repairspace.llm import licences as L


def files():
    return [
        (1, "a/LICENSE", "Some preface\nReleased under the MIT License."), (2, "a/x.py", "code here\nno statement"), (3, "a/b/c/y.py", "more code"), (4, "a/b/LICENSE.txt", "Licensed under the Apache License, Version 2.0."),
        (5, "a/b/z.py", "# This work is licensed under the GNU General Public License, version 3.\ncode"), (6, "d/q.py", "nothing"), (7, "COPYING", None), (8, None, None), (9, "a/bb/w.py", "text of the free software in the public"),
        (10, "a/b/v.py", ""), (None, "a/u.py", "x"), (2, "a/x.py", "code here\nno statement"), (11, "e/notice", "Licensed under CC BY-NC 4.0."), (12, "e/licence", "Licensed under the Apache License, Version 2.0."), (13, "e/f.txt", "x"),
    ]


def test_statements_and_inheritance(spark):
    df = spark.createDataFrame([(*f, "x") for f in files()], "file_id long, path string, text string, licence string")
    rows = L.scan_licences(df).collect()
    assert len(rows) == len(files())
    got = {r.file_id: (r.licence, r.basis, r.licence_dir) for r in rows}
    assert got[1] == ("MIT", "own", None) and got[4][:2] == ("Apache-2.0", "own") and got[5][:2] == ("GPL-3.0", "own")
    assert got[2] == ("MIT", "inherited", "a") and got[3] == ("Apache-2.0", "inherited", "a/b") and got[10] == ("Apache-2.0", "inherited", "a/b")
    assert got[9] == ("MIT", "inherited", "a") and got[None] == ("MIT", "inherited", "a")
    assert got[6] == (None, "none", None) and got[7] == (None, "none", None) and got[8] == (None, "none", None)
    assert got[13][1:] == ("inherited", "e")


def test_root_licence_and_empty_table(spark):
    df = spark.createDataFrame([(1, "LICENSE", "Released under the MIT License."), (2, "p/q/r.c", "int"), (3, None, "z")], "file_id long, path string, text string")
    assert {r.file_id: (r.licence, r.licence_dir) for r in L.scan_licences(df).collect()} == {1: ("MIT", None), 2: ("MIT", ""), 3: ("MIT", "")}
    assert L.scan_licences(df.limit(0)).collect() == []


def test_scorer_against_plain_cosine():
    import math
    from collections import Counter

    shape = L.ScanShape(threshold=0.3)
    scorer = L.Scorer(shape, 100, {"license": 3, "the": 90})

    def plain(text):
        tf = Counter(L.terms(text))
        w = {t: c * scorer.idf.get(t, scorer.rare) for t, c in tf.items()}
        norm = math.sqrt(sum(v * v for v in w.values()))
        best = max((sum(w[t] * own.get(t, 0) for t in w) / norm, -i) for i, (_, own) in enumerate(scorer.vectors))
        return (round(best[0], 6), scorer.vectors[-best[1]][0]) if best[0] >= 0.3 else None

    for text in [t for _, t in L.TEMPLATES] + ["the license of the thing", "the", "unrelated words entirely", "MIT"]:
        assert scorer.best(text) == plain(text)
    assert all(scorer.best(t)[1] == n for n, t in L.TEMPLATES)


GPL = """/*
 * This program is free software: you can redistribute it and/or modify
 * it under the terms of the GNU General Public License as published by
 * the Free Software Foundation, either version 3 of the License, or
 * (at your option) any later version.
 */"""
MIT = """Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, including without limitation the rights
to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
copies of the Software, and to permit persons to whom the Software is
furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all
copies or substantial portions of the Software.

THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR
IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY,
FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE
AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER
LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM,
OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE
SOFTWARE."""
BSD = """# Redistribution and use in source and binary forms, with or without
# modification, are permitted provided that the following conditions are
# met:"""


def test_wrapped_notices_and_full_texts(spark, sf):
    prose = [(100 + i, f"p/{i}.txt", r.text) for i, r in enumerate(spark.read.parquet(f"{sf}/documents.parquet").select("text").collect())]
    own = [
        (1, "g/a.c", "int first;\n" + GPL + "\nint main;"), (2, "b/a.py", BSD + "\ncode"), (3, "m/LICENSE", "Copyright (c) 2020 Somebody\n\n" + MIT), (4, "m/src/x.py", "code"),
        (5, "t/COPYING", "GNU GENERAL PUBLIC LICENSE\nVersion 3, 29 June 2007\n\nsome preamble"), (6, "t/x.c", "code"), (7, "u/COPYING", "GNU AFFERO GENERAL PUBLIC LICENSE\nVersion 3, 19 November 2007\n"),
        (8, "n/a.c", "code of a program\nthat is free\nof statements about its version"),
    ]
    got = {r.file_id: (r.licence, r.basis) for r in L.scan_licences(spark.createDataFrame(prose + own, "file_id long, path string, text string")).collect()}
    assert [got[i] for i in range(1, 9)] == [
        ("GPL-3.0", "own"), ("BSD-3-Clause", "own"), ("MIT", "own"), ("MIT", "inherited"), ("GPL-3.0", "own"), ("GPL-3.0", "inherited"), ("AGPL-3.0", "own"), (None, "none"),
    ]


def test_windows_against_all_windows():
    import random
    from collections import Counter

    scorer = L.Scorer(L.ScanShape(threshold=0.6), 1000, {"license": 30, "the": 900, "of": 800, "under": 100})
    rng = random.Random(1)
    for _ in range(60):
        words = rng.choice(L.TEMPLATES)[1].split()
        words = [w if rng.random() < 0.8 else rng.choice(["other", "the", "of"]) for w in words]
        at = sorted(rng.sample(range(1, len(words)), rng.randint(0, min(3, len(words) - 1))))
        lines = ["own words here", *(" ".join(words[a:b]) for a, b in zip([0, *at], [*at, len(words)])), "", "more of the text", "last line"]
        brute = max((b for i in range(len(lines)) for j in range(i, len(lines)) if (b := scorer.best(" ".join(lines[i : j + 1])))), key=lambda b: b[0], default=None)
        got = scorer.best_window([Counter(L.terms(line)) for line in lines])
        assert (got is None) == (brute is None) and (got is None or abs(got[0] - brute[0]) < 2e-6)
