"""Licence scan: TF-IDF cosine of windows of lines and of licence files to templates, and inheritance from the nearest directory.

Terms of the templates are weighed by their document frequency over all lines of the corpus; a term outside the templates adds
nothing to a product and weighs in a norm like the rarest term. A window of consecutive lines names the licence of its best
template from ``threshold`` on, so notices that are wrapped over lines are found; comment marks are no terms. In licence files
titles are templates of windows, too, and full licence texts are templates of the text as a whole. A file without a statement of its own takes that of the
licence file in the nearest directory above it, found by joining each directory's ancestors with the directories of licence files.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, replace

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch
from .licence_texts import TEXTS

# Short standard notices by which files state a licence.
TEMPLATES = (
    ("MIT", "Released under the MIT License."),
    ("MIT", "Licensed under the MIT license. See the LICENSE file in the project root for details."),
    ("MIT", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files, to deal in the Software without restriction."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0 (the License); you may not use this file except in compliance with the License."),
    ("BSD-3-Clause", "Use of this source code is governed by a BSD-style license that can be found in the LICENSE file."),
    ("BSD-3-Clause", "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met."),
    ("GPL-2.0", "This work is licensed under the GNU General Public License, version 2."),
    ("GPL-3.0", "This work is licensed under the GNU General Public License, version 3."),
    ("GPL-3.0", "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License, or any later version."),
    ("LGPL-3.0", "This work is licensed under the GNU Lesser General Public License, version 3."),
    ("AGPL-3.0", "This work is licensed under the GNU Affero General Public License, version 3."),
    ("MPL-2.0", "This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0."),
    ("CC-BY-4.0", "Licensed under CC BY 4.0."),
    ("CC-BY-SA-4.0", "Licensed under CC BY-SA 4.0."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("CC0-1.0", "To the extent possible under law, the author has waived all copyright and related rights to this work under CC0 1.0."),
    ("Unlicense", "This is free and unencumbered software released into the public domain."),
)

# Titles of licence texts.
TITLES = (
    ("MIT", "The MIT License (MIT)"), ("MIT", "MIT License"), ("Apache-2.0", "Apache License Version 2.0, January 2004"), ("BSD-3-Clause", "BSD 3-Clause License"),
    ("GPL-2.0", "GNU GENERAL PUBLIC LICENSE Version 2, June 1991"), ("GPL-3.0", "GNU GENERAL PUBLIC LICENSE Version 3, 29 June 2007"), ("LGPL-3.0", "GNU LESSER GENERAL PUBLIC LICENSE Version 3, 29 June 2007"),
    ("AGPL-3.0", "GNU AFFERO GENERAL PUBLIC LICENSE Version 3, 19 November 2007"), ("MPL-2.0", "Mozilla Public License Version 2.0"), ("CC0-1.0", "CC0 1.0 Universal"),
    ("CC-BY-4.0", "Creative Commons Attribution 4.0 International"), ("CC-BY-SA-4.0", "Creative Commons Attribution-ShareAlike 4.0 International"), ("CC-BY-NC-4.0", "Creative Commons Attribution-NonCommercial 4.0 International"),
)

TERM = re.compile(r"[^\W_]+(?:[.\-][^\W_]+)*")
LICENCE_FILE = r"(?i)^(?:licen[cs]e|copying|notice|copyright)(?:[.\-].*)?$"


@dataclass(frozen=True)
class ScanShape:
    threshold: float = 0.75
    templates: tuple[tuple[str, str], ...] = TEMPLATES
    titles: tuple[tuple[str, str], ...] = TITLES
    texts: tuple[tuple[str, str], ...] = TEXTS


def terms(text: str) -> list[str]:
    return TERM.findall(text.lower())


def _frequencies(vocabulary: frozenset[str]):
    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter[str] = Counter()
        lines = 0
        for batch in batches:
            for text in batch.column("text").to_pylist():
                for line in (text or "").split("\n"):
                    found = set(terms(line))
                    lines += bool(found)
                    seen.update(found & vocabulary)
        names = ["", *seen]
        yield pa.RecordBatch.from_arrays([pa.array(names, pa.string()), pa.array([lines, *(seen[n] for n in names[1:])], pa.int64())], ["term", "n"])

    return counted


class Scorer:
    def __init__(self, shape: ScanShape, n: int, df: dict[str, int]):
        self.shape = shape
        self.idf = {t: math.log((1 + n) / (1 + df.get(t, 0))) + 1 for _, text in shape.templates for t in terms(text)}
        self.rare = math.log((1 + n) / 2) + 1
        self.vectors = []
        # twice the largest count of a term in a template
        self.caps: dict[str, int] = {}
        for name, text in shape.templates:
            w = {t: c * self.idf[t] for t, c in Counter(terms(text)).items()}
            norm = math.sqrt(sum(v * v for v in w.values()))
            self.vectors.append((name, {t: v / norm for t, v in w.items()}))
            for t, c in Counter(terms(text)).items():
                self.caps[t] = max(self.caps.get(t, 0), 2 * c)

    def best(self, text: str) -> tuple[float, str] | None:
        """Score and licence of the best template, if it reaches the threshold; ties go to the earlier template."""
        tf = Counter(terms(text))
        known = {t: c * self.idf[t] for t, c in tf.items() if t in self.idf}
        inside = sum(v * v for v in known.values())
        norm = inside + sum((c * self.rare) ** 2 for t, c in tf.items() if t not in known)
        # the part inside the vocabulary bounds every cosine
        if not inside or inside < self.shape.threshold**2 * norm:
            return None
        score, name = max(((sum(v * own.get(t, 0.0) for t, v in known.items()) / math.sqrt(norm), -i) for i, (_, own) in enumerate(self.vectors)))
        return (round(score, 6), self.vectors[-name][0]) if score >= self.shape.threshold else None

    def best_window(self, lines: list[Counter[str]]) -> tuple[float, str] | None:
        """Score and licence of the best window of ``lines`` (their terms); ties go to the earlier window and template.

        Only templates are tried of which the text has terms enough to reach the threshold at all. A window grows until
        the terms outside the templates, and counts above ``caps``, weigh so much that no template can reach it any more.
        """
        least = self.shape.threshold**2
        present = set().union(*lines) & self.idf.keys()
        tried = [i for i, (_, own) in enumerate(self.vectors) if sum(v * v for t, v in own.items() if t in present) >= least - 1e-9]
        if not tried:
            return None
        places: dict[str, list[tuple[int, float]]] = {}
        for i in tried:
            for t, v in self.vectors[i][1].items():
                places.setdefault(t, []).append((i, v * self.idf[t]))
        most = (1 / least - 1) * max(sum((self.caps[t] * self.idf[t]) ** 2 for t in self.vectors[i][1]) for i in tried)
        lines = [line for line in lines if line]
        borders = [not places.keys().isdisjoint(line) for line in lines]
        best, name = 0.0, -1
        for start, border in enumerate(borders):
            if not border:
                continue
            tf: Counter[str] = Counter()
            dots = dict.fromkeys(tried, 0.0)
            norm = outside = 0.0
            for end in range(start, len(lines)):
                for t, c in lines[end].items():
                    w, old, cap = self.idf.get(t, self.rare) ** 2, tf[t], self.caps.get(t, 0)
                    tf[t] = old + c
                    norm += w * ((old + c) ** 2 - old**2)
                    outside += w * (max(old + c - cap, 0) ** 2 - max(old - cap, 0) ** 2)
                    for i, v in places.get(t, ()):
                        dots[i] += c * v
                if outside > most:
                    break
                if borders[end]:
                    for i, dot in dots.items():
                        if dot > (best + 1e-9) * math.sqrt(norm):
                            best, name = dot / math.sqrt(norm), i
        return (round(best, 6), self.vectors[name][0]) if best >= self.shape.threshold else None


def _scan(shape: ScanShape, n: int, df: dict[str, int]):
    def scanned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer, titles, texts = (Scorer(replace(shape, templates=t), n, df) for t in (shape.templates, shape.titles, shape.texts))
        for batch in batches:
            found = []
            for text, whole in zip(batch.column("text").to_pylist(), batch.column("is_licence").to_pylist(), strict=True):
                lines = [Counter(terms(line)) for line in (text or "").split("\n")]
                stated = [scorer.best_window(lines), *([titles.best_window(lines), texts.best(text or ""), scorer.best(text or "")] if whole else [])]
                found.append(max((b for b in stated if b), key=lambda b: b[0], default=None))
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in ("id", "path", "is_licence")), pa.array([b and b[1] for b in found], pa.string()), pa.array([b and b[0] for b in found], pa.float64())],
                ["id", "path", "is_licence", "own", "score"],
            )

    return scanned


def directory(path: Column) -> Column:
    """All before the last slash; the empty string for a file at the root."""
    return F.when(F.instr(path, "/") > 0, F.regexp_replace(path, "/[^/]*$", "")).otherwise(F.lit(""))


def scan_licences(files: DataFrame, shape: ScanShape = ScanShape(), id_col: str = "file_id", path_col: str = "path", text_col: str = "text") -> DataFrame:
    """One row per row of ``files``: id, ``licence`` (null: none found), ``score``, ``basis`` and ``licence_dir``.

    The basis is "own" for a statement in the file, "inherited" for one of the nearest directory above (its own directory
    included), else "none"; several licence files of a directory count as the one with the best score, then the smaller
    name. Null texts and paths count as empty: such a file lies at the root. Repeated rows are scanned each; an empty table
    gives an empty result; other columns are not read.
    """
    spark = files.sparkSession
    scratch = Scratch(spark, "licences")
    path = F.coalesce(F.col(f"`{path_col}`"), F.lit(""))
    source = files.select(F.col(f"`{id_col}`").alias("id"), path.alias("path"), F.col(f"`{text_col}`").alias("text"))
    source = source.withColumn("is_licence", F.regexp_extract("path", "[^/]*$", 0).rlike(LICENCE_FILE))
    vocabulary = frozenset(t for _, text in (*shape.templates, *shape.titles, *shape.texts) for t in terms(text))
    # one row per template term: bounded by the templates
    counts = {r["term"]: r["n"] for r in source.select("text").mapInArrow(_frequencies(vocabulary), "term string, n bigint").groupBy("term").agg(F.sum("n").alias("n")).collect()}
    lines = counts.pop("", 0)
    own = source.mapInArrow(_scan(shape, lines, counts), f"id {source.schema['id'].dataType.simpleString()}, path string, is_licence boolean, own string, score double")
    own = scratch.write(own.withColumn("dir", directory(F.col("path"))), "own")

    stated = own.where("is_licence and own is not null").groupBy(F.col("dir").alias("licence_dir")).agg(F.min(F.struct((-F.col("score")).alias("rank"), "own")).alias("best"))
    stated = scratch.write(stated.select("licence_dir", F.col("best.own").alias("given")), "stated")
    dirs = own.where("own is null").select("dir").distinct()
    parts = F.split("dir", "/")
    above = F.transform(F.sequence(F.lit(1), F.size(parts)), lambda k: F.struct(k.alias("depth"), F.array_join(F.slice(parts, F.lit(1), k), "/").alias("above")))
    above = F.when(F.col("dir") == "", F.array(F.struct(F.lit(0).alias("depth"), F.lit("").alias("above")))).otherwise(F.concat(F.array(F.struct(F.lit(0).alias("depth"), F.lit("").alias("above"))), above))
    steps = dirs.select("dir", F.explode_outer(above).alias("a")).select("dir", "a.depth", F.col("a.above").alias("licence_dir"))
    nearest = steps.join(stated, "licence_dir").groupBy("dir").agg(F.max_by(F.struct("licence_dir", "given"), "depth").alias("near"))
    nearest = scratch.write(nearest.select("dir", "near.licence_dir", "near.given"), "nearest")
    out = own.join(nearest, "dir", "left")
    has = F.col("own").isNotNull()
    return out.select(
        F.col("id").alias(id_col), F.coalesce("own", "given").alias("licence"), "score",
        F.when(has, "own").when(F.col("given").isNotNull(), "inherited").otherwise("none").alias("basis"), F.when(~has, F.col("licence_dir")).alias("licence_dir"),
    )
