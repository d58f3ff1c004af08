"""Removal of repeated lines or paragraphs over the whole corpus.

Each text is divided into units (lines, or paragraphs between blank lines). A unit's digest is taken after normalisation
(lower case, runs of blanks as one). The earliest occurrence of a digest, by id and unit number, is kept and all others are
removed; results name the removed units with their places in the original text and the document that keeps the unit.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import Scratch

BLANKS = re.compile(r"[ \t\r\f\v]+")
PARAGRAPH = re.compile(r"\n[ \t\r]*(?:\n[ \t\r]*)+")


@dataclass(frozen=True)
class LineShape:
    unit: str = "line"  # or "paragraph"
    least_words: int = 1  # every unit that is not empty; more leaves shorter units alone


def units(text: str, unit: str) -> Iterator[tuple[int, int]]:
    """Start and end of each unit, without the line ends that divide them; an empty text has one empty unit."""
    at = 0
    if unit == "line":
        for line in text.split("\n"):
            yield at, at + len(line)
            at += len(line) + 1
        return
    for m in PARAGRAPH.finditer(text):
        yield at, m.start()
        at = m.end()
    yield at, len(text)


def normalise(unit: str) -> str:
    return BLANKS.sub(" ", unit.replace("\n", " ")).strip(" ").lower()


def _unit_rows(shape: LineShape):
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            own, unit, start, end, digest = [], [], [], [], []
            for i, text in enumerate(batch.column("text").to_pylist()):
                for n, (s, e) in enumerate(units(text or "", shape.unit)):
                    plain = normalise(text[s:e]) if text else ""
                    if plain and plain.count(" ") + 1 >= shape.least_words:
                        own.append(i), unit.append(n), start.append(s), end.append(e)
                        digest.append(hashlib.blake2b(plain.encode("utf-8", "surrogatepass"), digest_size=16).digest())
            index = pa.array(own, pa.int64())
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c).take(index) for c in ("id", "body")), pa.array(unit, pa.int64()), pa.array(start, pa.int64()), pa.array(end, pa.int64()), pa.array(digest, pa.binary())],
                ["id", "body", "unit", "start", "end", "digest"],
            )

    return rows


REMOVED = T.ArrayType(T.StructType([T.StructField(n, T.LongType()) for n in ("unit", "start", "end")] + [T.StructField("keeper", T.LongType())]))


def _cut(shape: LineShape):
    kind = pa.list_(pa.struct([(n, pa.int64()) for n in ("unit", "start", "end", "keeper")]))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            count, removed, kept = [], [], []
            for text, gone in zip(batch.column("text").to_pylist(), batch.column("removed").to_pylist(), strict=True):
                text = text or ""
                gone = sorted(gone or [], key=lambda g: g["unit"])
                places = list(units(text, shape.unit))
                out = {g["unit"] for g in gone}
                count.append(len(places))
                removed.append(gone)
                if not out:
                    kept.append(text)
                    continue
                # a unit goes with the divider after it, the last one with the divider before it
                parts, last = [], len(places) - 1
                for n, (s, e) in enumerate(places):
                    if n not in out:
                        parts.append(text[s : places[n + 1][0] if n < last else e])
                whole = "".join(parts)
                if last in out and parts:
                    tail = max(n for n in range(last) if n not in out)
                    whole = whole[: len(whole) - (places[tail + 1][0] - places[tail][1])]
                kept.append(whole)
            yield pa.RecordBatch.from_arrays([batch.column("row"), pa.array(count, pa.int64()), pa.array(removed, kind), pa.array(kept, pa.string())], ["row", "n_units", "removed", "kept"])

    return cut


def remove_repeated_units(docs: DataFrame, shape: LineShape = LineShape(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``docs``: ``row`` (a struct of its columns), ``n_units``, ``removed`` and ``kept`` (the text left).

    ``removed`` lists unit number, start and end (characters of the original text) and the id that keeps the unit. Every unit
    that is not empty takes part, unless ``least_words`` asks for longer ones. A null text has one empty unit and leaves an empty text. Rows with a null
    id rank first. Rows that are equal in id and text keep or lose the same units. An empty table gives an empty result.
    """
    scratch = Scratch(docs.sparkSession, "lines")
    columns = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")
    source = docs.select(columns, F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{text_col}`").alias("text")).withColumn("body", F.xxhash64("text", "id"))
    rows = source.select("id", "body", "text").mapInArrow(_unit_rows(shape), "id bigint, body bigint, unit bigint, start bigint, end bigint, digest binary")
    rows = scratch.write(rows, "units")
    rank = F.struct(F.col("id").isNotNull().alias("named"), F.col("id"), F.col("unit"), F.col("body"))
    first = rows.groupBy("digest").agg(F.min(rank).alias("first"), F.count("*").alias("n")).where("n > 1")
    first = scratch.write(first.select("digest", F.col("first.id").alias("keeper"), F.col("first.body").alias("first_body"), F.col("first.unit").alias("first_unit")), "first")
    same = F.col("id").eqNullSafe(F.col("keeper")) & (F.col("body") == F.col("first_body")) & (F.col("unit") == F.col("first_unit"))
    removed = rows.join(first, "digest").where(~same).select(F.col("id").alias("own"), F.col("body").alias("own_body"), F.struct("unit", "start", "end", "keeper").alias("gone"))
    removed = removed.groupBy("own", "own_body").agg(F.collect_set("gone").alias("removed"))
    joined = source.join(removed, (F.col("body") == F.col("own_body")) & F.col("id").eqNullSafe(F.col("own")), "left").select("row", "text", "removed")
    schema = T.StructType([joined.schema["row"], T.StructField("n_units", T.LongType()), T.StructField("removed", REMOVED), T.StructField("kept", T.StringType())])
    return joined.mapInArrow(_cut(shape), schema)
