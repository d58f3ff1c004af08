"""Packing of tokenised documents into sequences with a bounded number of open windows in each partition.

A document's ids (and the end id) fill whole sequences first; what remains is placed in the open window with the least room
that still holds it. If none does, the fullest window is emitted once ``open_windows`` are in use, and a new one begins. The
windows left open at the end of the partitions are merged in groups of ``merge_partitions`` partitions, largest first.
Memory is bounded by the open windows and one batch of texts, whatever the input.
"""

from __future__ import annotations

import json
import re
import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, tidied

# Fixed value: the public pattern by which byte-level BPE vocabularies of this family divide a text.
BYTE_LEVEL_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


class Encoder:
    """Ids by a tokenizer file. A byte-level BPE file without normaliser is encoded by a faster library with the same ranks;
    texts that name an added token, or with very long unbroken runs, go through the file's own library."""

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.own = Tokenizer.from_file(path)
        self.fast = None
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.special = re.compile("|".join(re.escape(t["content"]) for t in spec.get("added_tokens") or []) or r"(?!)")
        self.long_run = re.compile(r"\S{4000}")
        pre = spec.get("pre_tokenizer") or {}
        plain = spec["model"]["type"] == "BPE" and not spec.get("normalizer") and pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex")
        if plain and not any(spec["model"].get(x) for x in ("dropout", "continuing_subword_prefix", "end_of_word_suffix", "byte_fallback", "ignore_merges")):
            import tiktoken

            printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
            rest = [b for b in range(256) if b not in printable]
            byte_of = {chr(b): b for b in printable} | {chr(256 + i): b for i, b in enumerate(rest)}
            added = {t["content"] for t in spec.get("added_tokens") or []}
            ranks = {bytes(byte_of[c] for c in token): i for token, i in spec["model"]["vocab"].items() if token not in added}
            self.fast = tiktoken.Encoding("ranks", pat_str=BYTE_LEVEL_PATTERN, mergeable_ranks=ranks, special_tokens={})

    def __call__(self, text: str) -> list[int]:
        if self.fast is None or self.special.search(text) or self.long_run.search(text):
            return self.own.encode(text, add_special_tokens=False).ids
        return self.fast.encode_ordinary(text)


@dataclass(frozen=True)
class PackShape:
    tokenizer: str
    length: int = 2048
    end_id: int = 1
    open_windows: int = 64
    merge_partitions: int = 64
    with_ids: bool = True


class OpenWindows:
    """Open windows ordered by room: at most ``most`` of them."""

    def __init__(self, length: int, most: int):
        self.length, self.most = length, most
        self.by_room: list[tuple[int, int]] = []  # (room, window)
        self.closed: list[int] = []  # windows that are full or were emitted, until the caller takes them

    def place(self, size: int, fresh: int) -> tuple[int, int, bool]:
        """Window and offset for a piece, and whether it is the fresh window."""
        i = bisect_left(self.by_room, (size, -1))
        if i < len(self.by_room):
            room, window = self.by_room.pop(i)
            used = False
        else:
            if len(self.by_room) >= self.most:
                self.closed.append(self.by_room.pop(0)[1])  # the fullest is emitted
            room, window, used = self.length, fresh, True
        if room > size:
            insort(self.by_room, (room - size, window))
        else:
            self.closed.append(window)
        return window, self.length - room, used


PIECES = "kind int, partition bigint, doc bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, window bigint, offset bigint, ids array<int>"


def _pack(shape: PackShape):
    types = [pa.int32(), *[pa.int64()] * 8, pa.list_(pa.int32())]
    names = [c.split()[0] for c in PIECES.split(", ")]

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        partition = TaskContext.get().partitionId()
        encode, windows, fresh = Encoder(shape.tokenizer), OpenWindows(shape.length, shape.open_windows), partition << 36
        rows: list[tuple] = []
        held: dict[int, list[tuple]] = {}  # pieces of open windows

        def flush() -> pa.RecordBatch:
            batch = pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(types)], names)
            rows.clear()
            return batch

        for batch in batches:
            for doc, text in zip(batch.column("doc").to_pylist(), batch.column("text").to_pylist(), strict=True):
                ids = np.array([*encode(text or ""), shape.end_id], "<u4")
                at = 0
                while at < len(ids):
                    piece = ids[at : at + shape.length]
                    if len(piece) == shape.length:
                        window, offset, used = fresh, 0, True
                    else:
                        window, offset, used = windows.place(len(piece), fresh)
                    fresh += used
                    row = (0, partition, doc, at, len(piece), zlib.crc32(piece.tobytes()), len(ids), window, offset, piece.astype(np.int32) if shape.with_ids else None)
                    if len(piece) == shape.length:
                        rows.append(row)
                    else:
                        held.setdefault(window, []).append(row)
                    at += len(piece)
                    for closed in windows.closed:
                        rows += held.pop(closed)
                    windows.closed.clear()
                if len(rows) >= 4096:
                    yield flush()
        rows += [(2, *row[1:]) for own in held.values() for row in own]
        rows += [(1, partition, None, None, shape.length - room, None, None, window, None, None) for room, window in windows.by_room]
        yield flush()

    return packed


def _merge_open(shape: PackShape):
    def merged(table: pa.Table) -> pa.Table:
        todo = sorted(zip(table.column("length").to_pylist(), table.column("window").to_pylist(), strict=True), key=lambda x: (-x[0], x[1]))
        windows, out = OpenWindows(shape.length, len(todo)), []
        for size, window in todo:
            host, offset, _ = windows.place(size, window)
            out.append((window, host, offset))
        return pa.table({n: pa.array([o[i] for o in out], pa.int64()) for i, n in enumerate(("window", "sequence_id", "base"))})

    return merged


def pack(docs: DataFrame, shape: PackShape, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece: id, ``start``, ``length``, ``ids_crc32``, ``doc_tokens``, ``sequence_id``, ``offset`` and ``ids``.

    ``ids`` is null unless ``shape.with_ids``. A null text counts as empty and packs its end id; repeated rows are packed each;
    a null id stays null; an empty table gives an empty result. Other columns are not read.
    """
    scratch = Scratch(docs.sparkSession, "packing")
    source = docs.select(F.col(f"`{id_col}`").cast("long").alias("doc"), F.col(f"`{text_col}`").alias("text"))
    pieces = scratch.write(source.mapInArrow(tidied(_pack(shape)), PIECES), "pieces")
    left = pieces.where("kind = 1").select((F.col("partition") / F.lit(shape.merge_partitions)).cast("long").alias("part"), "window", "length")
    moved = left.groupBy("part").applyInArrow(_merge_open(shape), "window bigint, sequence_id bigint, base bigint")
    moved = scratch.write(moved, "moved")  # open windows of all partitions
    # only pieces of open windows can move: a bounded number for each partition is shuffled, the others stay where they are
    columns = [F.col("doc").alias(id_col), "start", "length", "ids_crc32", "doc_tokens"]
    whole = pieces.where("kind = 0").select(*columns, F.col("window").alias("sequence_id"), "offset", "ids")
    merged = pieces.where("kind = 2").join(moved, "window").select(*columns, "sequence_id", (F.col("offset") + F.col("base")).alias("offset"), "ids")
    return whole.unionByName(merged)


def sequences(pieces: DataFrame, length: int = 2048, pad_id: int = 0) -> DataFrame:
    """(sequence_id, n_tokens, ids) of packed pieces with ids. Ids are padded to ``length`` unless their count is a power of two."""
    rows = pieces.groupBy("sequence_id").agg(F.sort_array(F.collect_list(F.struct("offset", "ids"))).alias("rows"), F.sum("length").alias("n_tokens"))
    ids = F.flatten(F.transform("rows", lambda r: r["ids"]))
    exact = F.bit_count("n_tokens") == 1
    short = F.array_repeat(F.lit(pad_id), (F.lit(length) - F.col("n_tokens")).cast("int"))
    return rows.select("sequence_id", "n_tokens", F.when(exact, ids).otherwise(F.concat(ids, short)).alias("ids"))
