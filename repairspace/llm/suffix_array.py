"""Exact removal of long repeated byte strings through a distributed sort of text suffixes.

Every window of ``min_len`` bytes names one anchor in itself, by content alone: the start of the smallest hashed k-gram
among its first ``sync`` bytes. Equal windows therefore agree on the anchor and on its distance ``d`` from their start, so
only the suffixes at anchors (about 2 / sync of all) have to be ordered:

1. anchors are found in numpy; those whose following ``core`` bytes occur once in the corpus cannot be repeated and go;
2. tasks sort the other suffixes (with the bytes before them, reversed, behind) into runs and write them front-coded: for each
   the length of the prefix shared with its predecessor, and the rest;
3. a sample of keys, some for each range, gives splitters; pieces of runs travel front-coded to their key range, where a loser tree merges
   them. It compares two heads from their known common prefix on and gets each common prefix as a by-product;
4. neighbours in the order with the common prefix R after and L before the anchor repeat the windows
   d in [min_len - R, L]; within a range every other window of a group of more than two is compared too;
5. a core so frequent that it spans several ranges (known from the splitters) is settled in the same way, except for the
   entries that touch an inner border: one of each of their distinct windows is counted by a 128-bit digest over all ranges.

Copies of a whole text are represented by one of them, which is marked as repeated.
"""

from __future__ import annotations

import hashlib
from bisect import bisect_left, bisect_right
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import Scratch, partitions, tidied

RUN_ENTRIES = 32_768
BLOCK_ENTRIES = 1_024
PART_ENTRIES = 20_000
#: Ranges at most; beyond PART_ENTRIES times as many entries the ranges grow, as splitters are held by the driver and all tasks.
MOST_PARTS = 16_384
#: Of the entries every SAMPLE_STEP-th can be drawn for the splitters; as many are drawn for each range.
SAMPLE_STEP = 64
SAMPLE_PER_PART = 8
BUFFER_BYTES = 1 << 20

META = ("k1", "k2", "pos", "dlo", "dhi", "multi")
META_TYPES = {"k1": "<i8", "k2": "<i8", "pos": "<i8", "dlo": "<i4", "dhi": "<i4", "multi": "<i1"}


@dataclass(frozen=True)
class Shape:
    """Lengths that follow from the length of the repeated strings."""

    min_len: int

    @property
    def sync(self) -> int:
        return max(1, self.min_len // 2)

    @property
    def gram(self) -> int:
        return min(8, self.min_len - self.sync + 1)

    @property
    def core(self) -> int:
        return self.min_len - self.sync + 1

    @property
    def width(self) -> int:
        return self.min_len + self.sync


def find_anchors(buf: np.ndarray, ends: np.ndarray, shape: Shape) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Anchors of concatenated texts that end at ``ends``: position, first and last window start that name it."""
    n, gram, sync = len(buf), shape.gram, shape.sync
    none = np.empty(0, np.int64)
    if n < shape.min_len:
        return none, none, none
    padded = np.concatenate([buf, np.zeros(8, np.uint8)])
    x = np.ndarray((n - gram + 1,), "<u8", padded, 0, (1,)).copy()
    if gram < 8:
        x &= np.uint64((1 << (8 * gram)) - 1)
    x *= np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(29)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x &= np.uint64(0xFFFFFFFF00000000)
    x |= np.arange(len(x), dtype=np.uint64)
    span = 1
    while 2 * span <= sync:
        x = np.minimum(x[:-span], x[span:])
        span *= 2
    if span < sync:
        x = np.minimum(x[: len(x) - (sync - span)], x[sync - span :])
    start = np.arange(n - shape.min_len + 1)
    owner = np.searchsorted(ends, start, side="right")
    start = start[start + shape.min_len <= ends[owner]]
    if not len(start):
        return none, none, none
    at = (x[start] & np.uint64(0xFFFFFFFF)).astype(np.int64)
    # an anchor belongs to the text of its windows, so a change of text is a change of anchor
    first = np.flatnonzero(np.r_[True, at[1:] != at[:-1]])
    last = np.r_[first[1:] - 1, len(start) - 1]
    return at[first], start[first], start[last]


def _texts(batch: pa.RecordBatch, column: str) -> list[bytes]:
    return [b"" if t is None else t.encode() if isinstance(t, str) else t for t in batch.column(column).to_pylist()]


def _anchor_rows(shape: Shape):
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, k1, k2 = _texts(batch, "text"), batch.column("k1").to_numpy(), batch.column("k2").to_numpy()
            i = 0
            while i < len(texts):
                j, total = i, 0
                while j < len(texts) and (j == i or total + len(texts[j]) <= BUFFER_BYTES):
                    total += len(texts[j])
                    j += 1
                joined = b"".join(texts[i:j])
                ends = np.cumsum([len(t) for t in texts[i:j]])
                at, lo, hi = find_anchors(np.frombuffer(joined, np.uint8), ends, shape)
                owner = np.searchsorted(ends, at, side="right")
                base = (ends - np.array([len(t) for t in texts[i:j]], np.int64))[owner]
                core, digest = shape.core, xxhash.xxh3_64_intdigest
                h = np.fromiter((digest(joined[p : p + core]) for p in at.tolist()), np.uint64, len(at)).view(np.int64)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(h), pa.array(k1[i:j][owner]), pa.array(k2[i:j][owner]), pa.array(at - base), pa.array((at - hi).astype(np.int32)), pa.array((at - lo).astype(np.int32))],
                    ["h", "k1", "k2", "pos", "dlo", "dhi"],
                )
                i = j

    return rows


def common_prefix(a: bytes, b: bytes, known: int = 0) -> int:
    """Length of the common prefix, of which ``known`` bytes need no comparison; halving over slices, no byte loop."""
    n = min(len(a), len(b))
    if a[known:n] == b[known:n]:
        return n
    lo, step = known, 16
    while a[lo : lo + step] == b[lo : lo + step]:
        lo += step
        step *= 2
    hi = min(lo + step, n)
    while hi - lo > 1:
        mid = (lo + hi) // 2
        if a[lo:mid] == b[lo:mid]:
            lo = mid
        else:
            hi = mid
    return lo


def front_code(keys: list[bytes]) -> tuple[np.ndarray, bytes]:
    shared = np.zeros(len(keys), np.int32)
    for i in range(1, len(keys)):
        shared[i] = common_prefix(keys[i - 1], keys[i])
    return shared, b"".join(k[c:] for k, c in zip(keys, shared.tolist(), strict=True))


def front_decode(shared: list[int], tails: bytes, width: int) -> Iterator[bytes]:
    key, at = b"", 0
    for c in shared:
        end = at + width - c
        key = key[:c] + tails[at:end]
        at = end
        yield key


def merge_runs(runs: list[Iterator[tuple[int, bytes, int]]]) -> Iterator[tuple[int, bytes, int]]:
    """Merge (shared with the run's previous key, key, payload) streams; yields (shared with the previous output, key, payload).

    A loser waits at its node with the prefix it shares with the key that beat it, which is the last output on that path.
    A longer shared prefix means the smaller key without looking at a byte; only equal ones are compared, from there on.
    """
    k = max(1, len(runs))
    heads: list[tuple[int, bytes, int] | None] = [next(r, None) for r in runs]
    known = [0] * k

    def beats(a: int, b: int) -> bool:
        x, y = heads[a], heads[b]
        if x is None or y is None:
            return y is None and (x is not None or a < b)
        if known[a] != known[b]:
            return known[a] > known[b]
        c = common_prefix(x[1], y[1], known[a])
        smaller = x[1][c:] < y[1][c:] or x[1] == y[1] and a < b
        known[b if smaller else a] = c
        return smaller

    losers = [-1] * k
    winners = [-1] * k + list(range(k))
    for node in range(k - 1, 0, -1):
        a, b = winners[2 * node], winners[2 * node + 1]
        winners[node], losers[node] = (a, b) if beats(a, b) else (b, a)
    best = winners[1] if k > 1 else 0
    while runs and heads[best] is not None:
        _, key, payload = heads[best]
        yield known[best], key, payload
        heads[best] = next(runs[best], None)
        known[best] = heads[best][0] if heads[best] is not None else 0
        node = (best + k) // 2
        while node:
            if beats(losers[node], best):
                losers[node], best = best, losers[node]
            node //= 2


def _blocks(keys: list[bytes], meta: dict[str, np.ndarray], run: int) -> Iterator[dict]:
    for blk, i in enumerate(range(0, len(keys), BLOCK_ENTRIES)):
        part = slice(i, i + BLOCK_ENTRIES)
        shared, tails = front_code(keys[part])
        yield {"run": run, "blk": blk, "n": len(keys[part]), "shared": shared.tobytes(), "tails": tails, "sample": keys[i : i + BLOCK_ENTRIES][SAMPLE_STEP // 2 :: SAMPLE_STEP]} | {m: meta[m][part].astype(META_TYPES[m]).tobytes() for m in META}


RUN_SCHEMA = "run long, blk long, n long, shared binary, tails binary, sample array<binary>, k1 binary, k2 binary, pos binary, dlo binary, dhi binary, multi binary"
SPAN_SCHEMA = "k1 long, k2 long, start long, end long, digest binary"


KINDS = {"part": pa.int32(), "run": pa.int64(), "blk": pa.int64(), "n": pa.int64(), "sample": pa.list_(pa.binary())}


def _to_batch(rows: list[dict], names: list[str]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], KINDS.get(c, pa.binary())) for c in names], names)


def _sorted_runs(shape: Shape):
    """Entries of the candidates of each text, as front-coded blocks of sorted runs."""
    names = [c.split()[0] for c in RUN_SCHEMA.split(", ")]

    def close(keys: list[bytes], meta: list[tuple], run: int) -> Iterator[pa.RecordBatch]:
        order = sorted(range(len(keys)), key=keys.__getitem__)
        kept: list[int] = []
        many: set[int] = set()
        spans = []
        for i in order:  # equal contexts settle each other here; one of them travels
            if kept and keys[kept[-1]] == keys[i]:
                many.add(kept[-1])
                spans.append(i)
            else:
                kept.append(i)
        columns = {m: np.array([meta[i][j] for i in kept]) for j, m in enumerate(META)}
        columns["multi"] = np.array([1 if i in many else meta[i][5] for i in kept])
        settled = [meta[i] for i in [*spans, *many]]
        rows = list(_blocks([keys[i] for i in kept], columns, run))
        if settled:
            rows.append({"run": run, "blk": -1, "n": len(settled), "shared": b"", "tails": b"", "sample": []} | {m: np.array([s[j] for s in settled]).astype(META_TYPES[m]).tobytes() for j, m in enumerate(META)})
        for i in range(0, len(rows), 8):
            yield _to_batch(rows[i : i + 8], names)

    def runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        run = TaskContext.get().partitionId() << 32
        keys: list[bytes] = []
        meta: list[tuple] = []
        behind, before, pad = shape.min_len, shape.sync, b"\xff" * shape.width
        for batch in batches:
            k1, k2, multi = (batch.column(c).to_pylist() for c in ("k1", "k2", "multi"))
            for row, (text, marks) in enumerate(zip(_texts(batch, "text"), batch.column("marks").to_pylist(), strict=True)):
                for mark in marks:
                    p = mark["pos"]
                    right, left = text[p : p + behind], text[max(0, p - before) : p][::-1]
                    keys.append(right + pad[: behind - len(right)] + left + pad[: before - len(left)])
                    meta.append((k1[row], k2[row], p, mark["dlo"], mark["dhi"], multi[row]))
                    if len(keys) >= RUN_ENTRIES:
                        yield from close(keys, meta, run)
                        keys, meta, run = [], [], run + 1
        if keys:
            yield from close(keys, meta, run)

    return runs


def choose_splitters(sample: list[bytes], parts: int, core: int) -> tuple[list[bytes], set[bytes]]:
    """Splitters cut between cores; only a core that fills more than a range is cut inside and returned as spanning."""
    sample = sorted(sample)
    picks = [sample[i * len(sample) // parts] for i in range(1, parts)] if sample else []
    seen = Counter(p[:core] for p in picks)
    spanning = {c for c, n in seen.items() if n > 1}
    return sorted({p if p[:core] in spanning else p[:core] for p in picks}), spanning


def _pieces(shape: Shape, splitters: list[bytes]):
    names = ["part", "run", "blk", "n", "shared", "tails", *META]

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for r in batch.to_pylist():
                shared = np.frombuffer(r["shared"], np.int32)
                keys = list(front_decode(shared.tolist(), r["tails"], shape.width))
                meta = {m: np.frombuffer(r[m], META_TYPES[m]) for m in META}
                i = 0
                part = bisect_right(splitters, keys[0])
                while i < len(keys):
                    # part k holds the keys from splitter k-1 on and below splitter k
                    j = bisect_left(keys, splitters[part]) if part < len(splitters) else len(keys)
                    if j > i:
                        head = keys[i]
                        own = shared[i:j].copy()
                        own[0] = 0
                        tails = b"".join([head, *(k[c:] for k, c in zip(keys[i + 1 : j], own[1:].tolist(), strict=True))])
                        rows.append({"part": part, "run": r["run"], "blk": r["blk"], "n": j - i, "shared": own.tobytes(), "tails": tails} | {m: meta[m][i:j].tobytes() for m in META})
                        i = j
                    part += 1
            if rows:
                yield _to_batch(rows, names)

    return cut


def _stream(pieces: list[dict], base: int, width: int) -> Iterator[tuple[int, bytes, int]]:
    last, at = None, base
    for p in pieces:
        shared = np.frombuffer(p["shared"], np.int32).tolist()
        for i, key in enumerate(front_decode(shared, p["tails"], width)):
            c = shared[i] if i else common_prefix(last, key) if last is not None else 0
            yield c, key, at
            last = key
            at += 1


def _repeats(group: list[tuple[int, bytes, int]], meta: dict[str, np.ndarray], shape: Shape, open_start: bool, open_end: bool):
    """Repeated distances of a group of entries that share their core, and those that entries of other ranges may repeat.

    Windows at distance d can be equal only inside a run of entries whose common prefixes have min_len - d bytes. Such a run
    is settled here unless it touches an end at which the group goes on in the next range; then one entry of each distinct
    window is named in the second result.
    """
    n, length = len(group), shape.min_len
    dlo, dhi = [int(meta["dlo"][g[2]]) for g in group], [int(meta["dhi"][g[2]]) for g in group]
    good: list[set[int] | None] = [None if meta["multi"][g[2]] else set() for g in group]  # None: all
    for i in range(n - 1):
        after = min(group[i + 1][0], length)
        before = common_prefix(group[i][1][length:], group[i + 1][1][length:])
        for j in (i, i + 1):
            if good[j] is not None:
                good[j].update(range(max(dlo[j], length - after), min(dhi[j], before) + 1))
    whole = not (open_start or open_end)
    if n <= 2 and whole:
        return good, []
    if whole:
        distances = {d for j in range(n) if good[j] is not None for d in range(dlo[j], dhi[j] + 1) if d not in good[j]}
    else:
        distances = set(range(min(dlo), max(dhi) + 1))
    elsewhere = []
    for d in distances:
        place, names = 0, []
        for i in range(n):
            if i and group[i][0] < length - d:
                place += 1
            names.append((place, group[i][1][length : length + d]) if dlo[i] <= d <= dhi[i] else None)
        times, told = Counter(x for x in names if x is not None), set()
        for i, name in enumerate(names):
            if name is None:
                continue
            if times[name] > 1 and good[i] is not None:
                good[i].add(d)
            if (open_start and name[0] == 0 or open_end and name[0] == place) and name not in told:
                told.add(name)
                elsewhere.append((i, d))
    return good, elsewhere


def _merge(shape: Shape, spanning: set[bytes]):
    def spans_of(k1: int, k2: int, p: int, ds: list[int]) -> Iterator[tuple]:
        i = 0
        while i < len(ds):
            j = i
            while j + 1 < len(ds) and ds[j + 1] == ds[j] + 1:
                j += 1
            yield k1, k2, p - ds[j], p - ds[i] + shape.min_len, None
            i = j + 1

    def settle(group, meta, first: bool, last: bool) -> Iterator[tuple]:
        spans = group[0][1][: shape.core] in spanning
        good, elsewhere = _repeats(group, meta, shape, spans and first, spans and last)
        for j, (_, _, at) in enumerate(group):
            ds = list(range(int(meta["dlo"][at]), int(meta["dhi"][at]) + 1)) if good[j] is None else sorted(good[j])
            yield from spans_of(int(meta["k1"][at]), int(meta["k2"][at]), int(meta["pos"][at]), ds)
        length = shape.min_len
        for j, d in elsewhere:
            key, at = group[j][1], group[j][2]
            window = key[length : length + d][::-1] + key[: length - d]
            p = int(meta["pos"][at]) - d
            yield int(meta["k1"][at]), int(meta["k2"][at]), p, p + length, hashlib.blake2b(window, digest_size=16).digest()

    def merged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by_part: dict[int, list[dict]] = {}
        for batch in batches:
            for r in batch.to_pylist():
                by_part.setdefault(r["part"], []).append(r)
        out: list[tuple] = []
        names = [c.split()[0] for c in SPAN_SCHEMA.split(", ")]
        types = [pa.int64()] * 4 + [pa.binary()]

        def flush() -> pa.RecordBatch:
            batch = pa.RecordBatch.from_arrays([pa.array([o[i] for o in out], t) for i, t in enumerate(types)], names)
            out.clear()
            return batch

        for pieces in by_part.values():
            pieces.sort(key=lambda r: (r["run"], r["blk"]))
            meta = {m: np.concatenate([np.frombuffer(p[m], META_TYPES[m]) for p in pieces]) for m in META}
            runs, base, i = [], 0, 0
            while i < len(pieces):
                j = i
                while j < len(pieces) and pieces[j]["run"] == pieces[i]["run"]:
                    j += 1
                runs.append(_stream(pieces[i:j], base, shape.width))
                base += sum(p["n"] for p in pieces[i:j])
                i = j
            group: list[tuple[int, bytes, int]] = []
            first = True
            for entry in merge_runs(runs):
                if group and entry[0] < shape.core:
                    out.extend(settle(group, meta, first, False))
                    group, first = [], False
                group.append(entry)
                if len(out) > 20_000:
                    yield flush()
            if group:
                out.extend(settle(group, meta, first, True))
        if out:
            yield flush()

    return merged


def runs_sample(blocks: DataFrame, parts: int, entries: int) -> list[bytes]:
    """About SAMPLE_PER_PART keys for each range, of every SAMPLE_STEP-th entry, drawn by a threshold on a hash of their place.

    Each task sends only the keys that it draws, so the driver gets some 600 bytes SAMPLE_PER_PART times for each range.
    """
    share = min(1.0, SAMPLE_PER_PART * parts * SAMPLE_STEP / max(1, entries))
    each = blocks.select("run", "blk", F.posexplode("sample").alias("at", "sample"))
    drawn = each.where(F.pmod(F.xxhash64("run", "blk", "at"), F.lit(1 << 20)) < int(share * (1 << 20)))
    return [bytes(r["sample"]) for r in drawn.select("sample").collect()]


def _settled(shape: Shape):
    """Windows of entries that equal another one of their run, united for each text."""

    def spans(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for r in batch.to_pylist():
                m = {x: np.frombuffer(r[x], META_TYPES[x]).astype(np.int64).tolist() for x in META}
                by_text: dict[tuple[int, int], list[tuple[int, int]]] = {}
                for k1, k2, p, lo, hi in zip(m["k1"], m["k2"], m["pos"], m["dlo"], m["dhi"], strict=True):
                    by_text.setdefault((k1, k2), []).append((p - hi, p - lo + shape.min_len))
                out = [(*k, s, e) for k, own in by_text.items() for s, e in union_spans(own)]
                yield pa.RecordBatch.from_arrays([pa.array([o[i] for o in out], pa.int64()) for i in range(4)], ["k1", "k2", "start", "end"])

    return spans


def union_spans(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[list[int]] = []
    for s, e in sorted(spans):
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([s, e])
    return [(s, e) for s, e in out]


def _apply_spans(min_len: int, least_words: int, sure_len: int):
    def applied(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            size, gone, spans, kept, whole = [], [], [], [], []
            for text, marks in zip(_texts(batch, "text"), batch.column("spans").to_pylist(), strict=True):
                marks = [(m["start"], m["end"]) for m in marks or ()]
                if any(e < 0 for _, e in marks):
                    marks = [(0, len(text))] if len(text) >= min_len else []
                marks = [(s, e) for s, e in union_spans(marks) if e - s >= sure_len or len(text[s:e].decode("utf-8", "ignore").split()) >= least_words]
                size.append(len(text))
                gone.append(sum(e - s for s, e in marks))
                spans.append([{"start": s, "end": e} for s, e in marks])
                edges = [0, *(x for m in marks for x in m), len(text)]
                kept.append(b"".join(text[edges[i] : edges[i + 1]] for i in range(0, len(edges), 2)))
                whole.append(kept[-1].decode("utf-8", "ignore"))
            yield pa.RecordBatch.from_arrays(
                [batch.column("row"), pa.array(size, pa.int64()), pa.array(gone, pa.int64()), pa.array(spans, pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))), pa.array(kept, pa.binary()), pa.array(whole, pa.string())],
                ["row", "n_bytes", "n_removed", "spans", "kept", "kept_text"],
            )

    return applied


def remove_repeats(docs: DataFrame, min_len: int = 400, text: str = "text", least_words: int = 0, sure_len: int = 0) -> DataFrame:
    """Every byte of a text that lies in a ``min_len``-byte string which also starts anywhere else is removed.

    Returns one row per row of ``docs``: ``row`` (a struct of its own columns, whatever their names), ``n_bytes``,
    ``n_removed``, ``spans`` (maximal removed runs, in bytes of the UTF-8 text), ``kept`` (binary, the bytes left) and
    ``kept_text`` (the same as text, without the parts of characters that a span cuts).
    A null text counts as empty; texts shorter than ``min_len`` lose nothing; repeated rows are copies of each other and lose
    all; an empty table gives an empty result. A maximal run under ``sure_len`` bytes goes only if it has ``least_words`` words;
    parts of words at its ends count. Matches never cross texts. Other columns pass through, nulls included.
    """
    if min_len < 2:
        raise ValueError("min_len must be 2 at least")
    spark, shape = docs.sparkSession, Shape(min_len)
    scratch = Scratch(spark, "suffix")
    body: Column = F.coalesce(F.col(text), F.lit(""))
    others = [F.col(f"`{c}`") for c in docs.columns if c != text]
    digest = F.sha2(body, 256)
    own = F.xxhash64(*[F.to_json(F.struct(*others))] if others else [F.lit(0)])
    keyed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.encode(body, "UTF-8").alias("text"), digest.alias("digest"), own.alias("k1"))
    keyed = keyed.withColumn("k2", F.xxhash64("digest", "k1", F.lit(7)))

    copies = keyed.select("digest", "k1", "k2").groupBy("digest").agg(F.count("*").alias("n"), F.min(F.struct("k1", "k2")).alias("first"))
    copies = scratch.write(copies.select("digest", "n", "first.k1", "first.k2"), "copies")
    anchors = scratch.write(keyed.select("text", "k1", "k2").mapInArrow(tidied(_anchor_rows(shape)), "h long, k1 long, k2 long, pos long, dlo int, dhi int"), "anchors")
    # written, so that both sides of the join are plain exchanges and Spark can split a hot anchor
    frequent = scratch.write(anchors.groupBy("h").agg(F.count("*").alias("n")).where("n > 1").select("h"), "frequent")
    scratch.release()
    owners = copies.select("k1", "k2", (F.col("n") > 1).cast("int").alias("multi"))
    # a set: rows that are equal in all columns share k1 and k2, and their marks are the same
    marks = anchors.join(frequent, "h").groupBy("k1", "k2").agg(F.collect_set(F.struct("pos", "dlo", "dhi")).alias("marks"))
    # each phase ends in a written table, after which the shuffle files and tables of the one before can go
    marks = scratch.write(marks.join(owners, ["k1", "k2"]), "marks")
    scratch.drop("anchors")
    scratch.drop("frequent")
    scratch.release()
    entries = keyed.select("k1", "k2", "text").join(marks, ["k1", "k2"]).select("k1", "k2", "text", "marks", "multi")
    runs = scratch.write(entries.mapInArrow(tidied(_sorted_runs(shape)), RUN_SCHEMA), "runs")
    scratch.drop("marks")
    scratch.release()

    blocks = runs.where("blk >= 0")
    total = blocks.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()["n"]
    parts = min(MOST_PARTS, max(1, -(-total // PART_ENTRIES), min(partitions(spark), total // 256)))
    sample = runs_sample(blocks, parts, total) if parts > 1 else []
    splitters, spanning = choose_splitters(sample, parts, shape.core)
    piece_schema = "part int, run long, blk long, n long, shared binary, tails binary, " + ", ".join(f"{m} binary" for m in META)
    pieces = blocks.drop("sample").mapInArrow(tidied(_pieces(shape, splitters)), piece_schema)
    found = scratch.write(pieces.repartitionById(len(splitters) + 1, F.col("part")).mapInArrow(tidied(_merge(shape, spanning)), SPAN_SCHEMA), "found")
    scratch.release()
    spans = found.where("digest is null").select("k1", "k2", "start", "end")
    if spanning:
        again = found.where("digest is not null")
        twice = again.groupBy("digest").agg(F.count("*").alias("n")).where("n > 1").select("digest")
        spans = spans.unionByName(again.join(twice, "digest").select("k1", "k2", "start", "end"))
    settled = runs.where("blk = -1").mapInArrow(_settled(shape), "k1 long, k2 long, start long, end long")
    # a text with copies is repeated as a whole: the end -1 says so
    slim = keyed.select("digest", "k1", "k2").join(copies.where("n > 1").select("digest"), "digest")
    spans = spans.unionByName(settled).unionByName(slim.select("k1", "k2", F.lit(0).cast("long").alias("start"), F.lit(-1).cast("long").alias("end")))
    spans = scratch.write(spans.groupBy("k1", "k2").agg(F.collect_set(F.struct("start", "end")).alias("spans")), "spans")
    scratch.keep_only("spans")
    scratch.release()
    joined = keyed.select("row", "text", "k1", "k2").join(spans, ["k1", "k2"], "left").select("row", "text", "spans")
    schema = T.StructType([joined.schema["row"], T.StructField("n_bytes", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("spans", T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))), T.StructField("kept", T.BinaryType()), T.StructField("kept_text", T.StringType())])
    return joined.mapInArrow(tidied(_apply_spans(min_len, least_words, sure_len)), schema)
