"""Document quality by random-indexing word vectors and a small calibrated network.

Every token has a sparse ternary index vector; its word vector is the sum of the index vectors of its neighbours over the
whole corpus, gathered in one pass in tables of fixed size (tokens share ``buckets`` rows by hash). A document is the mean of its
tokens' word vectors, with the shares of a few surface classes of tokens. A two-layer numpy network is fitted on a bounded
sample of labelled documents, and its probabilities are calibrated by a temperature on a part of it kept aside.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import bound_batches, tidied

TOKEN = re.compile(r"[^\W_]+|(?:[^\w\s]|_)+")
TOKENS_PER_STEP = 1 << 18
CACHE = 1 << 17
CLASSES = ("lower", "title", "upper", "mixed", "number", "mark", "marks", "caseless")
CHUNKS = 64


@dataclass(frozen=True)
class QualityShape:
    buckets: int = 1 << 14
    dims: int = 48
    ones: int = 4
    hidden: int = 16
    epochs: int = 300
    max_train: int = 6_000
    seed: int = 11

    @property
    def features(self) -> int:
        return self.dims + len(CLASSES) + 3


def surface_class(token: str) -> int:
    if not token[0].isalnum():
        return 5 if len(token) == 1 else 6
    if token.isdigit():
        return 4
    if token.islower():
        return 0
    if token.isupper():
        return 2 if len(token) > 1 else 1
    if token[0].isupper() and token[1:].islower():
        return 1
    return 3 if any(c.isupper() for c in token) else 7


class _Tokens(dict):
    """Bucket and surface class of each token, kept for a bounded number of tokens."""

    def __init__(self, buckets: int):
        super().__init__()
        self.buckets = buckets

    def __missing__(self, token: str) -> int:
        if len(self) >= CACHE:
            self.clear()
        v = self[token] = xxhash.xxh3_64_intdigest(token.encode("utf-8", "surrogatepass")) % self.buckets | surface_class(token) << 32
        return v


def index_vectors(shape: QualityShape) -> tuple[np.ndarray, np.ndarray]:
    """Places and signs of the non-zero components of each bucket's index vector."""
    rng = np.random.default_rng(shape.seed)
    places = np.argsort(rng.random((shape.buckets, shape.dims)), axis=1)[:, : shape.ones].astype(np.int64)
    signs = np.where(np.arange(shape.ones) % 2 == 0, 1.0, -1.0)
    return places, np.broadcast_to(signs, places.shape)


def _steps(batches: Iterator[pa.RecordBatch], cache: dict, extra: list[str]) -> Iterator[tuple[list, np.ndarray, np.ndarray]]:
    """Columns of some rows, their tokens' codes joined, and the number of tokens of each."""
    rows: list[list] = [[] for _ in extra]
    codes: list[np.ndarray] = []
    sizes: list[int] = []
    total = 0
    for batch in batches:
        columns = [batch.column(c).to_pylist() for c in extra]
        for i, text in enumerate(batch.column("text").to_pylist()):
            found = TOKEN.findall(text or "")
            codes.append(np.fromiter(map(cache.__getitem__, found), np.int64, len(found)))
            sizes.append(len(found))
            total += len(found)
            for own, column in zip(rows, columns, strict=True):
                own.append(column[i])
            if total >= TOKENS_PER_STEP or len(sizes) >= 8192:
                yield rows, np.concatenate(codes), np.array(sizes)
                rows, codes, sizes, total = [[] for _ in extra], [], [], 0
    if sizes:
        yield rows, np.concatenate(codes), np.array(sizes)


def _contexts(shape: QualityShape):
    def gathered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache, (places, signs) = _Tokens(shape.buckets), index_vectors(shape)
        table = np.zeros(shape.buckets * shape.dims)
        for _, codes, sizes in _steps(batches, cache, []):
            ids = codes & 0xFFFFFFFF
            inner = np.ones(max(0, len(ids) - 1), bool)
            ends = np.cumsum(sizes)[:-1]
            inner[ends[(ends > 0) & (ends < len(ids))] - 1] = False
            left, right = ids[:-1][inner], ids[1:][inner]
            for a, b in ((left, right), (right, left)):
                for k in range(shape.ones):
                    table += np.bincount(a * shape.dims + places[b, k], signs[b, k], len(table))
        chunks = table.astype(np.int32).reshape(CHUNKS, -1)
        some = [i for i in range(CHUNKS) if chunks[i].any()]
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array([zlib.compress(chunks[i].tobytes(), 1) for i in some], pa.binary())], ["chunk", "part"])

    return gathered


def _sum_parts(table: pa.Table) -> pa.Table:
    total = None
    for part in table.column("part"):
        own = np.frombuffer(zlib.decompress(part.as_py()), np.int32).astype(np.float64)
        total = own if total is None else total + own
    return pa.table({"chunk": table.column("chunk").slice(0, 1), "total": pa.array([total.tobytes()], pa.binary())})


def word_vectors(docs: DataFrame, shape: QualityShape, text_col: str = "text") -> np.ndarray:
    """Unit word vectors of all buckets, from all documents; zero for buckets without a neighbour."""
    bound_batches(docs.sparkSession)
    parts = docs.select(F.col(f"`{text_col}`").alias("text")).mapInArrow(tidied(_contexts(shape)), "chunk int, part binary")
    # CHUNKS rows of a fixed size, whatever the input
    sums = parts.groupBy("chunk").applyInArrow(_sum_parts, "chunk int, total binary").collect()
    table = np.zeros((CHUNKS, shape.buckets * shape.dims // CHUNKS))
    for r in sums:
        table[r["chunk"]] = np.frombuffer(r["total"])
    table = table.reshape(shape.buckets, shape.dims)
    norm = np.linalg.norm(table, axis=1, keepdims=True)
    return np.divide(table, norm, out=np.zeros_like(table), where=norm > 0).astype(np.float32)


def pooled(codes: np.ndarray, sizes: np.ndarray, vectors: np.ndarray) -> np.ndarray:
    """Features of each document; those of an empty one are zero."""
    n = len(sizes)
    ids, classes = codes & 0xFFFFFFFF, codes >> 32
    out = np.zeros((n, vectors.shape[1] + len(CLASSES) + 3), np.float32)
    full = np.flatnonzero(sizes)
    if not len(full):
        return out
    starts = np.r_[0, np.cumsum(sizes[full])[:-1]]
    count = sizes[full][:, None]
    d = vectors.shape[1]
    out[full, :d] = np.add.reduceat(vectors[ids], starts, axis=0) / count
    owner = np.repeat(np.arange(len(full)), sizes[full])
    shares = np.bincount(owner * len(CLASSES) + classes, minlength=len(full) * len(CLASSES)).reshape(len(full), -1)
    out[full, d : d + len(CLASSES)] = shares / count
    same = np.r_[False, ids[1:] == ids[:-1]]
    same[starts] = False
    out[full, -3] = np.add.reduceat(same.astype(np.float32), starts) / count[:, 0]
    marks = (classes >= 5) & (np.r_[ids[1:] == ids[:-1], False] == 0)
    out[full, -2] = np.add.reduceat(marks.astype(np.float32), starts) / count[:, 0]
    out[full, -1] = np.log1p(count[:, 0]) / 10
    return out


@dataclass
class Network:
    """Two layers over standardised features; a temperature divides the logit."""

    mean: np.ndarray
    scale: np.ndarray
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: float
    temperature: float = 1.0

    def logits(self, x: np.ndarray) -> np.ndarray:
        return np.tanh(((x - self.mean) / self.scale) @ self.w1 + self.b1) @ self.w2 + self.b2

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.temperature, -30, 30)))


def fit_network(x: np.ndarray, y: np.ndarray, shape: QualityShape) -> Network:
    """Full-batch Adam on four fifths of the rows; the temperature minimises the log loss on the rest."""
    rng = np.random.default_rng(shape.seed)
    order = rng.permutation(len(y))
    aside, own = order[: len(y) // 5], order[len(y) // 5 :]
    mean, scale = x[own].mean(axis=0), x[own].std(axis=0) + 1e-3
    z, t = (x[own] - mean) / scale, y[own].astype(np.float64)
    p = [rng.normal(0, 1 / np.sqrt(x.shape[1]), (x.shape[1], shape.hidden)), np.zeros(shape.hidden), rng.normal(0, 0.3, shape.hidden), np.zeros(1)]
    m, v = [np.zeros_like(a) for a in p], [np.zeros_like(a) for a in p]
    for step in range(1, shape.epochs + 1):
        h = np.tanh(z @ p[0] + p[1])
        e = (1 / (1 + np.exp(-np.clip(h @ p[2] + p[3], -30, 30))) - t) / len(t)
        back = np.outer(e, p[2]) * (1 - h * h)
        grads = [z.T @ back + 1e-4 * p[0], back.sum(axis=0), h.T @ e + 1e-4 * p[2], np.array([e.sum()])]
        for i, g in enumerate(grads):
            m[i] = 0.9 * m[i] + 0.1 * g
            v[i] = 0.999 * v[i] + 0.001 * g * g
            p[i] = p[i] - 0.03 * (m[i] / (1 - 0.9**step)) / (np.sqrt(v[i] / (1 - 0.999**step)) + 1e-8)
    net = Network(mean, scale, p[0], p[1], p[2], float(p[3][0]))
    if len(aside):
        logits, known = net.logits(x[aside]), y[aside]

        def loss(temperature: float) -> float:
            q = np.clip(1 / (1 + np.exp(-np.clip(logits / temperature, -30, 30))), 1e-9, 1 - 1e-9)
            return float(-(known * np.log(q) + (1 - known) * np.log(1 - q)).mean())

        net.temperature = min((0.25 * 1.1**k for k in range(40)), key=loss)
    return net


@dataclass
class QualityModel:
    shape: QualityShape
    vectors: np.ndarray
    network: Network | None
    prior: float = 0.5

    def score(self, docs: DataFrame, text_col: str = "text") -> DataFrame:
        """(row, score): ``row`` is a struct of the columns of ``docs``; the score is the probability of label 1."""
        shape, network, prior = self.shape, self.network, self.prior
        bound_batches(docs.sparkSession)
        shared = docs.sparkSession.sparkContext.broadcast(self.vectors)  # of a fixed size

        def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            cache, vectors = _Tokens(shape.buckets), shared.value
            for batch in batches:
                for start in range(0, len(batch), 2048):
                    part = batch.slice(start, 2048)
                    out = [network.probability(pooled(codes, sizes, vectors)) if network else np.full(len(sizes), prior) for _, codes, sizes in _steps(iter([part]), cache, [])]
                    yield pa.RecordBatch.from_arrays([part.column("row"), pa.array(np.concatenate(out) if out else np.empty(0), pa.float64())], ["row", "score"])

        columns = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")
        rows = docs.select(columns, F.col(f"`{text_col}`").alias("text"))
        return rows.mapInArrow(tidied(scored), T.StructType([rows.schema["row"], T.StructField("score", T.DoubleType())]))


def held_out(id_col: Column) -> Column:
    """Rows whose label is never learnt from; a null id counts as the empty text."""
    return F.crc32(F.coalesce(id_col.cast("string"), F.lit("")).cast("binary")) % 3 == 1


def fit(docs: DataFrame, labels: DataFrame, shape: QualityShape = QualityShape(), id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> QualityModel:
    """Word vectors from all documents; the network from at most ``max_train`` labelled rows that are not held out.

    Null labels and ids and labels other than 0 and 1 are passed over. Of documents that share an id the one with the smallest
    features is learnt from; an id with both labels counts as 1. With fewer than ten rows or a single class there is no
    network and every score is the share of label 1 (0.5 without labels).
    """
    vectors = word_vectors(docs, shape, text_col)
    usable = labels.select(F.col(f"`{id_col}`").alias("id"), F.col(f"`{label_col}`").alias("label")).where(F.col("id").isNotNull() & F.col("label").isin(0, 1) & ~held_out(F.col("id")))
    usable = usable.groupBy("id").agg(F.max("label").alias("label")).orderBy(F.xxhash64("id"), "id").limit(shape.max_train)
    drawn = docs.select(F.col(f"`{id_col}`").alias("id"), F.col(f"`{text_col}`").alias("text")).join(F.broadcast(usable), "id")
    shared = docs.sparkSession.sparkContext.broadcast(vectors)

    def featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = _Tokens(shape.buckets)
        for rows, codes, sizes in _steps(batches, cache, ["id", "label"]):
            x = pooled(codes, sizes, shared.value)
            yield pa.RecordBatch.from_arrays([pa.array(rows[0], pa.int64()), pa.array(rows[1], pa.int32()), pa.array([r.tobytes() for r in x], pa.binary())], ["id", "label", "x"])

    found = drawn.select(F.col("id").cast("long").alias("id"), F.col("label").cast("int").alias("label"), "text").mapInArrow(featured, "id bigint, label int, x binary")
    # one row for each drawn label, so never more than max_train
    rows = sorted(found.groupBy("id", "label").agg(F.min("x").alias("x")).collect(), key=lambda r: (r["id"], r["x"]))
    y = np.array([r["label"] for r in rows], np.int64)
    if len(y) < 10 or len(set(y.tolist())) < 2:
        return QualityModel(shape, vectors, None, float(y.mean()) if len(y) else 0.5)
    x = np.stack([np.frombuffer(r["x"], np.float32) for r in rows]).astype(np.float64)
    return QualityModel(shape, vectors, fit_network(x, y, shape), float(y.mean()))
