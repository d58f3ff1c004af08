"""Exact top-k inner products by a vector-approximation file.

Equal vectors are one class with its smallest ids, so a crowd of copies is one entry. Two tables are written once: the exact
vectors, one row for each class, and the approximations, one row for each block of classes: a byte for every component (the cell
of 256 equal ones over the component's range in the block) and those ranges. A search never needs more of them than this:

1. a scan of the approximations gives for each query the k best lower bounds of all classes; the k-th is its threshold;
2. a second scan names the classes whose upper bound reaches the threshold of the whole table, not that of a block;
3. exact vectors are fetched by falling upper bound, first ``first_read`` of them for each query, and then only those
   whose upper bound still reaches the k-th exact score; after that the result is certain.

Queries go in blocks of bounded size, two scans of the approximations for each; exact vectors are fetched once for all.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, tidied

QUERY_BLOCK = 4096
ROW_BLOCK = 4096
CELLS = 256
SALTS = 64
CELL_FILE = "n int, dims int, keys binary, sole binary, low binary, width binary, cells binary"
#: Stands for "several ids" among the sole ids of classes.
MANY = np.iinfo(np.int64).min


def cells_of(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Cell numbers (one byte each), and the lower edge and width of the cells of each dimension."""
    low, high = x.min(axis=0), x.max(axis=0)
    width = np.maximum((high - low) / CELLS, 1e-9)
    return np.minimum((x - low) / width, CELLS - 1).astype(np.uint8), low.astype(np.float64), width.astype(np.float64)


def _approximate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = [c.split()[0] for c in CELL_FILE.split(", ")]
    keys: list[int] = []
    sole: list[int] = []
    vectors: list[list[int]] = []

    def block() -> pa.RecordBatch:
        x = np.zeros((len(keys), max(1, *map(len, vectors))))
        for i, v in enumerate(vectors):
            x[i, : len(v)] = v
        cells, low, width = cells_of(x)
        row = [[len(keys)], [x.shape[1]], *([a.tobytes()] for a in (np.array(keys, "<i8"), np.array(sole, "<i8"), low, width, cells))]
        keys.clear(), sole.clear(), vectors.clear()
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int32() if i < 2 else pa.binary()) for i, c in enumerate(row)], names)

    for batch in batches:
        for k, s, v in zip(*(batch.column(c).to_pylist() for c in ("key", "sole", "v")), strict=True):
            keys.append(k), sole.append(MANY if s is None else s), vectors.append(v)
            if len(keys) >= ROW_BLOCK:
                yield block()
    if keys:
        yield block()


def bounds(batches: Iterator[pa.RecordBatch], query_ids: np.ndarray, queries: np.ndarray) -> Iterator[tuple[slice, np.ndarray, np.ndarray, np.ndarray]]:
    """For each block and some queries: (queries, keys, middle of the score, half its width); own classes are at -inf."""
    for batch in batches:
        for r in batch.to_pylist():
            keys, sole = np.frombuffer(r["keys"], "<i8"), np.frombuffer(r["sole"], "<i8")
            low, width = np.frombuffer(r["low"]), np.frombuffer(r["width"])
            middle = (np.frombuffer(r["cells"], np.uint8).reshape(r["n"], r["dims"]) + 0.5) * width + low
            q = np.zeros((len(queries), r["dims"]))
            dims = min(r["dims"], queries.shape[1])
            q[:, :dims] = queries[:, :dims]
            # the last term is above any rounding of the products
            reach = np.abs(q) @ (width / 2) + 1e-9 * (1 + np.abs(q) @ (np.abs(low) + CELLS * width))
            for i in range(0, len(q), 256):
                part = slice(i, min(i + 256, len(q)))
                score = q[part] @ middle.T
                score[query_ids[part, None] == sole[None, :]] = -np.inf
                yield part, keys, score, reach[part]


def _lower_bounds(query_ids: np.ndarray, queries: np.ndarray, k: int):
    """The k largest lower bounds of each query in a task."""

    def scanned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best = np.full((len(queries), k), -np.inf)
        for part, _, score, reach in bounds(batches, query_ids, queries):
            both = np.concatenate([best[part], score - reach[:, None]], axis=1)
            best[part] = -np.partition(-both, k - 1, axis=1)[:, :k]
        at, place = np.nonzero(best > -np.inf)
        yield pa.RecordBatch.from_arrays([pa.array(query_ids[at]), pa.array(best[at, place])], ["query_id", "bound"])

    return scanned


def _reaching(query_ids: np.ndarray, queries: np.ndarray, floors: np.ndarray):
    """(query_id, key, upper) of the classes whose upper bound reaches the query's floor."""

    def scanned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, keys, score, reach in bounds(batches, query_ids, queries):
            upper = score + reach[:, None]
            at, place = np.nonzero((upper >= floors[part, None]) & (upper > -np.inf))
            yield pa.RecordBatch.from_arrays([pa.array(query_ids[part][at]), pa.array(keys[place]), pa.array(upper[at, place])], ["query_id", "key", "upper"])

    return scanned


def _best(rows: DataFrame, k: int, order: list[Column], salt: Column, name: str = "rank") -> DataFrame:
    """The first k rows of each query with their ranks, by partial rankings of salted parts."""
    rows = rows.withColumn("salt__", salt).withColumn(name, F.row_number().over(Window.partitionBy("query_id", "salt__").orderBy(*order))).where(F.col(name) <= k)
    return rows.withColumn(name, F.row_number().over(Window.partitionBy("query_id").orderBy(*order))).where(F.col(name) <= k).drop("salt__")


def _classes(rows: DataFrame, k: int) -> DataFrame:
    """(v, ids): the distinct vectors with the rows of their k + 1 smallest ids, at most k for each id."""
    each = rows.groupBy("v", "vec_id").agg(F.least(F.count("*"), F.lit(k)).cast("int").alias("n"))
    each = each.withColumn("salt", F.pmod(F.xxhash64("vec_id"), F.lit(SALTS)))
    for keys in (["v", "salt"], ["v"]):
        each = each.withColumn("rank", F.row_number().over(Window.partitionBy(*keys).orderBy("vec_id"))).where(F.col("rank") <= k + 1)
    return each.groupBy("v").agg(F.sort_array(F.collect_list(F.struct("vec_id", "n"))).alias("ids"))


def inner_product(a: Column, b: Column) -> Column:
    zero = F.lit(0).cast("long")
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.coalesce(x, zero) * F.coalesce(y, zero)), zero, lambda s, x: s + x)


def top_k(vectors: DataFrame, k: int = 5, every: int = 50, scale: int = 256, id_col: str = "vec_id", vector_col: str = "embedding", first_read: int = 4) -> DataFrame:
    """(query_id, rank, vec_id, score, n_read): the k best integer inner products of every query, ties to the smaller id.

    Components are floor(scale * x). Queries are the rows whose id is divisible by ``every``, candidates all rows with another
    id. ``n_read`` is the number of exact vectors read for the query; ``first_read`` times k are read at first. Rows with a null id or vector, or with null or non-finite components, take no part; empty vectors score 0; of two
    lengths the shorter vector is continued by zeros. Rows that repeat an id are candidates each, and one query. An empty
    table gives an empty result. Other columns are not read.
    """
    spark = vectors.sparkSession
    scratch = Scratch(spark, "va-file")
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))
    source = vectors.select(F.col(f"`{id_col}`").cast("long").alias("vec_id"), F.col(f"`{vector_col}`").cast("array<double>").alias("x"))
    rows = source.where(F.col("vec_id").isNotNull() & F.col("x").isNotNull() & F.forall("x", finite))
    rows = scratch.write(rows.select("vec_id", F.transform("x", lambda c: F.floor(c * scale).cast("long")).alias("v")), "rows")
    # written, so that a key stays what it is
    exact = scratch.write(_classes(rows, k).select(F.monotonically_increasing_id().alias("key"), "v", "ids"), "exact")
    sole = F.when(F.size("ids") == 1, F.get("ids", F.lit(0))["vec_id"])
    file = scratch.write(exact.select("key", sole.alias("sole"), "v").mapInArrow(tidied(_approximate), CELL_FILE), "cells")
    queries = rows.where(F.pmod("vec_id", F.lit(every)) == 0).groupBy("vec_id").agg(F.min("v").alias("q"))
    queries = scratch.write(queries.select(F.col("vec_id").alias("query_id"), "q", F.xxhash64("vec_id").alias("draw")), "queries")

    near, part_salt = None, F.pmod(F.spark_partition_id(), F.lit(SALTS))
    blocks = -(-queries.count() // QUERY_BLOCK)
    for b in range(blocks):
        # blocks are drawn by a hash of the id, so their sizes differ little from QUERY_BLOCK
        part = sorted(queries.where(F.pmod("draw", F.lit(blocks)) == b).select("query_id", "q").collect(), key=lambda r: r["query_id"])
        if not part:
            continue
        query_ids = np.array([r["query_id"] for r in part], np.int64)
        matrix = np.zeros((len(part), max(1, *(len(r["q"]) for r in part))))
        for i, r in enumerate(part):
            matrix[i, : len(r["q"])] = r["q"]
        lower = file.mapInArrow(tidied(_lower_bounds(query_ids, matrix, k)), "query_id bigint, bound double")
        lower = _best(lower, k, [F.col("bound").desc()], part_salt)
        # one number for each query of the block; with fewer than k classes there is no floor
        floors = {r["query_id"]: r["floor"] for r in lower.where(F.col("rank") == k).select("query_id", F.col("bound").alias("floor")).collect()}
        floor = np.array([floors.get(i, -np.inf) for i in query_ids.tolist()])
        own = scratch.write(file.mapInArrow(tidied(_reaching(query_ids, matrix, floor)), "query_id bigint, key bigint, upper double"), f"near-{b}")
        near = own if near is None else near.unionByName(own)
    if near is None:
        none = spark.range(0).select(F.col("id").alias("query_id"), F.col("id").cast("int").alias("rank"), F.col("id").alias("vec_id"), F.col("id").alias("score"), F.col("id").alias("n_read"))
        return none

    asked = queries.select("query_id", "q")

    def read(names: DataFrame) -> DataFrame:
        """Scores of the rows of the classes named, and how many classes each query has read."""
        found = names.select("query_id", "key").join(exact, "key").join(asked, "query_id")
        found = found.select("query_id", "key", inner_product(F.col("v"), F.col("q")).alias("score"), F.explode(F.filter("ids", lambda i: i["vec_id"] != F.col("query_id"))).alias("i"))
        return found.select("query_id", "key", "score", F.col("i.vec_id").alias("vec_id"), F.explode(F.array_repeat(F.lit(0), F.col("i.n"))).alias("copy")).drop("copy")

    order, key_salt = [F.col("score").desc(), F.col("vec_id")], F.pmod(F.xxhash64("key"), F.lit(SALTS))
    first = scratch.write(_best(near, first_read * k, [F.col("upper").desc(), F.col("key")], key_salt), "first")
    found = scratch.write(read(first), "found")
    least = _best(found, k, order, key_salt).where(F.col("rank") == k).select("query_id", F.col("score").alias("least"))
    rest = near.join(first.select("query_id", "key"), ["query_id", "key"], "left_anti").join(least, "query_id", "left")
    rest = scratch.write(rest.where(F.col("least").isNull() | (F.col("upper") >= F.col("least"))).select("query_id", "key"), "rest")
    found = found.unionByName(read(rest))
    count = first.select("query_id").unionByName(rest.select("query_id")).groupBy("query_id").agg(F.count("*").alias("n_read"))
    out = _best(found, k, order, key_salt).join(count, "query_id")
    return out.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score", "n_read")
