"""Near-duplicate documents through a chosen-path set similarity join.

The set of a document holds its distinct word shingles. Documents with equal sets form a class with one representative; all
links between texts of a class are certain. Representatives go down ``trees`` independent trees: at each level a document
follows the smallest of its shingles under the hash order of that tree and level. Only nodes of more than ``node_size``
members branch again, to ``depth`` levels at most. Two sets of similarity s share the path of a level with probability s, so a
pair of similarity s that separates only in nodes of level l meets in some tree with probability 1 - (1 - s^l)^trees.

A node that is still too large below the last level (thousands of near copies of one text) is dealt at random, anew in each
tree, into parts of ``node_size`` that share the smallest member. Small nodes are compared exhaustively by byte sketches with
a margin below the threshold of 4.75 standard deviations. Of the candidates of a member, that with the smallest key is
confirmed first, on full sets. Candidates in different components after that are confirmed in a second round, as pairs or,
where a node has many, on the sets of the node's members. In a third round the members of too large nodes outside the largest
component of their node meet all members of it, in blocks. So pairs inside a component are never enumerated, no link between
components that meets in a node is lost, and every link used was confirmed.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import connected_components
from .common import Scratch, partitions, tidied

SKETCH = 64
WORD_CACHE = 1 << 17


@dataclass(frozen=True)
class JoinShape:
    words: int = 5
    percent: int = 80
    trees: int = 16
    depth: int = 4
    node_size: int = 256

    @property
    def least_matches(self) -> int:
        """Equal bytes of two sketches from which a pair is a candidate."""
        s = self.percent / 100
        p = s + (1 - s) / 256
        return max(1, math.floor(SKETCH * p - 4.75 * math.sqrt(SKETCH * p * (1 - p))))


class _Words(dict):
    """Hash of each word, kept for a bounded number of words."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= WORD_CACHE:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


def split_words(text: str | bytes | None) -> list[bytes]:
    """A-Z lowered; words are runs of bytes other than space and 0x09 to 0x0D, which is how bytes.split() divides."""
    raw = b"" if text is None else text.encode("utf-8", "surrogatepass") if isinstance(text, str) else text
    return raw.lower().split()


def shingle_hashes(words: list[bytes], n: int, cache: dict) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the n-word shingles; of the whole sequence if it has fewer words."""
    if not words:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(cache.__getitem__, words), np.uint64, len(words))
    m = min(n, len(h))
    out = np.full(len(h) - m + 1, m, np.uint64)
    for i in range(m):
        out *= np.uint64(0x9E3779B97F4A7C15)
        out += h[i : len(h) - m + 1 + i]
        out ^= out >> np.uint64(32)
    out *= np.uint64(0xBF58476D1CE4E5B9)
    out ^= out >> np.uint64(31)
    return np.unique(out)


def shingle_set(text: str | None, n: int) -> set[tuple[bytes, ...]]:
    words = split_words(text)
    if len(words) <= n:
        return {tuple(words)} if words else set()
    return set(zip(*(words[i:] for i in range(n)), strict=False))


def _multipliers(n: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20_240_229)
    return rng.integers(1, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 1 << 63, n, dtype=np.uint64)


def minhashes(hashes: np.ndarray, mul: np.ndarray, add: np.ndarray) -> np.ndarray:
    low = np.full(len(mul), np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(hashes), 512):
        x = hashes[None, i : i + 512] * mul[:, None]
        x += add[:, None]
        np.minimum(low, x.min(axis=1), out=low)
    return low


def _signatures(shape: JoinShape):
    def signed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = _Words()
        count = max(SKETCH, shape.trees * shape.depth)
        mul, add = _multipliers(count)
        for batch in batches:
            n, key, sketch, tokens = [], [], [], []
            for text in batch.column("text").to_pylist():
                hashes = shingle_hashes(split_words(text), shape.words, cache)
                n.append(len(hashes))
                if not len(hashes):
                    key.append(None), sketch.append(None), tokens.append(None)
                    continue
                low = minhashes(hashes, mul, add)
                key.append(hashlib.blake2b(hashes.tobytes(), digest_size=16).digest())
                sketch.append((low[:SKETCH] >> np.uint64(37)).astype(np.uint8).tobytes())
                tokens.append((low[: shape.trees * shape.depth] >> np.uint64(16)).astype(np.uint32).tobytes())
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in batch.schema.names if c != "text"), pa.array(n, pa.int64()), pa.array(key, pa.binary()), pa.array(sketch, pa.binary()), pa.array(tokens, pa.binary())], [*(c for c in batch.schema.names if c != "text"), "n_shingles", "key", "sketch", "tokens"])

    return signed


def _nodes(batches: Iterator[pa.RecordBatch], columns: list[str]) -> Iterator[list[tuple]]:
    """Rows of each node, from partitions sorted by it."""
    rows: list[tuple] = []
    for batch in batches:
        for r in zip(*(batch.column(c).to_pylist() for c in columns), strict=True):
            if rows and rows[0][0] != r[0]:
                yield rows
                rows = []
            rows.append(r)
    if rows:
        yield rows


def _similar(rows: list[tuple], least: int) -> np.ndarray:
    s = np.frombuffer(b"".join(r[2] for r in rows), np.uint8).reshape(len(rows), SKETCH)
    out = np.empty((len(s), len(s)), bool)
    for i in range(0, len(s), 64):
        out[i : i + 64] = (s[i : i + 64, None, :] == s[None, :, :]).sum(axis=2) >= least
    np.fill_diagonal(out, False)
    return out


def _first_candidates(least: int):
    """For each member its similar member with the smallest key. A row without ends marks a node with further candidates; one
    without the second end names a further member with a candidate, whose text may be needed."""

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b, node = [], [], []
        for rows in _nodes(batches, ["node", "key", "sketch"]):
            if len(rows) < 2:
                continue
            if len(rows) == 2:
                x, y = np.frombuffer(rows[0][2], np.uint8), np.frombuffer(rows[1][2], np.uint8)
                if (x == y).sum() >= least and rows[0][1] != rows[1][1]:
                    a.append(max(rows[0][1], rows[1][1])), b.append(min(rows[0][1], rows[1][1])), node.append(None)
                continue
            rows = sorted({r[1]: r for r in rows}.values(), key=lambda r: r[1])
            similar = _similar(rows, least)
            told, named = 0, set()
            for i in range(1, len(rows)):
                j = int(similar[i].argmax())
                if similar[i, j] and j < i:
                    told += 1
                    named |= {i, j}
                    a.append(rows[i][1]), b.append(rows[j][1]), node.append(None)
            if similar.sum() > 2 * told:
                a.append(None), b.append(None), node.append(rows[0][0])
                for i in np.flatnonzero(similar.any(axis=1)).tolist():
                    if i not in named:
                        a.append(rows[i][1]), b.append(None), node.append(None)
            if len(a) > 20_000:
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary()), pa.array(node, pa.int64())], ["a", "b", "node"])
                a, b, node = [], [], []
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary()), pa.array(node, pa.int64())], ["a", "b", "node"])

    return first


def _cross_candidates(least: int):
    """Candidates in different components: as pairs, or as members of the node where these are fewer."""

    def cross(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b, node = [], [], []
        for rows in _nodes(batches, ["node", "key", "sketch", "root"]):
            rows = sorted({r[1]: r for r in rows}.values(), key=lambda r: r[1])
            names = {r: i for i, r in enumerate({r[3] for r in rows})}
            if len(names) < 2:
                continue
            comp = np.array([names[r[3]] for r in rows])
            similar = _similar(rows, least) & (comp[:, None] != comp[None, :])
            left, right = np.nonzero(np.tril(similar))
            members = np.flatnonzero(similar.any(axis=1))
            if len(left) <= 2 * len(members):
                for i, j in zip(left.tolist(), right.tolist(), strict=True):
                    a.append(rows[i][1]), b.append(rows[j][1]), node.append(None)
            else:
                for i in members.tolist():
                    a.append(rows[i][1]), b.append(None), node.append(rows[i][0])
            if len(a) > 20_000:
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary()), pa.array(node, pa.int64())], ["a", "b", "node"])
                a, b, node = [], [], []
        yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary()), pa.array(node, pa.int64())], ["a", "b", "node"])

    return cross


def _confirm_pairs(shape: JoinShape):
    def confirmed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, own = None, set()
        for batch in batches:
            a, b = [], []
            for x, y, s, t in zip(*(batch.column(c).to_pylist() for c in ("a", "b", "a_text", "b_text")), strict=True):
                if y != last:
                    last, own = y, shingle_set(t, shape.words)
                other = shingle_set(s, shape.words)
                both = len(own & other)
                if 100 * both >= shape.percent * (len(own) + len(other) - both):
                    a.append(x), b.append(y)
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary())], ["a", "b"])

    return confirmed


def _confirm_nodes(shape: JoinShape):
    """Links between different components among the members of a node, on full sets; one for each pair of components."""

    def confirmed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = _Words()
        for rows in _nodes(batches, ["node", "key", "root", "text"]):
            rows = list({r[1]: r for r in rows}.values())
            sets = [shingle_hashes(split_words(r[3]), shape.words, cache) for r in rows]
            size = np.array([len(s) for s in sets], np.int64)
            where, names = np.unique(np.concatenate(sets), return_inverse=True)
            both = np.zeros((len(rows), len(rows)), np.int64)
            owner = np.repeat(np.arange(len(rows)), size)
            for i in range(0, len(where), 4096):
                own = (names >= i) & (names < i + 4096)
                m = np.zeros((len(rows), min(4096, len(where) - i)), np.float32)
                m[owner[own], names[own] - i] = 1
                both += (m @ m.T).astype(np.int64)
            roots = {r: i for i, r in enumerate({r[2] for r in rows})}
            comp = np.array([roots[r[2]] for r in rows])
            linked = (100 * both >= shape.percent * (size[:, None] + size[None, :] - both)) & (comp[:, None] > comp[None, :])
            told: set[tuple[int, int]] = set()
            a, b = [], []
            for i, j in zip(*(x.tolist() for x in np.nonzero(linked)), strict=True):
                if (comp[i], comp[j]) not in told:
                    told.add((comp[i], comp[j]))
                    a.append(rows[i][1]), b.append(rows[j][1])
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.binary()), pa.array(b, pa.binary())], ["a", "b"])

    return confirmed


def _descend(classes: DataFrame, shape: JoinShape, scratch: Scratch) -> tuple[DataFrame, DataFrame]:
    """(node, key) of all nodes with two members at least, and (path, key) of the nodes too large below the last level."""
    width = 4 * shape.depth
    rows = classes.select("key", F.explode(F.sequence(F.lit(0), F.lit(shape.trees - 1))).alias("tree"), "tokens")
    rows = rows.select("key", "tree", F.expr(f"substring(tokens, tree * {width} + 1, {width})").alias("tokens"))
    rows = rows.withColumn("path", F.xxhash64("tree", F.expr("substring(tokens, 1, 4)")))
    leaves = []
    for level in range(1, shape.depth + 1):
        sizes = rows.groupBy("path").agg(F.count("*").alias("size"), F.min("key").alias("least")).where("size > 1")
        sizes = scratch.write(sizes, f"sizes-{level}")
        sized = scratch.write(rows.join(sizes.select("path", "size"), "path"), f"level-{level}")
        leaves.append(sized.where(F.col("size") <= shape.node_size).select(F.col("path").alias("node"), "key"))
        large = sized.where(F.col("size") > shape.node_size)
        if level < shape.depth:
            rows = large.drop("size").withColumn("path", F.xxhash64("path", F.expr(f"substring(tokens, {4 * level + 1}, 4)")))
    parts = F.ceil(F.col("size") / shape.node_size)
    leaves.append(large.select(F.xxhash64("path", F.pmod(F.xxhash64("key", "path"), parts)).alias("node"), "key"))
    shared = sizes.where(F.col("size") > shape.node_size).select("path", "least", F.explode(F.sequence(F.lit(0).cast("long"), parts - 1)).alias("part"))
    leaves.append(shared.select(F.xxhash64("path", "part").alias("node"), F.col("least").alias("key")))
    nodes = leaves[0]
    for more in leaves[1:]:
        nodes = nodes.unionByName(more)
    return nodes, large.select("path", "key")


def _outsiders(large: DataFrame, roots: DataFrame, shape: JoinShape, scratch: Scratch) -> DataFrame:
    """(node, key): in each large node the members outside its largest component, in blocks, with all its members, in parts."""
    members = large.join(roots, "key", "left").select("path", "key", F.coalesce("root", "key").alias("root"))
    members = scratch.write(members, "large-members")
    counts = members.groupBy("path", "root").agg(F.count("*").alias("n"))
    counts = counts.groupBy("path").agg(F.sum("n").alias("size"), F.max(F.struct("n", "root")).alias("main"))
    counts = counts.select("path", "main.root", F.ceil(F.col("size") / shape.node_size).alias("parts"), F.ceil((F.col("size") - F.col("main.n")) / shape.node_size).alias("blocks"))
    counts = scratch.write(counts.where("blocks > 0").withColumnRenamed("root", "main"), "large-counts")
    dealt = members.join(counts, "path").withColumn("draw", F.xxhash64("key", "path"))
    block, part = F.pmod(F.col("draw"), F.col("blocks")), F.pmod(F.col("draw"), F.col("parts"))
    upto = lambda c: F.sequence(F.lit(0).cast("long"), F.col(c) - 1)
    outside = dealt.where("root <> main").select("path", "key", block.alias("block"), F.explode(upto("parts")).alias("part"))
    inside = dealt.select("path", "key", F.explode(upto("blocks")).alias("block"), part.alias("part"))
    return outside.unionByName(inside).select(F.xxhash64("path", "block", "part").alias("node"), "key")


def near_duplicates(docs: DataFrame, shape: JoinShape = JoinShape(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``docs``: id, ``n_shingles``, ``component_id`` (smallest id reachable by links) and ``kept``.

    Documents are linked when 100 * |intersection| >= percent * |union| of their shingle sets. Null and wordless texts have
    the empty set, are linked with nothing and kept. A null id gets the component of its links, null if these have no id, and
    is kept only if that is null. Rows that repeat an id share its component; each of them is kept if the id is the
    component's. An empty table gives an empty result. Other columns are not read.
    """
    scratch = Scratch(docs.sparkSession, "chosen-path")
    count = partitions(docs.sparkSession)
    source = docs.select(F.col(f"`{id_col}`").alias("id"), F.col(f"`{text_col}`").alias("text"))
    # two hashes name a row's id and text; rows that repeat both are one to the join that fetches texts
    source = source.withColumn("body", F.xxhash64("id", "text")).withColumn("again", F.xxhash64(F.lit(1), "text", "id"))
    id_type = source.schema["id"].dataType.simpleString()
    signed = source.select("id", "body", "again", "text").mapInArrow(tidied(_signatures(shape)), f"id {id_type}, body bigint, again bigint, n_shingles bigint, key binary, sketch binary, tokens binary")
    signed = scratch.write(signed, "signed")
    classes = signed.where("key is not null").groupBy("key").agg(F.min(F.struct("id", "body", "again")).alias("one"), F.first("sketch").alias("sketch"), F.first("tokens").alias("tokens"))
    classes = scratch.write(classes.select("key", "one.body", "one.again", "sketch", "tokens"), "classes")
    nodes, large = _descend(classes, shape, scratch)
    sketches = classes.select("key", "sketch")

    by_node = nodes.join(sketches, "key").repartition(count, "node").sortWithinPartitions("node")
    first = scratch.write(by_node.select("node", "key", "sketch").mapInArrow(tidied(_first_candidates(shape.least_matches)), "a binary, b binary, node bigint"), "first")

    def confirm(pairs: DataFrame, texts: DataFrame) -> DataFrame:
        left = pairs.join(texts.select(F.col("key").alias("a"), F.col("text").alias("a_text")).hint("merge"), "a")
        both = left.join(texts.select(F.col("key").alias("b"), F.col("text").alias("b_text")).hint("merge"), "b")
        return both.select("a", "b", "a_text", "b_text").mapInArrow(tidied(_confirm_pairs(shape)), "a binary, b binary")

    pairs = scratch.write(first.where("b is not null").select("a", "b").distinct(), "pairs")
    # the only fetch of texts: later rounds meet members of these nodes or of the large ones. It is a merge join at every size,
    # as its keys are too many to broadcast in all but small inputs
    ends = first.where("a is not null").select(F.explode(F.array("a", "b")).alias("key")).where("key is not null").unionByName(large.select("key"))
    wanted = scratch.write(ends.distinct().join(classes.select("key", "body", "again"), "key"), "wanted")
    once = source.groupBy("body", "again").agg(F.first("text").alias("text"))
    texts = scratch.write(once.join(wanted.hint("merge"), ["body", "again"]).select("key", "text"), "texts")
    links = scratch.write(confirm(pairs, texts), "links")
    roots = connected_components(links, scratch, "first-roots").withColumnRenamed("node", "key")

    def across(nodes: DataFrame, roots: DataFrame, tested: DataFrame, name: str) -> tuple[DataFrame, DataFrame]:
        """Roots after all links between components that meet in ``nodes``, and the pairs tested for them."""
        rest = nodes.join(sketches, "key").join(roots, "key", "left").select("node", "key", "sketch", F.coalesce("root", "key").alias("root"))
        rest = rest.repartition(count, "node").sortWithinPartitions("node")
        cross = scratch.write(rest.mapInArrow(tidied(_cross_candidates(shape.least_matches)), "a binary, b binary, node bigint"), f"{name}-cross")
        pairs = cross.where("node is null").select("a", "b").distinct().join(tested, ["a", "b"], "left_anti")
        pairs = scratch.write(pairs, f"{name}-pairs")
        members = cross.where("node is not null").select("node", F.col("a").alias("key"))
        keys = pairs.select(F.explode(F.array("a", "b")).alias("key")).unionByName(members.select("key"))
        own = scratch.write(texts.join(keys.distinct().hint("merge"), "key", "left_semi"), f"{name}-texts")
        labelled = members.join(own, "key").join(roots, "key", "left").select("node", "key", F.coalesce("root", "key").alias("root"), "text")
        found = labelled.repartition(count, "node").sortWithinPartitions("node").mapInArrow(tidied(_confirm_nodes(shape)), "a binary, b binary")
        found = scratch.write(confirm(pairs, own).unionByName(found), f"{name}-links")
        # the components so far are stars, so a round costs little more than its new links
        stars = roots.select(F.col("key").alias("a"), F.col("root").alias("b")).unionByName(found)
        return connected_components(stars, scratch, f"{name}-roots").withColumnRenamed("node", "key"), tested.unionByName(pairs)

    scratch.release()
    roots, pairs = across(nodes.join(first.where("node is not null").select("node").distinct(), "node"), roots, pairs, "second")
    outsiders = scratch.write(_outsiders(large, roots, shape, scratch), "outsiders")
    if outsiders.limit(1).count():
        roots, pairs = across(outsiders, roots, pairs, "third")

    owned = signed.select("id", "n_shingles", "key").join(roots, "key", "left").select("id", "n_shingles", "key", F.coalesce("root", "key").alias("root"))
    # written, so that both sides of the join are plain exchanges and Spark can split a large component
    least = scratch.write(owned.where("root is not null").groupBy("root").agg(F.min("id").alias("least")), "least")
    out = owned.join(least, "root", "left")
    component = F.when(F.col("key").isNull(), F.col("id")).otherwise(F.col("least"))
    result = scratch.write(out.select("id", "n_shingles", component.alias("component")), "result")
    scratch.keep_only("result")
    scratch.release()
    return result.select(F.col("id").alias(id_col), "n_shingles", F.col("component").alias("component_id"), F.col("id").eqNullSafe(F.col("component")).alias("kept"))
