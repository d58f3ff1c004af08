"""Repair tables of link-based clustering: every cluster that some knob value yields, with the values for which it lives."""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..knob import Knob
from ..plans.scratch import Scratch, partitions
from ..relation import RepairTable
from .components import connected_components
from .tree import agglomerate, cut_merges, merge_tree, merged, shrunk_representatives

#: Type of a merged attribute where it is not that of the column.
POLICY_TYPES = {"avg": T.DoubleType(), "count": T.LongType(), "concat_distinct": T.StringType()}
SUPER = 4096


def island_labels(df: DataFrame, block: Sequence[str], value: str, width: float) -> DataFrame:
    """``comp_id``: equal for rows of a block whose sorted values have no gap of ``width`` or more between them.

    Rows of one bucket of that width are always together, so only buckets are chained: in runs of SUPER buckets, and then
    over those runs. No window spans the rows of the table.
    """
    bucketed = df.withColumn("bucket__", F.floor(F.col(value) / F.lit(width)).cast("long"))
    blocks = list(block)
    edges = bucketed.groupBy(*blocks, "bucket__").agg(F.min(value).alias("least"), F.max(value).alias("most")).withColumn("run", F.floor(F.col("bucket__") / SUPER))
    before = edges.select(*blocks, (F.col("bucket__") + 1).alias("bucket__"), F.col("most").alias("before"))
    edges = edges.join(before, [*blocks, "bucket__"], "left")
    start = F.when(F.col("before").isNull() | (F.col("least") - F.col("before") >= width), F.col("bucket__"))
    in_run = Window.partitionBy(*blocks, "run").orderBy("bucket__").rowsBetween(Window.unboundedPreceding, 0)
    edges = edges.withColumn("start", start).withColumn("own", F.max("start").over(in_run))
    # one row for each run of SUPER buckets
    runs = edges.groupBy(*blocks, "run").agg(F.max("start").alias("last"))
    over_runs = Window.partitionBy(*blocks).orderBy("run").rowsBetween(Window.unboundedPreceding, -1)
    runs = runs.select(*blocks, "run", F.max("last").over(over_runs).alias("carried"))
    edges = edges.join(runs, [*blocks, "run"])
    islands = edges.select(*blocks, "bucket__", F.xxhash64(*blocks, F.coalesce("own", "carried")).alias("comp_id"))
    return bucketed.join(islands, [*blocks, "bucket__"]).drop("bucket__")


def _schema(df: DataFrame, keep: Sequence[str], merge: dict[str, str]) -> T.StructType:
    fields = [df.schema[c] for c in keep]
    fields += [T.StructField(n, t) for n, t in (("comp_id", T.LongType()), ("left", T.LongType()), ("right", T.LongType()), ("size", T.LongType()), ("min_id", T.LongType()), ("p_lo", T.DoubleType()), ("p_hi", T.DoubleType()))]
    fields += [T.StructField(a, POLICY_TYPES.get(p.split("(")[0], df.schema[a].dataType)) for a, p in merge.items()]
    return T.StructType([*fields, T.StructField("members", T.ArrayType(T.LongType()))])


def _arrow_type(t: T.DataType) -> pa.DataType:
    from pyspark.sql.pandas.types import to_arrow_type

    return to_arrow_type(t)


def _emit(schema: T.StructType, kept: dict, comp: int, ids: list, rows: dict[str, list], merge: dict[str, str], order: list[int], nodes: list) -> dict[str, list]:
    out: dict[str, list] = {f.name: [] for f in schema.fields}
    for left, right, birth, death in nodes:
        own = order[left : right + 1]
        members = sorted(ids[i] for i in own)
        values = {"comp_id": comp, "left": left, "right": right, "size": len(own), "min_id": members[0], "p_lo": birth, "p_hi": death, "members": members} | kept
        for a, policy in merge.items():
            values[a] = merged([rows[a][i] for i in own], policy, [ids[i] for i in own])
        for name, column in out.items():
            column.append(values[name])
    return out


def _table(schema: T.StructType, columns: dict[str, list]) -> pa.Table:
    return pa.table({f.name: pa.array(columns[f.name], _arrow_type(f.dataType)) for f in schema.fields})


def nearest_greater(gaps: list[float]) -> tuple[np.ndarray, np.ndarray]:
    """For each gap the place of the last greater one before it and of the first greater one after it (-1 and n: none)."""
    n = len(gaps)
    before, after = [-1] * n, [n] * n
    stack: list[int] = []
    for i, g in enumerate(gaps):
        while stack and gaps[stack[-1]] < g:
            after[stack.pop()] = i
        if stack:
            # equal gaps share their greater neighbours
            before[i] = before[stack[-1]] if gaps[stack[-1]] == g else stack[-1]
        stack.append(i)
    for i in reversed(stack):
        j = after[i]
        while j < n and gaps[j] == gaps[i]:
            j = after[j]
        after[i] = j
    for i in range(n - 1, -1, -1):
        if after[i] < n and gaps[after[i]] == gaps[i]:
            after[i] = after[after[i]]
    return np.array(before, np.int64), np.array(after, np.int64)


def line_nodes(values: np.ndarray, comp: np.ndarray, lo: float, hi: float) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(left, right, birth, death) of the clusters of sorted values, component by component; places count over all rows."""
    n = len(values)
    gaps = np.full(n + 1, np.inf)
    gaps[1:n] = np.where(comp[1:] == comp[:-1], (values[1:] - values[:-1]).astype(float), np.inf)
    inner = gaps[1:n].tolist()
    before, after = nearest_greater(inner)
    own = np.flatnonzero(gaps[1:n] < hi)
    # gaps of one height make one node
    _, first = np.unique((before[own] + 1) * (n + 1) + after[own], return_index=True)
    own = own[first]
    left, right = np.r_[np.arange(n), before[own] + 1], np.r_[np.arange(n), after[own]]
    birth = np.maximum(np.r_[np.full(n, -np.inf), gaps[1:n][own]], lo)
    death = np.minimum(np.minimum(gaps[left], gaps[right + 1]), hi)
    lives = birth < death
    return left[lives], right[lives], birth[lives], death[lives]


def range_minima(codes: np.ndarray, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """The least code in each range of places; one doubling level is held at a time."""
    out, level, width = np.empty(len(left), codes.dtype), codes, 1
    length = right - left + 1
    while True:
        own = np.flatnonzero((length >= width) & (length < 2 * width))
        out[own] = np.minimum(level[left[own]], level[right[own] - width + 1])
        if not (length >= 2 * width).any():
            return out
        level = np.minimum(level[:-width], level[width:])
        width *= 2


def _merged_ranges(values: list, ids: np.ndarray, policy: str, left: np.ndarray, right: np.ndarray) -> list:
    """A merge policy over ranges of rows: by running sums or range minima, or else member by member."""
    if policy == "count":
        return (right - left + 1).tolist()
    known = np.array([v is not None for v in values])
    numeric = all(isinstance(v, (int, float)) for v in values if v is not None)
    if policy in ("avg", "sum") and numeric:
        whole = all(isinstance(v, int) for v in values if v is not None)
        upto = np.r_[0, np.cumsum(np.array([0 if v is None else v for v in values], np.int64 if whole else np.longdouble))]
        count = np.r_[0, np.cumsum(known)]
        n, total = count[right + 1] - count[left], upto[right + 1] - upto[left]
        out = [None if k == 0 else t / k if policy == "avg" else t for k, t in zip(n.tolist(), total.tolist(), strict=True)]
        return out if whole and policy == "sum" else [None if x is None else float(x) for x in out]
    if policy.startswith("first_by"):
        place = np.argsort(ids, kind="stable")
        rank = np.empty(len(ids), np.int64)
        rank[place] = np.arange(len(ids))
        return [values[i] for i in place[range_minima(rank, left, right)].tolist()]
    if policy in ("min", "max", "latest", "longest"):
        distinct = sorted({v for v in values if v is not None}, key=(lambda v: (-len(v), v)) if policy == "longest" else None, reverse=policy in ("max", "latest"))
        at = {v: i for i, v in enumerate(distinct)}
        codes = np.array([len(distinct) if v is None else at[v] for v in values], np.int64)
        return [distinct[c] if c < len(distinct) else None for c in range_minima(codes, left, right).tolist()]
    own = ids.tolist()
    return [merged(values[a : b + 1], policy, own[a : b + 1]) for a, b in zip(left.tolist(), right.tolist(), strict=True)]


#: Rows that are clustered at once (whole components), and members or nodes in one output batch.
CLUSTER_ROWS, OUTPUT_ROWS = 65_536, 262_144


def _line_rows(schema: T.StructType, id_col: str, value: str, block: Sequence[str], merge: dict[str, str], lo: float, hi: float, members: bool):
    kinds = pa.schema([(f.name, _arrow_type(f.dataType)) for f in schema.fields])

    def clustered(table: pa.Table) -> Iterator[pa.RecordBatch]:
        ids, comp = table.column(id_col).to_numpy(), table.column("comp_id").to_numpy()
        left, right, birth, death = line_nodes(table.column(value).to_numpy(), comp, lo, hi)
        start = np.flatnonzero(np.r_[True, comp[1:] != comp[:-1]])
        base = start[np.searchsorted(start, left, side="right") - 1]
        rows = {c: table.column(c).to_pylist() for c in merge}
        columns = {b: table.column(b).take(pa.array(left)).combine_chunks() for b in block}
        columns |= {"comp_id": pa.array(comp[left]), "left": pa.array(left - base), "right": pa.array(right - base), "size": pa.array(right - left + 1), "p_lo": pa.array(birth), "p_hi": pa.array(death)}
        columns["min_id"] = pa.array(range_minima(ids, left, right) if len(left) else ids[:0])
        columns |= {a: pa.array(_merged_ranges(rows[a], ids, p, left, right), kinds.field(a).type) for a, p in merge.items()}
        size = right - left + 1
        cuts = [0]
        if members:
            upto = np.cumsum(size)
            while cuts[-1] < len(left):  # parts of bounded memory, of one node at least
                done = upto[cuts[-1] - 1] if cuts[-1] else 0
                cuts.append(max(cuts[-1] + 1, int(np.searchsorted(upto, done + OUTPUT_ROWS, side="right"))))
        else:
            cuts += [*range(OUTPUT_ROWS, len(left), OUTPUT_ROWS), len(left)]
        for a, b in zip(cuts, cuts[1:], strict=False):
            part = dict(columns)
            if members:
                offset = np.r_[0, np.cumsum(size[a:b])]
                node = np.repeat(np.arange(b - a), size[a:b])
                flat = ids[np.arange(offset[-1]) - offset[node] + left[a:b][node]]
                flat = flat[np.lexsort((flat, node))]
                part["members"] = pa.ListArray.from_arrays(pa.array(offset.astype(np.int32)), pa.array(flat, pa.int64()))
            arrays = []
            for f in kinds:
                x = part[f.name]
                x = x if f.name == "members" else x.slice(a, b - a)
                arrays.append((x.combine_chunks() if isinstance(x, pa.ChunkedArray) else x).cast(f.type))
            yield pa.RecordBatch.from_arrays(arrays, schema=kinds)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        count = 0
        for batch in batches:
            held.append(batch)
            count += batch.num_rows
            if count >= CLUSTER_ROWS:
                table = pa.Table.from_batches(held)
                comp = table.column("comp_id").to_numpy()
                border = np.flatnonzero(comp[1:] != comp[:-1])
                if len(border):
                    cut = int(border[-1]) + 1
                    yield from clustered(table.slice(0, cut))
                    held, count = table.slice(cut).combine_chunks().to_batches(), table.num_rows - cut
        if count:
            yield from clustered(pa.Table.from_batches(held))

    return rows


def line_rows(df: DataFrame, id_col: str, value: str, block: Sequence[str], columns: Sequence[str], hi: float) -> DataFrame:
    """The rows that take part, with their component."""
    rows = df.where(F.col(id_col).isNotNull() & F.col(value).isNotNull())
    rows = rows.select(F.col(id_col).cast("long").alias(id_col), *[F.col(c) for c in dict.fromkeys([value, *block, *columns]) if c != id_col])
    return island_labels(rows, block, value, hi)


def line_leaves(df: DataFrame, *, id_col: str, value: str, knob: Knob, block: Sequence[str] = ()) -> DataFrame:
    """(rec_id, comp_id, pos): the places of the records on the line of their component, to which left and right refer."""
    rows = line_rows(df, id_col, value, block, (), float(knob.hi))
    at = F.row_number().over(Window.partitionBy("comp_id").orderBy(value, id_col)) - 1
    return rows.select(F.col(id_col).alias("rec_id"), "comp_id", at.cast("long").alias("pos"))


def build_line_linkage(df: DataFrame, *, id_col: str, value: str, knob: Knob, block: Sequence[str] = (), merge: dict[str, str] | None = None, name: str = "r", members: bool = True) -> RepairTable:
    """Single linkage of one numeric attribute inside blocks.

    Sorted values are cut at gaps of the knob's top; a task clusters many components at once, and a component is never
    divided. Clusters are ranges of places (``left``, ``right``) on the line of their component; without ``members`` nothing
    grows with the sizes of clusters, and ``line_leaves`` has the places. Attributes are merged by running sums and range minima
    (avg, sum, min, max, longest, latest, first_by, count); other policies visit the members. Rows with a null value or id take no part.
    """
    merge = merge or {}
    schema = _schema(df, block, merge)
    if not members:
        schema = T.StructType([f for f in schema.fields if f.name != "members"])
    labelled = line_rows(df, id_col, value, block, list(merge), float(knob.hi))
    placed = labelled.repartition("comp_id").sortWithinPartitions("comp_id", value, id_col)
    out = placed.mapInArrow(_line_rows(schema, id_col, value, block, merge, float(knob.lo), float(knob.hi), members), schema)
    return RepairTable(out.withColumn("ent_id", F.xxhash64("comp_id", "left", "right")), [knob], [*block, *merge], name=name)


def _local_forest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Minimum spanning forest of the edges of a partition; ties by the ends, so that it is unique."""
    rows: list[tuple] = []
    for batch in batches:
        rows += zip(batch.column("dist").to_pylist(), batch.column("a").to_pylist(), batch.column("b").to_pylist(), strict=True)
    rows.sort()
    parent: dict[int, int] = {}

    def find(i: int) -> int:
        while parent.setdefault(i, i) != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    kept = []
    for d, a, b in rows:
        x, y = find(a), find(b)
        if x != y:
            parent[max(x, y)] = min(x, y)
            kept.append((d, a, b))
    yield pa.RecordBatch.from_arrays([pa.array([k[1] for k in kept], pa.int64()), pa.array([k[2] for k in kept], pa.int64()), pa.array([k[0] for k in kept], pa.float64())], ["a", "b", "dist"])


def spanning_forest(edges: DataFrame, rounds: Sequence[int] = ()) -> DataFrame:
    """Fewer edges with the same single-linkage hierarchy: forests of partitions, merged in rounds of fewer partitions."""
    out = edges.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b"), F.col("dist").cast("double").alias("dist"))
    for n in rounds or (partitions(edges.sparkSession),):
        out = out.repartition(n, "a").mapInArrow(_local_forest, "a long, b long, dist double")
    return out


def _alone(rows: DataFrame, id_col: str, merge: dict[str, str], schema: T.StructType, lo: float, hi: float) -> DataFrame:
    """The table's rows of records that have no link; every policy but concat_distinct leaves a single value as it is."""
    own = F.col(id_col).cast("long")
    values = {"comp_id": own, "left": F.lit(0), "right": F.lit(0), "size": F.lit(1), "min_id": own, "p_lo": F.lit(lo), "p_hi": F.lit(hi), "members": F.array(own)}
    values |= {a: F.lit(1) if p == "count" else F.col(a) for a, p in merge.items()}
    return rows.select(*[values[f.name].cast(f.dataType).alias(f.name) for f in schema.fields])


def build_linkage(df: DataFrame, edges: DataFrame, *, id_col: str, knob: Knob, linkage: str = "single", merge: dict[str, str] | None = None, missing: float | None = None, measure: Callable[[DataFrame], DataFrame] | None = None, vector: str | None = None, reps: int = 4, shrink: float = 0.3, name: str = "r", sparsify: bool = True, classes: DataFrame | None = None) -> RepairTable:
    """Repair table from edges (a, b, dist) below the knob's top.

    ``linkage``: single, complete, average, shrunk_reps (on ``vector``) or cut (edges weigh 1 - dist / top). Components of the
    graph are cut lines for all of them; each is one task's work. ``measure`` gives (a, b, dist) for pairs (a, b); average
    linkage needs it for the pairs of a component without an edge, or an explicit ``missing`` for them all. Complete linkage
    does not: such a pair keeps two clusters apart over the whole range. ``classes`` (rep, id), for cut only, are records at distance 0 of
    each other with equal distances to all others; edges then are between first records alone, and no class has its pairs made.
    """
    merge = merge or {}
    if classes is not None and linkage != "cut":
        raise ValueError("classes of copies are for linkage by cuts")
    if linkage == "average" and measure is None and missing is None:
        raise ValueError("average linkage needs the distances of all pairs of a component")
    missing = float("inf") if missing is None else missing
    scratch = Scratch(df.sparkSession, "linkage")
    lo, hi = float(knob.lo), float(knob.hi)
    links = edges.where(F.col("dist") < hi)
    if linkage == "single" and sparsify:
        links = spanning_forest(links)
    links = links.select("a", "b", F.col("dist").cast("double").alias("dist"))
    if classes is not None:
        links = links.unionByName(classes.where("rep <> id").select(F.col("rep").alias("a"), F.col("id").alias("b"), F.lit(None).cast("double").alias("dist")))
    links = scratch.write(links, "edges")
    roots = connected_components(links.select("a", "b"), scratch)
    columns = list(dict.fromkeys([id_col, *merge, *([vector] if vector else [])]))
    rows = df.where(F.col(id_col).isNotNull()).select(*columns).join(roots.withColumnsRenamed({"node": "own__"}), F.col(id_col) == F.col("own__"), "left")
    schema = _schema(df, (), merge)
    # a record without links is its own cluster over the whole range; only components are worth a group
    alone = None
    if all(p.split("(")[0] != "concat_distinct" for p in merge.values()):
        alone = _alone(rows.where("root is null").dropDuplicates([id_col]), id_col, merge, schema, lo, hi)
        rows = rows.where("root is not null")
    rows = rows.withColumn("comp_id", F.coalesce("root", F.col(id_col).cast("long"))).drop("own__", "root")
    pairs = links.join(roots.withColumnsRenamed({"node": "a", "root": "comp_id"}), "a").select("comp_id", "a", "b", "dist")
    if linkage == "average" and measure is not None:
        ends = roots.select(F.col("root").alias("comp_id"), F.col("node").alias("a")).join(roots.select(F.col("root").alias("comp_id"), F.col("node").alias("b")), "comp_id").where("a < b")
        own = links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "dist").distinct()
        rest = measure(ends.select("a", "b").join(own, ["a", "b"], "left_anti")).select("a", "b", F.col("dist").cast("double").alias("dist"))
        pairs = ends.join(scratch.write(own.unionByName(rest), "distances"), ["a", "b"]).select("comp_id", "a", "b", "dist")

    def component(left: pa.Table, right: pa.Table) -> pa.Table:
        c = {n: left.column(n).to_pylist() for n in left.column_names}
        place = sorted(range(left.num_rows), key=lambda i: c[id_col][i])
        rows = {n: [v[i] for i in place] for n, v in c.items()}
        at = {i: k for k, i in enumerate(rows[id_col])}
        found = [(d, at[a], at[b]) for a, b, d in zip(*(right.column(n).to_pylist() for n in ("a", "b", "dist")), strict=True) if a in at and b in at]
        # ties of copies have no distance
        links, tied = [x for x in found if x[0] is not None], [x[1:] for x in found if x[0] is None]
        n = len(at)
        if linkage == "single":
            merges = links
        elif linkage in ("complete", "average"):
            d = np.full((n, n), missing)
            for x, a, b in links:
                d[a, b] = d[b, a] = x
            merges = agglomerate(d, linkage, hi)
        elif linkage == "shrunk_reps":
            merges = shrunk_representatives(np.array([rows[vector][i] for i in range(n)], float), reps, shrink, hi)
        elif linkage == "cut":
            merges = [(h * hi, a, b) for h, a, b in cut_merges(n, [(a, b, hi - x) for x, a, b in links], tied, hi)]
        else:
            raise ValueError(f"unknown linkage {linkage}")
        order, nodes = merge_tree(n, merges, lo, hi)
        return _table(schema, _emit(schema, {}, rows["comp_id"][0], rows[id_col], rows, merge, order, nodes))

    grouped: Callable = rows.groupBy("comp_id").cogroup(pairs.groupBy("comp_id")).applyInArrow
    out = grouped(component, schema)
    out = out if alone is None else out.unionByName(alone)
    return RepairTable(out.withColumn("ent_id", F.xxhash64("comp_id", "left", "right")), [knob], list(merge), name=name)


def dedup_line_once(df: DataFrame, *, id_col: str, value: str, threshold: float, block: Sequence[str] = ()) -> DataFrame:
    """Baseline: single linkage at one threshold, as (id, cluster_id)."""
    rows = df.where(F.col(id_col).isNotNull() & F.col(value).isNotNull()).select(id_col, value, *block)
    if threshold <= 0:  # only equal values are linked
        return rows.select(id_col, F.xxhash64(*block, F.col(value)).alias("cluster_id"))
    # the next number above, since values at the threshold are linked
    return island_labels(rows, block, value, float(np.nextafter(threshold, np.inf))).select(id_col, F.col("comp_id").alias("cluster_id"))


def dedup_once_linkage(df: DataFrame, edges: DataFrame, *, id_col: str, threshold: float, linkage: str, measure: Callable[[DataFrame], DataFrame] | None = None, missing: float | None = None) -> DataFrame:
    """Baseline: complete or average linkage at one threshold, as (members, size)."""
    once = Knob("once", 0, float(np.nextafter(threshold, np.inf)))
    t = build_linkage(df, edges, id_col=id_col, knob=once, linkage=linkage, measure=measure, missing=missing)
    return t.df.where(F.col("p_hi") >= once.hi).select("members", "size")


def dedup_once(df: DataFrame, edges: DataFrame, *, id_col: str, threshold: float) -> DataFrame:
    """Baseline: components of the edges up to the threshold, as (id, cluster_id)."""
    scratch = Scratch(df.sparkSession, "once")
    roots = connected_components(edges.where(F.col("dist") <= threshold).select("a", "b"), scratch)
    ids = df.select(F.col(id_col).alias("id__"))
    return ids.join(roots, ids["id__"] == roots["node"], "left").select(F.col("id__").alias(id_col), F.coalesce("root", "id__").alias("cluster_id"))
