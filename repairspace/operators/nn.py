"""Clustering by nearest neighbours: compact sets with sparse neighbourhoods, over a threshold of neighbourhood growth."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..knob import Knob
from ..plans.scratch import Scratch
from ..relation import RepairTable
from .ordered import running

GROWTH = {"max": F.max, "avg": F.avg, "sum": F.sum}


def band_pairs(df: DataFrame, id_col: str, value: str, most: float) -> DataFrame:
    """Pairs (a < b, dist) of records whose values differ by less than ``most``: equal or adjacent buckets of that width."""
    rows = df.where(F.col(value).isNotNull()).select(F.col(id_col).alias("id"), F.col(value).alias("v"), F.floor(F.col(value) / most).cast("long").alias("k"))
    own = rows.select(F.col("id").alias("a"), F.col("v").alias("va"), F.explode(F.array("k", F.col("k") + 1)).alias("k"), F.col("k").alias("ka"))
    met = own.join(rows.select(F.col("id").alias("b"), F.col("v").alias("vb"), "k"), "k").where((F.abs(F.col("va") - F.col("vb")) < most) & ((F.col("k") > F.col("ka")) | (F.col("a") < F.col("b"))))
    return met.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), F.abs(F.col("va") - F.col("vb")).alias("dist"))


def both_ways(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("a").alias("id"), F.col("b").alias("nbr"), "dist").unionByName(edges.select(F.col("b").alias("id"), F.col("a").alias("nbr"), "dist"))


def knn(edges: DataFrame, k: int) -> DataFrame:
    """(id, rank, nbr, dist): the k nearest of each record, ties to the smaller id."""
    w = Window.partitionBy("id").orderBy("dist", "nbr")
    return both_ways(edges).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("id", F.col("rank").cast("int").alias("rank"), "nbr", "dist")


def nearest_vectors(ids: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(neighbour, distance) of each row; ties to the smaller id. Equal rows count once, blocks of products find candidates, sums of squares decide."""
    plain, own = np.unique(x, axis=0, return_inverse=True)
    place = np.lexsort((ids, own.ravel()))
    start = np.searchsorted(own.ravel()[place], np.arange(len(plain) + 1))
    first = ids[place][start[:-1]]
    many = np.diff(start) > 1
    other, far = np.full(len(plain), -1, np.int64), np.full(len(plain), np.inf)
    norm = (plain * plain).sum(axis=1)
    step = max(1, 4_000_000 // max(1, len(plain)))
    for lo in range(0, len(plain), step):
        rows = np.arange(lo, min(lo + step, len(plain)))
        d = norm[rows, None] + norm[None] - 2 * plain[rows] @ plain.T
        d[rows - lo, rows] = np.inf
        near = d.min(axis=1) + 1e-9 * (norm[rows] + norm.max()) + 1e-300
        i, j = np.nonzero((d <= near[:, None]) & (d < np.inf))
        total = np.zeros(len(i))
        for k in range(plain.shape[1]):  # in the order of components, as the distance's column adds them
            total += (plain[rows[i], k] - plain[j, k]) ** 2
        order = np.lexsort((first[j], np.sqrt(total), i))
        i, at = np.unique(i[order], return_index=True)
        other[rows[i]], far[rows[i]] = first[j[order][at]], np.sqrt(total[order][at])
    c = own.ravel()
    second = ids[place][np.minimum(start[:-1] + 1, len(ids) - 1)]
    nbr = np.where(many[c], np.where(ids == first[c], second[c], first[c]), other[c])
    return nbr, np.where(many[c], 0.0, far[c])


def nearest_in_blocks(df: DataFrame, id_col: str, vector: str, block: list[str]) -> DataFrame:
    """(id, nbr, dist): the nearest other vector of the block and length by Euclid's distance, one task for each block; exact.

    Vectors that are null or hold null or non-finite components take no part; ids are unique.
    """
    x = F.col(vector).cast("array<double>")
    whole = F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))
    rows = df.select(F.col(id_col).cast("long").alias("id"), x.alias("x"), *block, F.size(x).alias("n__")).where(whole & F.col("id").isNotNull() & (F.col("n__") > 0))
    for b in block:
        rows = rows.where(F.col(b).isNotNull())

    def found(table: pa.Table) -> pa.Table:
        ids = table.column("id").to_numpy()
        flat = table.column("x").combine_chunks().flatten().to_numpy(zero_copy_only=False)
        nbr, dist = nearest_vectors(ids, flat.reshape(len(ids), -1))
        met = dist < np.inf
        return pa.table({"id": ids[met], "nbr": nbr[met], "dist": dist[met]})

    return rows.groupBy(*block, "n__").applyInArrow(found, "id long, nbr long, dist double")


def _limits(rows: DataFrame, col: str) -> tuple[float, float]:
    ends = rows.agg(F.min(col).alias("lo"), F.max(col).alias("hi")).first()
    return (0.0, 1.0) if ends["lo"] is None else (float(ends["lo"]), float(ends["hi"]) + 1.0)


def _salted_best(rows: DataFrame, keys: list[str], order: list[str], k: int, salt: Column, salts: int = 16) -> DataFrame:
    """The first k rows of each group, by way of parts of it."""
    out = rows.withColumn("salt__", F.pmod(salt, F.lit(salts)))
    for own in ([*keys, "salt__"], keys):
        out = out.withColumn("rank", F.row_number().over(Window.partitionBy(*own).orderBy(*order))).where(F.col("rank") <= k)
    return out.drop("salt__")


def line_knn(df: DataFrame, id_col: str, value: str, k: int) -> DataFrame:
    """(id, rank, nbr, dist) of the k nearest on a line, ties to the smaller id; exact, whatever the density.

    The neighbours of a record are among the k + 1 smallest ids of each of the k distinct values on both sides and of its own
    value. Distinct values meet by their ranks; each value keeps its k + 1 best candidates before records are joined to it.
    """
    rows = df.where(F.col(value).isNotNull() & F.col(id_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(value).alias("v"))
    first = _salted_best(rows, ["v"], ["id"], k + 1, F.xxhash64("id")).select("v", "id")
    lo, hi = _limits(rows, "v")
    ranked = running(rows.select("v").distinct().withColumn("one", F.lit(1)), "v", ["one"], lo, hi).select("v", F.col("rank__").alias("at"))
    near = ranked.select("v", F.explode(F.sequence(F.col("at") - k, F.col("at") + k)).alias("at")).join(ranked.withColumnRenamed("v", "w"), "at").select("v", "w")
    found = near.join(first.select(F.col("v").alias("w"), F.col("id").alias("nbr")), "w").select("v", "nbr", F.abs(F.col("v") - F.col("w")).alias("dist"))
    best = found.withColumn("rank", F.row_number().over(Window.partitionBy("v").orderBy("dist", "nbr"))).where(F.col("rank") <= k + 1).drop("rank")
    met = rows.join(best, "v").where("id <> nbr")
    met = met.withColumn("rank", F.row_number().over(Window.partitionBy("id").orderBy("dist", "nbr"))).where(F.col("rank") <= k)
    return met.select("id", F.col("rank").cast("int").alias("rank"), "nbr", "dist")


def line_growth(df: DataFrame, id_col: str, value: str, lists: DataFrame, radius_factor: float = 2.0) -> DataFrame:
    """(id, growth): others nearer than ``radius_factor`` times the nearest, as a difference of two counts along the line."""
    rows = df.where(F.col(value).isNotNull() & F.col(id_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(value).cast("double").alias("v"))
    reach = rows.join(lists.where("rank = 1").select("id", (F.col("dist") * radius_factor).cast("double").alias("reach")), "id")
    # at one point: what ends below it is asked before its records are counted, what begins above it after them
    points = rows.groupBy(F.col("v").alias("t")).agg(F.count("*").alias("n")).select("t", F.lit(1).alias("kind"), "n", F.lit(None).cast(dict(rows.dtypes)["id"]).alias("id"))
    asked = reach.select("id", F.explode(F.array(F.struct((F.col("v") - F.col("reach")).alias("t"), F.lit(2).alias("kind")), F.struct((F.col("v") + F.col("reach")).alias("t"), F.lit(0).alias("kind")))).alias("e"))
    events = points.unionByName(asked.select("e.t", "e.kind", F.lit(0).cast("bigint").alias("n"), "id"))
    lo, hi = _limits(rows, "v")
    upto = running(events, "t", ["n"], lo, hi, then=("kind",)).where("kind <> 1")
    counts = upto.groupBy("id").agg(F.sum(F.when(F.col("kind") == 0, F.col("n")).otherwise(-F.col("n"))).alias("inside"))
    # a record that has a copy is nearer than nothing
    return counts.select("id", F.greatest(F.col("inside") - 1, F.lit(0)).cast("bigint").alias("growth"))


def neighbourhood_growth(edges: DataFrame, radius_factor: float = 2.0) -> DataFrame:
    """(id, growth): other records nearer than ``radius_factor`` times the nearest one."""
    each = both_ways(edges)
    nearest = each.groupBy("id").agg(F.min("dist").alias("near"))
    return each.join(nearest, "id").groupBy("id").agg(F.count(F.when(F.col("dist") < F.col("near") * radius_factor, 1)).alias("growth"))


def compact_sets(lists: DataFrame, max_size: int) -> DataFrame:
    """(size, members) of the sets whose members all have each other as nearest, strictly before any outsider.

    ``lists`` must hold ``max_size`` neighbours, so that the border of the largest sets is seen; a shorter list has no outsider.
    """
    near = lists.groupBy("id").agg(F.array_sort(F.collect_list(F.struct("rank", "nbr", "dist"))).alias("nn"))
    sizes = F.sequence(F.lit(2), F.least(F.lit(max_size), F.size("nn") + 1))
    each = near.where(F.size("nn") > 0).select("id", "nn", F.explode(sizes).alias("size"))
    key = F.array_sort(F.concat(F.array("id"), F.transform(F.slice("nn", F.lit(1), F.col("size") - 1), lambda x: x["nbr"])))
    last, after = F.get("nn", F.col("size") - 2), F.get("nn", F.col("size") - 1)
    each = each.select("size", key.alias("members"), (after.isNull() | (last["dist"] < after["dist"])).alias("strict"))
    return each.groupBy("size", "members").agg(F.count("*").alias("n"), F.min("strict").alias("strict")).where((F.col("n") == F.col("size")) & F.col("strict")).select("size", "members")


def set_growth(sets: DataFrame, growth: DataFrame, how: str = "max") -> DataFrame:
    rows = sets.select("size", "members", F.explode("members").alias("id")).join(growth, "id")
    return rows.groupBy("size", "members").agg(GROWTH[how]("growth").cast("double").alias("growth"))


def build_nn(df: DataFrame, edges: DataFrame | None = None, *, id_col: str, knob: Knob, max_size: int, growth_agg: str = "max", radius_factor: float = 2.0, merge: dict[str, str] | None = None, name: str = "r", lists: DataFrame | None = None, growth: DataFrame | None = None) -> RepairTable:
    """Neighbours come from ``edges``, or as ``lists`` (id, rank, nbr, dist) and ``growth`` (id, growth). Repair table over a growth knob (closed on the right, as a set needs a growth strictly below the threshold).

    A set lives from its growth to the least growth of a set around it, which for equal growths keeps the larger one.
    """
    merge = merge or {}
    growth = neighbourhood_growth(edges, radius_factor) if growth is None else growth
    sets = set_growth(compact_sets(knn(edges, max_size) if lists is None else lists, max_size), growth, growth_agg)
    # read three times below; without the write neighbours are searched again each time
    sets = Scratch(df.sparkSession, "sets").write(sets, "sets")
    single = df.select(F.lit(1).alias("size"), F.array(F.col(id_col).cast("long")).alias("members"), F.lit(0.0).alias("growth"))
    every = single.unionByName(sets.select(F.col("size").cast("int").alias("size"), "members", "growth"))
    # compact sets are nested, so the sets around one are the larger ones with its first member
    around = sets.select(F.explode("members").alias("id"), F.col("size").alias("larger"), F.col("growth").alias("end"))
    met = every.withColumn("id", F.get("members", F.lit(0))).join(around, "id", "left")
    lived = met.groupBy("size", "members", "growth").agg(F.min(F.when(F.col("larger") > F.col("size"), F.col("end"))).alias("end"))
    lo = F.greatest(F.col("growth"), F.lit(float(knob.lo)))
    hi = F.least(F.coalesce("end", F.lit(float(knob.hi))), F.lit(float(knob.hi)))
    lived = lived.select("members", F.col("size").cast("long").alias("size"), lo.alias("p_lo"), hi.alias("p_hi")).where("p_lo < p_hi")
    lived = lived.withColumn("min_id", F.get("members", F.lit(0))).withColumn("ent_id", F.xxhash64("members"))
    if merge:
        from .merge import merge_members

        lived = lived.join(merge_members(lived.select("ent_id", "members"), df, id_col, merge), "ent_id")
    return RepairTable(lived, [knob], list(merge), name=name)


def dedup_nn_once(df: DataFrame, edges: DataFrame | None = None, *, id_col: str, threshold: float, max_size: int, growth_agg: str = "max", lists: DataFrame | None = None, growth: DataFrame | None = None) -> DataFrame:
    """Baseline: the largest compact sets with a growth below the threshold, as (members, size); singletons fill up."""
    sets = compact_sets(knn(edges, max_size) if lists is None else lists, max_size)
    sets = set_growth(sets, neighbourhood_growth(edges) if growth is None else growth, growth_agg).where(F.col("growth") < threshold)
    each = sets.select("size", "members", F.explode("members").alias("id"))
    most = each.groupBy("id").agg(F.max(F.struct("size", "members")).alias("best"))
    rows = df.select(F.col(id_col).alias("id")).join(most, "id", "left")
    members = F.coalesce(F.col("best.members"), F.array(F.col("id").cast("long")))
    return rows.select(members.alias("members")).distinct().select("members", F.size("members").cast("long").alias("size"))
