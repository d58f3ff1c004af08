"""Candidate pairs: blocks, exact prefix filtering for set similarity, and banded hashing."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.distance import jaccard_thousandths
from ..plans.scratch import Scratch, partitions


def block_pairs(df: DataFrame, id_col: str, keys: list[str], dist, most: float, salt: int = 1, also: dict | None = None) -> DataFrame:
    """(a < b, dist) of the pairs of a block with dist(left, right) below ``most``; ``also`` names further columns, functions of left and right.

    With ``salt`` > 1 one side of each block is dealt into that many parts and the other copied to them, for large blocks.
    """
    cols = [c for c in df.columns if c not in keys]
    left = df.select(*keys, *[F.col(c).alias(f"l_{c}") for c in cols]).withColumn("salt", F.pmod(F.xxhash64(f"l_{id_col}"), F.lit(salt)))
    right = df.select(*keys, *[F.col(c).alias(f"r_{c}") for c in cols], F.explode(F.sequence(F.lit(0).cast("long"), F.lit(salt - 1).cast("long"))).alias("salt"))
    met = left.join(right, [*keys, "salt"]).where(F.col(f"l_{id_col}") < F.col(f"r_{id_col}"))
    side = lambda p: {c: F.col(f"{p}_{c}") for c in cols}
    more = [f(side("l"), side("r")).alias(c) for c, f in (also or {}).items()]
    return met.select(F.col(f"l_{id_col}").alias("a"), F.col(f"r_{id_col}").alias("b"), dist(side("l"), side("r")).alias("dist"), *more).where((F.col("dist") < most) & (F.col("dist") >= 0))


#: Ids of a class in one array.
CLASS_PART = 256


def class_pairs(df: DataFrame, id_col: str, keys: list[str], dist, most: float, near: tuple[str, int] | None = None, salt: int = 1) -> DataFrame:
    """``block_pairs`` for a distance that is symmetric: rows of a block with equal values form a class, and classes are compared once.

    Pairs of ids come from pairs of arrays of them, so a distance is made and shuffled once for its copies. ``near`` names a column
    and a width for which every pair below ``most`` differs by less than the width: only neighbouring buckets then meet.
    """
    cols = [c for c in df.columns if c not in keys and c != id_col]
    scratch = Scratch(df.sparkSession, "classes")
    marks = [F.col(c).isNull() for c in cols]
    ends = df
    for k in [*keys, id_col]:
        ends = ends.where(F.col(k).isNotNull())
    named = ends.select(id_col, *keys, *cols, F.xxhash64(*keys, *marks, *cols).alias("c1"), F.xxhash64(F.lit(7), *keys, *marks, *cols).alias("c2"))
    classes = scratch.write(named.groupBy("c1", "c2").agg(*[F.first(c).alias(c) for c in [*keys, *cols]], F.count("*").alias("n__")), "classes")
    spread = F.pmod(F.xxhash64(id_col), F.ceil(F.col("n__") / CLASS_PART).cast("bigint"))
    parts = named.select(id_col, "c1", "c2").join(classes.select("c1", "c2", "n__"), ["c1", "c2"]).select("c1", "c2", spread.alias("part"), F.col(id_col).alias("id"))
    parts = scratch.write(parts.groupBy("c1", "c2", "part").agg(F.collect_list("id").alias("ids")), "parts")

    def side(p: str) -> DataFrame:
        return classes.select(*keys, *[F.col(c).alias(f"{p}_{c}") for c in ["c1", "c2", "n__", *cols]])

    left, right, on = side("l"), side("r"), list(keys)
    if near is not None:
        bucket = lambda p: F.floor(F.col(f"{p}_{near[0]}") / F.lit(near[1])).cast("bigint")
        left = left.withColumn("bucket__", bucket("l"))
        right = right.withColumn("bucket__", F.explode(F.array(*[bucket("r") + d for d in (-1, 0, 1)])))
        on.append("bucket__")
    if salt > 1:
        left = left.withColumn("salt__", F.pmod(F.xxhash64("l_c1"), F.lit(salt)))
        right = right.withColumn("salt__", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(salt - 1).cast("bigint"))))
        on.append("salt__")
    first, second = F.struct("l_c1", "l_c2"), F.struct("r_c1", "r_c2")
    met = left.join(right, on).where((first < second) | (first == second) & (F.col("l_n__") > 1))
    of = lambda p: {c: F.col(f"{p}_{c}") for c in cols}
    met = met.select("l_c1", "l_c2", "r_c1", "r_c2", dist(of("l"), of("r")).alias("dist")).where((F.col("dist") < most) & (F.col("dist") >= 0))
    own = lambda p, ids: parts.select(F.col("c1").alias(f"{p}_c1"), F.col("c2").alias(f"{p}_c2"), F.col("part").alias(f"{p}_part"), F.col("ids").alias(ids))
    met = met.join(own("l", "x"), ["l_c1", "l_c2"]).join(own("r", "y"), ["r_c1", "r_c2"])
    equal = (F.col("l_c1") == F.col("r_c1")) & (F.col("l_c2") == F.col("r_c2"))
    # arrays of one class meet once, too; an array with itself gives each pair by the order of ids
    met = met.where(~equal | (F.col("l_part") <= F.col("r_part"))).select("dist", (equal & (F.col("l_part") == F.col("r_part"))).alias("within"), "x", "y")
    met = met.repartition(partitions(df.sparkSession))
    each = met.select("dist", "within", "y", F.explode("x").alias("x")).select("dist", "within", "x", F.explode("y").alias("y"))
    each = each.where((F.col("x") < F.col("y")) | (~F.col("within") & (F.col("x") > F.col("y"))))
    return each.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), "dist")


def vector_pairs(df: DataFrame, id_col: str, keys: list[str], vector: str, metric: str, most: float, digits: int | None = None, tile: int = 1024) -> DataFrame:
    """(a < b, dist) of a block's vectors with a ``cosine`` or ``euclid`` distance below ``most``, from products of tiles of about ``tile`` vectors.

    Distances of Euclid below the bound, and those of both within 1e-9 of the bound are made anew by sums in the order of components. Null vectors, those of zeros
    for cosine, and components that are null or not finite give no pairs; vectors of different lengths do not meet.
    """
    if metric not in ("cosine", "euclid"):
        raise ValueError(f"unknown metric {metric}")
    spark = df.sparkSession
    x = F.col(vector).cast("array<double>")
    whole = F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))) & (F.size(x) > 0)
    if metric == "cosine":
        whole = whole & F.exists(x, lambda v: v != 0)
    rows = df.select(F.col(id_col).cast("long").alias("id"), x.alias("x"), *keys, F.size(x).alias("n__")).where(whole & F.col("id").isNotNull())
    for k in keys:
        rows = rows.where(F.col(k).isNotNull())
    rows = Scratch(spark, "vectors").write(rows, "vectors")
    own = [*keys, "n__"]
    rows = rows.join(rows.groupBy(*own).agg(F.ceil(F.count("*") / tile).cast("bigint").alias("tiles")), own)
    rows = rows.withColumn("tile", F.pmod(F.xxhash64("id"), F.col("tiles")))
    rows = rows.select(*own, "id", "x", "tile", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("tiles") - 1)).alias("other"))
    rows = rows.withColumn("t1", F.least("tile", "other")).withColumn("t2", F.greatest("tile", "other"))

    def measured(table: pa.Table) -> pa.Table:
        ids, tiles = table.column("id").to_numpy(), table.column("tile").to_numpy()
        vectors = table.column("x").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(len(ids), -1)
        squares = np.zeros(len(ids))
        for k in range(vectors.shape[1]):  # in the order of components, as the distance's column adds them
            squares += vectors[:, k] * vectors[:, k]
        one, two = np.flatnonzero(tiles == table.column("t1")[0].as_py()), np.flatnonzero(tiles == table.column("t2")[0].as_py())
        found: list[tuple] = []
        for lo in range(0, len(one), 256):
            part = one[lo : lo + 256]
            product = vectors[part] @ vectors[two].T
            if metric == "cosine":
                d = 1 - product / np.sqrt(squares[part, None] * squares[None, two])
            else:
                d = np.maximum(squares[part, None] + squares[None, two] - 2 * product, 0)
            # a product of squares loses digits in proportion to their sizes
            near = d < (most + 1e-9 if metric == "cosine" else most * most + 1e-9 * (1 + squares.max()))
            # a tile with itself holds each pair twice
            near &= (ids[part][:, None] < ids[two][None]) if one[0] == two[0] else (ids[part][:, None] != ids[two][None])
            i, j = np.nonzero(near)
            dist = d[i, j]
            close = np.flatnonzero(np.abs(dist - most) <= 1e-9) if metric == "cosine" else np.arange(len(i))
            total = np.zeros(len(close))
            for k in range(vectors.shape[1]):
                u, v = vectors[part[i[close]], k], vectors[two[j[close]], k]
                total += u * v if metric == "cosine" else (u - v) * (u - v)
            dist[close] = 1 - total / np.sqrt(squares[part[i[close]]] * squares[two[j[close]]]) if metric == "cosine" else np.sqrt(total)
            met = dist < most
            u, v = ids[part[i[met]]], ids[two[j[met]]]
            found.append((np.minimum(u, v), np.maximum(u, v), dist[met]))
        a, b, dist = (np.concatenate(c) for c in zip(*found, strict=True)) if found else (ids[:0], ids[:0], np.zeros(0))
        if digits is not None:
            dist = np.floor(dist * 10**digits + 0.5) / 10**digits
        return pa.table({"a": a, "b": b, "dist": dist})

    return rows.select(*own, "t1", "t2", "id", "x", "tile").groupBy(*own, "t1", "t2").applyInArrow(measured, "a long, b long, dist double")


def vector_links(df: DataFrame, id_col: str, keys: list[str], vector: str, metric: str, most: float) -> DataFrame:
    """Fewer pairs with the same components and single-linkage hierarchy: those between different vectors, and each copy tied to its first record."""
    rows = df.where(F.col(id_col).isNotNull() & F.col(vector).isNotNull()).select(id_col, *keys, vector)
    for k in keys:
        rows = rows.where(F.col(k).isNotNull())
    marked = rows.withColumn("k1", F.xxhash64(*keys, vector)).withColumn("k2", F.xxhash64(F.lit(7), *keys, vector))
    first = Scratch(df.sparkSession, "copies").write(marked.groupBy("k1", "k2").agg(F.min(id_col).alias("rep"), *[F.first(c).alias(c) for c in [*keys, vector]], F.count("*").alias("records")), "first")
    pairs = vector_pairs(first.select("rep", *keys, vector), "rep", keys, vector, metric, most)
    # a vector that has no distance to others has none to its copies
    known = F.forall(F.col(vector).cast("array<double>"), lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))
    copies = marked.select("k1", "k2", F.col(id_col).cast("long").alias("b")).join(first.where((F.col("records") > 1) & known).select("k1", "k2", F.col("rep").cast("long").alias("a")), ["k1", "k2"])
    return pairs.unionByName(copies.where("a <> b").select("a", "b", F.lit(0.0).alias("dist")))


def prefix_classes(df: DataFrame, id_col: str, tokens: Column, most: float) -> tuple[DataFrame, DataFrame]:
    """Pairs (a < b, dist) between the first records of classes of equal sets, and the classes of several records as (rep, id); exact.

    Of each set, ordered by rarity, only a prefix is joined: two sets of the wanted similarity share tokens of it. What they share
    beyond lies behind the end of one prefix, so a pair with too few tokens in both prefixes is dropped before whole sets are fetched.
    """
    if not 0 < most < 1000:
        raise ValueError("the bound must lie between 0 and 1000")
    least = 1 - most / 1000
    scratch = Scratch(df.sparkSession, "sets")
    # written, as it is read five times and its expression must not be copied into filters
    sets = scratch.write(df.select(F.col(id_col).alias("id"), F.array_sort(F.array_distinct(F.transform(tokens, lambda t: F.xxhash64(t)))).alias("set")), "sets")
    marked = sets.where(F.size("set") > 0).select("id", F.size("set").alias("n"), F.xxhash64("set").alias("k1"), F.xxhash64(F.lit(7), "set").alias("k2"))
    first = marked.groupBy("k1", "k2", "n").agg(F.min("id").alias("rep"), F.count("*").alias("records")).where("records > 1")
    classes = scratch.write(marked.join(first, ["k1", "k2", "n"]).select("rep", "id"), "classes")
    # copies are left out before sets are unfolded: their first record stands for them
    each = sets.join(classes.where("rep <> id").select("id"), "id", "left_anti").select("id", F.explode("set").alias("token"), F.size("set").alias("n"))
    shared = each.withColumn("df", F.count("*").over(Window.partitionBy("token"))).where("df > 1")
    ordered = shared.groupBy("id", "n").agg(F.array_sort(F.collect_list(F.struct("df", "token"))).alias("rare"), F.count("*").alias("shared"))
    # tokens that nobody shares come first in the order of rarity and use up the prefix
    length = F.col("n") - F.ceil(F.col("n") * F.lit(least)) + 1 - (F.col("n") - F.col("shared"))
    prefix = ordered.where(length > 0)
    prefix = scratch.write(prefix.select("id", "n", F.explode(F.slice("rare", F.lit(1), length.cast("int"))).alias("r")).select("id", "n", F.col("r.token").alias("token")), "prefix")
    other = prefix.select(F.col("id").alias("b"), F.col("n").alias("m"), "token")
    met = prefix.select(F.col("id").alias("a"), "n", "token").join(other, "token").where((F.col("a") < F.col("b")) & (F.least("n", "m") >= F.greatest("n", "m") * F.lit(least)))
    met = met.groupBy("a", "b", "n", "m").agg(F.count("*").alias("common"))
    # the overlap must exceed (n + m) least / (1 + least); a part of a token is left for the rounding of these numbers
    rest = F.ceil(F.greatest("n", "m") * F.lit(least)) - 1
    met = met.where(F.col("common") + rest > (F.col("n") + F.col("m")) * F.lit(least / (1 + least)) - 1e-6).select("a", "b")
    met = met.join(sets.select(F.col("id").alias("a"), F.col("set").alias("s")), "a").join(sets.select(F.col("id").alias("b"), F.col("set").alias("t")), "b")
    pairs = met.select("a", "b", jaccard_thousandths(F.col("s"), F.col("t")).alias("dist")).where(F.col("dist") < most)
    return scratch.write(pairs, "pairs"), classes


def prefix_pairs(df: DataFrame, id_col: str, tokens: Column, most: float) -> DataFrame:
    """(a < b, dist) of all pairs with the Jaccard distance in thousandths below ``most``; exact."""
    pairs, classes = prefix_classes(df, id_col, tokens, most)
    for end in ("a", "b"):
        members = classes.select(F.col("rep").alias(end), F.col("id").alias("own"))
        pairs = pairs.join(members, end, "left").withColumn(end, F.coalesce("own", end)).drop("own")
    equal = classes.select("rep", F.col("id").alias("a")).join(classes.select("rep", F.col("id").alias("b")), "rep").where("a < b")
    between = pairs.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "dist")
    return between.unionByName(equal.select("a", "b", F.lit(0).cast("bigint").alias("dist")))


def prefix_links(df: DataFrame, id_col: str, tokens: Column, most: float) -> DataFrame:
    """Fewer pairs with the same single-linkage hierarchy: those between classes of equal sets, and each class tied to its first record."""
    pairs, classes = prefix_classes(df, id_col, tokens, most)
    return pairs.unionByName(classes.where("rep <> id").select(F.col("rep").alias("a"), F.col("id").alias("b"), F.lit(0).cast("bigint").alias("dist")))


def lsh_pairs(df: DataFrame, id_col: str, tokens: Column, bands: int, rows: int, most: float) -> DataFrame:
    """Approximate pairs by banded minimum hashes; distances are exact, some pairs may be missing."""
    sets = df.select(F.col(id_col).alias("id"), F.array_distinct(F.transform(tokens, lambda t: F.xxhash64(t))).alias("set")).where(F.size("set") > 0)

    def seeded(s: int):
        return lambda t: F.xxhash64(t, F.lit(s))

    minima = F.array(*[F.array_min(F.transform("set", seeded(s))) for s in range(bands * rows)])
    signed = sets.select("id", "set", minima.alias("sig"))
    banded = signed.select("id", F.posexplode(F.array(*[F.xxhash64(F.slice("sig", b * rows + 1, rows)) for b in range(bands)])).alias("band", "key"))
    met = banded.alias("x").join(banded.alias("y"), ["band", "key"]).where("x.id < y.id").select(F.col("x.id").alias("a"), F.col("y.id").alias("b")).distinct()
    met = met.join(sets.select(F.col("id").alias("a"), F.col("set").alias("s")), "a").join(sets.select(F.col("id").alias("b"), F.col("set").alias("t")), "b")
    return met.select("a", "b", jaccard_thousandths(F.col("s"), F.col("t")).alias("dist")).where(F.col("dist") < most)


def range_join_ge(left: DataFrame, high: Column, right: DataFrame, low: Column, width: float, parts: int = 1) -> DataFrame:
    """Pairs with high >= low through buckets of ``width``: whole buckets below by a bucket-level join, the border checked.

    The bucket tables hold distinct buckets only; their pairs are what the answer itself contains. A bucket of the right side is
    dealt into ``parts``, to each of which the rows of the left side are copied.
    """
    a = left.withColumn("h__", high).withColumn("k__", F.floor(F.col("h__") / width).cast("long"))
    b = right.withColumn("l__", low).withColumn("j__", F.floor(F.col("l__") / width).cast("long"))
    b = b.withColumn("part__", F.pmod(F.xxhash64(*right.columns), F.lit(parts)) if parts > 1 else F.lit(0).cast("bigint"))
    keys = a.select("k__").distinct().join(b.select("j__", "part__").distinct(), F.col("k__") >= F.col("j__"))
    return a.join(keys, "k__").join(b, ["j__", "part__"]).where("h__ >= l__").drop("k__", "j__", "h__", "l__", "part__")
