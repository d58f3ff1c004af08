"""Queries about the repairs: likeliest instance, certain rows, co-clustering, enumeration, conditioning, alternative views."""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence
from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.scratch import Scratch, partitions
from ..relation import RepairTable, UnsupportedForPicks
from .aggregate import aggregate_distribution, cells_of, corner_events, grid_cells, inside, joined_cells, prefix_sums


def list_repairs(t: RepairTable) -> DataFrame:
    """(repair_id, lo, hi, prob): the elementary intervals; each changes the instance of a base table. Ids follow their order."""
    from .ordered import running

    k = t.knob
    cells = running(cells_of(t).withColumn("one", F.lit(1)), "t", ["one"], k.lo, k.hi)
    return cells.select(F.col("rank__").alias("repair_id"), F.col("t").alias("lo"), F.col("next").alias("hi"), k.mass(F.col("t"), F.col("next")).alias("prob"))


def signatures(t: RepairTable, cells: DataFrame, keys: list[str]) -> DataFrame:
    """An order-free mark of the set of rows alive in each cell: count and two wrapped sums of hashes."""
    if t.layout == "flat":
        rows = t.df.select(F.xxhash64(*t.attrs, "ent_id").alias("h"), "p_lo", "p_hi")
        met = cells.join(rows, (F.col("p_lo") <= F.col("lo")) & (F.col("p_hi") >= F.col("hi")), "left")
    else:
        met = cells.join(t.df.select(F.xxhash64(*t.attrs, F.to_json("lineage")).alias("h"), "support"), inside(t), "left")
    return met.groupBy(*keys).agg(F.count("h").alias("n"), F.coalesce(F.bit_xor("h"), F.lit(0)).alias("s1"), F.coalesce(F.bit_xor(F.when(F.col("h").isNotNull(), F.xxhash64("h", F.lit(3)))), F.lit(0)).alias("s2"))


def most_probable_region(t: RepairTable) -> DataFrame:
    """(lo, hi, prob) of the likeliest elementary interval; ties to the smallest lower bound. One row."""
    if t.has_picks:
        raise UnsupportedForPicks("too many merge outcomes")
    cells = list_repairs(t)
    best = F.max(F.struct(F.round("prob", 12).alias("p"), (-F.col("lo")).alias("o"), "lo", "hi", "prob"))
    return cells.agg(best.alias("b")).select("b.lo", "b.hi", "b.prob")


def most_probable_cells(t: RepairTable) -> DataFrame:
    """Cells of the likeliest instance of a table with several knobs: cells with equal live rows are one repair.

    Rows with one box each mark their cells by running sums of a count and two hashes over the grid; others meet all cells.
    """
    if t.has_picks:
        raise UnsupportedForPicks("too many merge outcomes")
    t = t.restricted(Scratch(t.df.sparkSession, "grid").write(t.df.select(*t.attrs, "lineage", "support"), "rows"))
    cells = grid_cells(t)
    keys = [f"c{i}_{e}" for i in range(len(t.knobs)) for e in ("lo", "hi")]
    if (t.df.select(F.max(F.size("support"))).first()[0] or 0) <= 1:
        own = F.xxhash64(*t.attrs, F.to_json("lineage"))
        wide = lambda h: h.cast("decimal(38,0)")
        events = corner_events(t, {"n": F.lit(1).cast("bigint"), "s1": wide(own), "s2": wide(F.xxhash64(own, F.lit(3)))})
        marked = prefix_sums(cells, events, ["n", "s1", "s2"])
    else:
        marked = signatures(t, cells, [*keys, "mass"])
    total = marked.groupBy("n", "s1", "s2").agg(F.sum("mass").alias("prob"), F.min(F.struct(*keys)).alias("first"))
    best = total.agg(F.max_by(F.struct("n", "s1", "s2", "prob"), F.struct(F.round("prob", 12), *[-F.col(f"first.{c}") for c in keys])).alias("b")).select("b.*")
    return marked.join(F.broadcast(best), ["n", "s1", "s2"]).select(*keys, "mass", "prob")


def most_probable_joined(left: RepairTable, right: RepairTable, at_least: tuple[Column, Column]) -> DataFrame:
    """``most_probable_cells`` of the join of two flat tables with left value >= right value, without making its pairs.

    A cell's pairs are marked by sums of products of two random numbers, one of each row: as polynomials in these numbers,
    different sets of pairs differ, so two sums are equal for them with a probability of less than 2^-38, two such marks below 2^-76.
    """
    marked = joined_cells(left, right, at_least, marks=2)
    keys = ["c0_lo", "c0_hi", "c1_lo", "c1_hi"]
    sums = ["n", "s1", "s2"]
    total = marked.groupBy(*sums).agg(F.sum("mass").alias("prob"), F.min(F.struct(*keys)).alias("first"))
    best = total.agg(F.max_by(F.struct(*sums, "prob"), F.struct(F.round("prob", 12), *[-F.col(f"first.{c}") for c in keys])).alias("b")).select("b.*")
    return marked.join(F.broadcast(best), sums).select(*keys, "mass", "prob")


def most_probable_instance(t: RepairTable) -> DataFrame:
    """The rows of the likeliest repair; the region is one broadcast row, found once."""
    if len(t.knobs) > 1:
        cell = most_probable_cells(t).orderBy("c0_lo").limit(1)
        return t.df.join(F.broadcast(cell), inside(t)).select(*t.attrs)
    region = most_probable_region(t).select(F.col("lo").alias("lo__"), F.col("hi").alias("hi__"))
    return t.df.join(F.broadcast(region), (F.col("p_lo") <= F.col("lo__")) & (F.col("p_hi") >= F.col("hi__"))).drop("lo__", "hi__")


def top_repairs(t: RepairTable, k: int) -> DataFrame:
    return list_repairs(t).orderBy(F.round("prob", 12).desc(), "lo").limit(k)


def consistent_rows(t: RepairTable) -> RepairTable:
    """Rows in every repair."""
    return t.alpha_certain(1.0)


def majority_clusters(t: RepairTable, by: str = "prob") -> RepairTable:
    """Clusters with probability 1/2 at least, or in at least half of the repairs."""
    if by == "prob":
        return t.alpha_certain(0.5)
    counted = repair_counts(t)
    return t.restricted(counted.where(2 * F.col("repairs") >= F.col("all_repairs")).drop("repairs", "all_repairs"))


def repair_counts(t: RepairTable) -> DataFrame:
    """Rows with the number of repairs they are in: a difference of the ranks of their bounds."""
    from .aggregate import end_points, lives
    from .ordered import running

    k = t.knob
    points = running(end_points(lives(t, None), k.lo, k.hi).withColumn("one", F.lit(1)), "t", ["one"], k.lo, k.hi).select("t", F.col("rank__").alias("rank"))
    whole = points.agg(F.max("rank").alias("all_repairs"))
    low, high = points.select(F.col("t").alias("p_lo"), F.col("rank").alias("a__")), points.select(F.col("t").alias("p_hi"), F.col("rank").alias("b__"))
    out = t.df.join(low, "p_lo").join(high, "p_hi").crossJoin(F.broadcast(whole))
    return out.withColumn("repairs", F.col("b__") - F.col("a__")).drop("a__", "b__")


def repair_ranks(t: RepairTable) -> DataFrame:
    """Rows with the ranks ``a`` and ``b`` of their bounds: they live in the repairs from a on and below b."""
    from .aggregate import end_points, lives
    from .ordered import running

    k = t.knob
    points = running(end_points(lives(t, None), k.lo, k.hi).withColumn("one", F.lit(1)), "t", ["one"], k.lo, k.hi).select("t", F.col("rank__").alias("rank"))
    low, high = points.select(F.col("t").alias("p_lo"), F.col("rank").alias("a")), points.select(F.col("t").alias("p_hi"), F.col("rank").alias("b"))
    return t.df.join(low, "p_lo").join(high, "p_hi")


def entity_count_range(t: RepairTable) -> DataFrame:
    return aggregate_distribution(t, "count").agg(F.min("value").alias("fewest"), F.max("value").alias("most"))


def space_stats(t: RepairTable) -> DataFrame:
    """Rows and repairs against their bounds: 2n - 1 rows, one repair more than clusters of several records, n rows in a repair."""
    rows = t.df.agg(F.count("*").alias("rows"), F.countDistinct(F.when(F.col("size") == 1, F.col("min_id"))).alias("singles"), F.max("size").alias("largest"), F.count(F.when(F.col("size") > 1, 1)).alias("inner_nodes"))
    return rows.crossJoin(list_repairs(t).agg(F.count("*").alias("repairs"))).select("rows", "largest", "inner_nodes", "repairs")


# -- co-clustering


def covering(t: RepairTable, ids: Sequence[int]) -> DataFrame:
    wanted = F.array(*[F.lit(int(i)).cast("bigint") for i in ids])
    return t.df.where(F.size(F.array_except(wanted, F.col("members"))) == 0)


def cluster_probability(t: RepairTable, ids: Sequence[int], method: str = "scan") -> DataFrame:
    """(prob) that the records are in one cluster.

    scan: the sum over covering rows, which exclude each other. smallest: from the birth of the smallest covering cluster on,
    for hierarchies. ancestor: from stored leaf ranges, the birth of the lowest common node.
    """
    k = t.knob
    if method == "scan":
        return covering(t, ids).agg(F.coalesce(F.sum(k.mass(F.col("p_lo"), F.col("p_hi"))), F.lit(0.0)).alias("prob"))
    if method == "smallest":
        birth = covering(t, ids).agg(F.min(F.struct("size", "p_lo")).alias("b"))
        return birth.select(F.when(F.col("b").isNotNull(), k.mass(F.col("b.p_lo"), F.lit(float(k.hi)))).otherwise(F.lit(0.0)).alias("prob"))
    pairs = t.df.sparkSession.range(1).select(F.lit(0).alias("pair"), F.array(*[F.lit(int(i)).cast("bigint") for i in ids]).alias("ids"))
    return cluster_probabilities(t, pairs).select("prob")


def leaves(t: RepairTable) -> DataFrame:
    """(rec_id, comp_id, pos): the leaf positions of a hierarchical table, stored or from its smallest clusters."""
    if t.leaves is not None:
        return t.leaves
    each = t.df.select("comp_id", "left", "members", "size", F.posexplode("members").alias("k", "rec_id"))
    w = Window.partitionBy("rec_id").orderBy("size")
    first = each.withColumn("rn", F.row_number().over(w)).where("rn = 1")
    return first.select("rec_id", "comp_id", (F.col("left") + F.col("k")).alias("pos"))


def cluster_probabilities(t: RepairTable, pairs: DataFrame) -> DataFrame:
    """(pair, prob) for many record sets (pair, ids): those of one component meet at the lowest node over their leaf range."""
    k = t.knob
    at = pairs.select("pair", F.explode("ids").alias("rec_id")).join(leaves(t), "rec_id", "left")
    span = at.groupBy("pair").agg(F.min("pos").alias("from"), F.max("pos").alias("to"), F.min("comp_id").alias("comp_id"), (F.countDistinct("comp_id") == 1).alias("one"), (F.count("*") == F.count("pos")).alias("known"))
    met = span.join(t.df.select("comp_id", "left", "right", "p_lo"), "comp_id").where("one and known and left <= `from` and right >= to")
    birth = met.groupBy("pair").agg(F.min("p_lo").alias("birth"))
    return span.select("pair").join(birth, "pair", "left").select("pair", F.when(F.col("birth").isNotNull(), k.mass(F.col("birth"), F.lit(float(k.hi)))).otherwise(F.lit(0.0)).alias("prob"))


class StoredHierarchy:
    """A stored single-linkage hierarchy of a line: each record's place, and per component the gaps with their range maxima.

    Two records meet at the greatest gap between their places. Gaps are stored in blocks of BLOCK places with the running
    maxima from both block ends and, for runs of 2^j whole blocks, the greatest gap; so a pair reads two rows of places and at
    most four of maxima, found by equality joins, whatever the size of the component.
    """

    BLOCK = 256

    def __init__(self, spark, path: str, knob):
        self.spark, self.path, self.knob = spark, path, knob

    @classmethod
    def build(cls, df: DataFrame, path: str, *, id_col: str, value: str, knob, block: Sequence[str] = ()) -> None:
        from .linkage import line_rows

        rows = line_rows(df, id_col, value, block, (), float(knob.hi))
        line = Window.partitionBy("comp_id").orderBy(value, id_col)
        rows = rows.select("comp_id", F.col(id_col).alias("rec_id"), (F.row_number().over(line) - 1).cast("bigint").alias("pos"), (F.lead(value).over(line) - F.col(value)).cast("double").alias("gap"))
        rows = rows.withColumn("block", F.floor(F.col("pos") / cls.BLOCK))
        own = Window.partitionBy("comp_id", "block").orderBy("pos")
        # from a place to its block's end, and from the block's start to the gap before a place
        back = F.max("gap").over(own.rowsBetween(0, Window.unboundedFollowing))
        front = F.max("gap").over(own.rowsBetween(Window.unboundedPreceding, -1))
        rows.select("rec_id", "comp_id", "pos", "block", "gap", back.alias("back"), front.alias("front")).write.mode("overwrite").parquet(f"{path}/places")
        places = df.sparkSession.read.parquet(f"{path}/places")
        level = places.groupBy("comp_id", "block").agg(F.max("gap").alias("most")).withColumn("j", F.lit(0))
        width, j = 1, 0
        level.write.mode("overwrite").parquet(f"{path}/runs/part=0")
        longest = level.agg(F.max("block")).first()[0] or 0
        while 2 * width <= longest + 1:
            last = df.sparkSession.read.parquet(f"{path}/runs/part={j}")
            after = last.select("comp_id", (F.col("block") - width).alias("block"), F.col("most").alias("next"))
            j += 1
            last.join(after, ["comp_id", "block"]).select("comp_id", "block", F.greatest("most", "next").alias("most"), F.lit(j).alias("j")).write.mode("overwrite").parquet(f"{path}/runs/part={j}")
            width *= 2

    def probabilities(self, pairs: DataFrame) -> DataFrame:
        """(a, b, prob) that the records of each pair are in one cluster."""
        places, runs = self.spark.read.parquet(f"{self.path}/places"), self.spark.read.parquet(f"{self.path}/runs").drop("part")
        x = places.select(F.col("rec_id").alias("a"), "comp_id", F.col("pos").alias("pa"), F.col("block").alias("ka"), F.col("back").alias("back_a"), F.col("front").alias("front_a"))
        y = places.select(F.col("rec_id").alias("b"), F.col("comp_id").alias("comp_b"), F.col("pos").alias("pb"), F.col("block").alias("kb"), F.col("back").alias("back_b"), F.col("front").alias("front_b"))
        met = pairs.select("a", "b").join(x, "a", "left").join(y, "b", "left")
        swap = F.col("pa") > F.col("pb")
        side = lambda p, q: F.when(swap, F.col(q)).otherwise(F.col(p))
        met = met.select("a", "b", "comp_id", (F.col("comp_id") == F.col("comp_b")).alias("one"), F.least("pa", "pb").alias("lo"), F.greatest("pa", "pb").alias("hi"), F.least("ka", "kb").alias("k0"), F.greatest("ka", "kb").alias("k1"), side("back_a", "back_b").alias("back"), side("front_b", "front_a").alias("front"))
        near = met.where("one and k0 = k1 and lo < hi")
        within = near.join(places.select("comp_id", F.col("block").alias("k0"), "pos", "gap"), ["comp_id", "k0"]).where("pos >= lo and pos < hi").groupBy("a", "b").agg(F.max("gap").alias("meet"))
        far = met.where("one and k0 < k1").withColumn("between", F.col("k1") - F.col("k0") - 1)
        far = far.withColumn("j", F.when(F.col("between") > 0, F.floor(F.log2(F.col("between").cast("double"))).cast("int")))
        run = runs.select("comp_id", F.col("block").alias("at"), "j", "most")
        far = far.withColumn("at", F.explode(F.array_distinct(F.array(F.col("k0") + 1, F.col("k1") - F.pow(F.lit(2.0), F.coalesce("j", F.lit(0))).cast("bigint")))))
        far = far.join(run, ["comp_id", "at", "j"], "left").groupBy("a", "b").agg(F.max(F.greatest("back", "front", "most")).alias("meet"))
        same = met.where("one and lo = hi").select("a", "b", F.lit(float(self.knob.lo)).alias("meet"))
        found = within.unionByName(far).unionByName(same)
        birth = F.greatest("meet", F.lit(float(self.knob.lo)))
        out = pairs.select("a", "b").join(found, ["a", "b"], "left")
        return out.select("a", "b", F.when(F.col("meet") < float(self.knob.hi), self.knob.mass(birth, F.lit(float(self.knob.hi)))).otherwise(F.lit(0.0)).alias("prob"))


class RegionIndex:
    """Stored boxes of a table with several knobs, found by a point: tiles of a grid that grows coarser with the box.

    A box lies in the tiles of the level at which it covers at most two tiles along each axis; a point asks one tile of each
    level, which are folders of the store, so a lookup reads a few small parts of it.

    Boxes of a join whose condition is text have a level for each axis: the tile of a pair is then a tile of its left row along one
    axis and one of its right row along the other. Each axis keeps its rows once for each of their tiles, and the pairs of
    the tiles that hold a point are made when they are asked for, so the store grows with the sides, not with their pairs.
    """

    LEVELS = 6
    #: Parts of a tile of one axis.
    SPREAD = 8

    def __init__(self, spark, path: str):
        import json

        self.spark, self.path = spark, path
        self.meta = json.loads(spark.read.text(f"{path}/axes").first()[0])

    @classmethod
    def build(cls, t: RepairTable, path: str) -> None:
        import json

        axes = [[k.name, float(k.lo), float(k.hi), k.closed] for k in t.knobs]
        if t.product is not None and t.product[0] is t.df:
            _, *sides, on = t.product
            for i, (side, (_, lo, hi, _)) in enumerate(zip(sides, axes, strict=True)):
                rows = side.df.select(*side.attrs, F.col("ent_id").alias("row__"), "p_lo", "p_hi")
                begin, end = (F.col("p_lo") - lo) / (hi - lo), (F.col("p_hi") - lo) / (hi - lo)
                rows = rows.withColumn("level", cls._level(end - begin)).withColumn("t", F.explode(cls._tiles(begin, end)))
                spread = F.pmod(F.xxhash64("row__"), F.lit(cls.SPREAD))
                rows.repartition("level", "t", spread).write.mode("overwrite").partitionBy("level", "t").parquet(f"{path}/axis{i}")
            cls._describe(t, path, {"axes": axes, "attrs": t.attrs, "on": on})
            return
        own = F.col("row_id") if "row_id" in t.df.columns else F.xxhash64(*t.attrs, F.to_json("lineage"))
        rows = t.df.select(*t.attrs, F.explode("support").alias("clause__"), own.alias("row__"))
        share = F.lit(0.0)
        for i, (_, lo, hi, _) in enumerate(axes):
            b = F.get(F.col("clause__.box"), F.lit(i))
            rows = rows.withColumn(f"lo{i}__", (b["lo"] - lo) / (hi - lo)).withColumn(f"hi{i}__", (b["hi"] - lo) / (hi - lo))
            share = F.greatest(share, F.col(f"hi{i}__") - F.col(f"lo{i}__"))
        rows = rows.withColumn("level", cls._level(share))
        for i in range(len(axes)):
            rows = rows.withColumn(f"t{i}", F.explode(cls._tiles(F.col(f"lo{i}__"), F.col(f"hi{i}__"))))
        keys = ["level", "t0"]
        rows.drop(*[f"{e}{i}__" for i in range(len(axes)) for e in ("lo", "hi")]).repartition(*[F.col(k) for k in keys]).sortWithinPartitions(*[f"t{i}" for i in range(1, len(axes))]).write.mode("overwrite").partitionBy(*keys).parquet(f"{path}/rows")
        cls._describe(t, path, {"axes": axes, "attrs": t.attrs})

    @staticmethod
    def _describe(t: RepairTable, path: str, meta: dict) -> None:
        import json

        t.df.sparkSession.range(1).select(F.lit(json.dumps(meta)).alias("value")).coalesce(1).write.mode("overwrite").text(f"{path}/axes")

    @classmethod
    def _level(cls, share: Column) -> Column:
        """At level l there are 2^l tiles along an axis; a share of the range covers two of them at most, but for the last level."""
        return F.greatest(F.lit(0), F.least(F.lit(cls.LEVELS), F.floor(-F.log2(F.greatest(share, F.lit(1e-9)))).cast("int")))

    @staticmethod
    def _tiles(begin: Column, end: Column) -> Column:
        """The tiles of the row's level that meet the interval, in shares of the range."""
        tiles = F.pow(F.lit(2.0), F.col("level"))
        first, last = F.floor(begin * tiles), F.greatest(F.floor(begin * tiles), F.ceil(end * tiles) - 1)
        return F.sequence(first.cast("int"), last.cast("int"))

    @staticmethod
    def _asked(x: float, lo: float, hi: float, level: int) -> list[int]:
        """The tiles of a level to look into: a point on a border belongs to the boxes that end there, too."""
        at = (x - lo) / (hi - lo) * 2**level
        return sorted({min(max(int(at), 0), 2**level - 1), min(max(math.ceil(at) - 1, 0), 2**level - 1)})

    @staticmethod
    def _holds(b_lo: Column, b_hi: Column, x: float, hi: float, closed: str) -> Column:
        at = F.lit(float(x))
        return ((b_lo < at) & (b_hi >= at)) if closed == "right" else ((b_lo <= at) & ((b_hi > at) | ((b_hi == hi) & (at == hi))))

    def _side(self, i: int, x: float) -> DataFrame:
        """The rows of one axis whose interval holds the value, each once."""
        _, lo, hi, closed = self.meta["axes"][i]
        near, border = F.lit(False), False
        for level in range(self.LEVELS + 1):
            tiles = self._asked(x, lo, hi, level)
            near, border = near | (F.col("level") == level) & F.col("t").isin(*tiles), border or len(tiles) > 1
        rows = self.spark.read.parquet(f"{self.path}/axis{i}").where(near & self._holds(F.col("p_lo"), F.col("p_hi"), x, hi, closed))
        return (rows.dropDuplicates(["row__"]) if border else rows).drop("row__", "p_lo", "p_hi", "level", "t")

    def lookup(self, point: dict[str, float]) -> DataFrame:
        """The clean instance at a point of all knobs: the rows one of whose boxes holds it."""
        if "on" in self.meta:
            left, right = (self._side(i, float(point[name])) for i, (name, *_) in enumerate(self.meta["axes"]))
            return left.join(right, F.expr(self.meta["on"])).select(*self.meta["attrs"])
        rows, near, inside = self.spark.read.parquet(f"{self.path}/rows"), F.lit(False), F.lit(True)
        for i, (name, lo, hi, closed) in enumerate(self.meta["axes"]):
            b = F.get(F.col("clause__.box"), F.lit(i))
            inside = inside & self._holds(b["lo"], b["hi"], point[name], hi, closed)
        for level in range(self.LEVELS + 1):
            own = F.col("level") == level
            for i, (name, lo, hi, closed) in enumerate(self.meta["axes"]):
                own = own & F.col(f"t{i}").isin(*self._asked(point[name], lo, hi, level))
            near = near | own
        return rows.where(near & inside).select("row__", *self.meta["attrs"]).dropDuplicates(["row__"]).drop("row__")


def node_depths(t: RepairTable) -> DataFrame:
    """(comp_id, left, right, depth): how many clusters lie around each one of a table over a line.

    A parent begins where its child ends, and of the clusters that begin there it is the last one that starts at or before the
    child. Depths come by pointer doubling: as many rounds as the greatest depth has binary digits, each a join of all clusters.
    """
    scratch = Scratch(t.df.sparkSession, "depths")
    node = F.struct("comp_id", "left", "right")
    nodes = scratch.write(t.df.select(node.alias("node"), "p_lo", "p_hi"), "nodes")
    begins = nodes.select(F.col("p_lo").alias("p"), "node", F.lit(0).alias("kind"))
    events = begins.unionByName(nodes.select(F.col("p_hi").alias("p"), "node", F.lit(1).alias("kind")))
    w = Window.partitionBy("node.comp_id", "p").orderBy("node.left", "kind").rowsBetween(Window.unboundedPreceding, 0)
    met = events.withColumn("up", F.last(F.when(F.col("kind") == 0, F.col("node")), ignorenulls=True).over(w)).where("kind = 1")
    up = F.when(F.col("up.right") >= F.col("node.right"), F.col("up"))
    walks = scratch.write(met.select("node", up.alias("up")).select("node", "up", F.when(F.col("up").isNull(), 0).otherwise(1).cast("bigint").alias("depth")), "walks-0")
    k = 0
    while not walks.where("up is not null").isEmpty():
        k += 1
        on = walks.select(F.col("node").alias("via"), F.col("up").alias("next"), F.col("depth").alias("further"))
        ended = walks.where("up is null")
        moved = walks.where("up is not null").join(on, F.col("up") == F.col("via")).select("node", F.col("next").alias("up"), (F.col("depth") + F.col("further")).alias("depth"))
        walks = scratch.write(ended.unionByName(moved), f"walks-{k}")
        scratch.drop(f"walks-{k - 1}")
    return walks.select("node.comp_id", "node.left", "node.right", "depth")


def ever_together(t: RepairTable, ids: Sequence[int]) -> DataFrame:
    return covering(t, ids).agg((F.count("*") > 0).alias("together"))


def together_share(t: RepairTable, ids: Sequence[int]) -> DataFrame:
    """(repairs, share): in how many repairs the records share a cluster."""
    counted = t.restricted(repair_counts(t))
    total = list_repairs(t).agg(F.count("*").alias("all_repairs"))
    own = covering(counted, ids).agg(F.coalesce(F.sum("repairs"), F.lit(0)).cast("bigint").alias("repairs"))
    return own.crossJoin(total).select("repairs", (F.col("repairs") / F.col("all_repairs")).alias("share"))


def condition(t: RepairTable, must: Sequence[tuple[int, int]] = (), cannot: Sequence[tuple[int, int]] = (), where_cell: tuple[float, float] | None = None, largest: tuple[str, str, float] | None = None) -> RepairTable:
    """The space given constraints: pairs together or apart, the knob in an interval, or (attributes of the least and greatest
    value, bound) no cluster wider than a bound. Supports are cut, the density rescaled; one pass finds all heights."""
    lo, hi = (t.knob.lo, t.knob.hi) if where_cell is None else where_cell
    # all heights in one pass: the least birth of a cluster that holds a pair
    asked = [*must, *cannot]
    if asked or largest:
        births = [F.min(F.when(F.array_contains("members", F.lit(int(a)).cast("bigint")) & F.array_contains("members", F.lit(int(b)).cast("bigint")), F.col("p_lo"))).alias(f"h{i}") for i, (a, b) in enumerate(asked)]
        if largest:
            births.append(F.min(F.when(F.col(largest[1]) - F.col(largest[0]) > largest[2], F.col("p_lo"))).alias("wide"))
        found = (t.with_members() if asked else t).df.agg(*births).first()
        heights = [float(t.knob.hi) if found[f"h{i}"] is None else found[f"h{i}"] for i in range(len(asked))]
        lo, hi = max([lo, *heights[: len(must)]]), min([hi, *heights[len(must) :], *([found["wide"]] if largest and found["wide"] is not None else [])])
    if not lo < hi:
        raise ValueError("no repair satisfies the constraints")
    rows = t.df.withColumn("p_lo", F.greatest("p_lo", F.lit(float(lo)))).withColumn("p_hi", F.least("p_hi", F.lit(float(hi)))).where("p_lo < p_hi")
    return replace(t, df=rows, knobs=[t.knob.condition([(lo, hi)])])


# -- other representations


def materialize_repairs(t: RepairTable, max_rows: int = 10_000_000) -> DataFrame:
    """(repair_id, prob, ent_id, rec_id) of every repair; refused beyond ``max_rows``."""
    size = repair_counts(t).agg(F.sum(F.col("size") * F.col("repairs"))).first()[0] or 0
    if size > max_rows:
        raise ValueError(f"{size} rows; query the repair table instead")
    return worlds(t, "ent_id", "members").select("repair_id", "prob", "ent_id", F.explode("members").alias("rec_id"))


def worlds(t: RepairTable, *columns: str) -> DataFrame:
    """(repair_id, prob, columns): the rows of every repair of a table with one knob."""
    from .sets import in_cells

    cells = list_repairs(t).select(F.col("lo").alias("t"), F.col("hi").alias("next"), "repair_id", "prob")
    met = in_cells(t.df.select(*columns, "p_lo", "p_hi"), cells.select("t", "next"), t.knob)
    return met.join(cells.select("t", "repair_id", "prob"), "t").select("repair_id", "prob", *columns)


def run_in_worlds(t: RepairTable, columns: list[str], query) -> DataFrame:
    """The meaning of a query over a repair table, executed: ``query(rows, key)`` runs in every repair, told apart by ``key``.

    Returns the query's rows with the ``prob`` of their repair. Quadratic; for checks of the other algorithms.
    """
    out = query(worlds(t, *columns), "repair_id")
    return out.join(list_repairs(t).select("repair_id", "prob"), "repair_id")


def restore_repairs(t: RepairTable, at: Sequence[float]) -> DataFrame:
    """(x, ent_id, members) of the repairs at knob values: a table gives back every result that it was made from."""
    points = F.explode(F.array(*[F.lit(float(x)) for x in at])).alias("x")
    rows = t.with_members().df.select(points, "ent_id", "members", "p_lo", "p_hi")
    return rows.where((F.col("p_lo") <= F.col("x")) & (F.col("x") < F.col("p_hi"))).select("x", "ent_id", "members")


#: Places of a line in one array of ids, and rectangles of places in one output batch.
CHUNK, RECTANGLES = 256, 65_536


def place_rectangles(left: np.ndarray, right: np.ndarray, w: np.ndarray) -> Iterator[tuple[int, int, int, int, float]]:
    """(a1, a2, b1, b2, weight): each pair of places that some of the nested clusters [left, right] holds is in one rectangle [a1, a2] x [b1, b2].

    The weight is that of all clusters around the pair. Equal ranges (a1 = b1) stand for the pairs within the range.
    """
    order = np.lexsort((-right, left))
    around: list[list] = []  # open clusters: first place, last place, weight with those around, next place that no child holds

    def held(node: list, a: int, b: int, child: bool) -> Iterator[tuple[int, int, int, int, float]]:
        # a child's places or a run of single ones, against what lies before them and, for a run, among themselves
        if a > node[0]:
            yield node[0], a - 1, a, b, node[2]
        if not child and b > a:
            yield a, b, a, b, node[2]

    def close(node: list) -> Iterator[tuple[int, int, int, int, float]]:
        if node[3] <= node[1]:
            yield from held(node, node[3], node[1], False)

    for a, b, own in zip(left[order].tolist(), right[order].tolist(), w[order].tolist(), strict=True):
        while around and around[-1][1] < a:
            yield from close(around.pop())
        above = 0.0
        if around:
            top = around[-1]
            above = top[2]
            if top[3] < a:
                yield from held(top, top[3], a - 1, False)
            yield from held(top, a, b, True)
            top[3] = b + 1
        around.append([a, b, above + own, a])
    while around:
        yield from close(around.pop())


def chunk_rectangles(comp: int, rectangles: Iterator[tuple[int, int, int, int, float]], size: int) -> Iterator[tuple[int, int, int, int, int, int, int, bool, float]]:
    """(comp_id, ka, a1, na, kb, b1, nb, within, weight): rectangles cut at the borders of chunks of places; a1 and b1 count inside the chunk."""
    for a1, a2, b1, b2, w in rectangles:
        same = a1 == b1
        for ka in range(a1 // size, a2 // size + 1):
            x1, x2 = max(a1 - ka * size, 0), min(a2 - ka * size, size - 1)
            for kb in range(ka if same else b1 // size, b2 // size + 1):
                y1, y2 = max(b1 - kb * size, 0), min(b2 - kb * size, size - 1)
                yield comp, ka, x1, x2 - x1 + 1, kb, y1, y2 - y1 + 1, same and ka == kb, w


RECTANGLE = "comp_id long, ka long, a1 int, na int, kb long, b1 int, nb int, within boolean, w double"


def _rectangle_batches(size: int):
    kinds = pa.schema([("comp_id", pa.int64()), ("ka", pa.int64()), ("a1", pa.int32()), ("na", pa.int32()), ("kb", pa.int64()), ("b1", pa.int32()), ("nb", pa.int32()), ("within", pa.bool_()), ("w", pa.float64())])

    def batch(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), kinds, strict=True)], schema=kinds)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        # a partition's clusters are four numbers each; pairs of places are never held
        table = pa.Table.from_batches(held)
        comp, left, right, w = (table.column(c).to_numpy() for c in ("comp_id", "left", "right", "w"))
        order = np.argsort(comp, kind="stable")
        borders = np.flatnonzero(np.r_[True, np.diff(comp[order]) != 0, True])
        rows: list[tuple] = []
        for i, j in zip(borders[:-1].tolist(), borders[1:].tolist(), strict=True):
            own = order[i:j]
            for row in chunk_rectangles(int(comp[own[0]]), place_rectangles(left[own], right[own], w[own]), size):
                rows.append(row)
                if len(rows) >= RECTANGLES:
                    yield batch(rows)
                    rows = []
        if rows:
            yield batch(rows)

    return cut


def _frequency_of_places(rows: DataFrame, places: DataFrame, freq: Column) -> DataFrame:
    """(a, b, freq), a column of the weight ``w`` that is made once for each rectangle, from clusters as ranges of places (comp_id, left, right, w): ids meet in rectangles of chunks, no pair is grouped or shuffled."""
    scratch = Scratch(rows.sparkSession, "frequency")
    chunks = places.withColumn("k", F.floor(F.col("pos") / CHUNK)).groupBy("comp_id", "k").agg(F.array_sort(F.collect_list(F.struct("pos", "rec_id"))).alias("own"))
    chunks = scratch.write(chunks.select("comp_id", "k", F.col("own.rec_id").alias("ids")), "chunks")
    cut = rows.select("comp_id", "left", "right", F.col("w").cast("double").alias("w")).repartition("comp_id").mapInArrow(_rectangle_batches(CHUNK), RECTANGLE)
    # one component's rectangles come from one task and are dealt over all
    cut = scratch.write(cut.repartition(partitions(rows.sparkSession)), "rectangles")
    met = cut.join(chunks.select("comp_id", F.col("k").alias("ka"), F.col("ids").alias("x")), ["comp_id", "ka"])
    met = met.select("comp_id", "kb", "b1", "nb", "within", freq.alias("freq"), F.slice("x", F.col("a1") + 1, F.col("na")).alias("x"))
    met = met.join(chunks.select("comp_id", F.col("k").alias("kb"), F.col("ids").alias("y")), ["comp_id", "kb"])
    met = met.select("within", "freq", "x", F.slice("y", F.col("b1") + 1, F.col("nb")).alias("y")).repartition(partitions(rows.sparkSession))
    each = met.select("within", "freq", "y", F.explode("x").alias("x")).select("within", "freq", "x", F.explode("y").alias("y"))
    return each.where(~F.col("within") | (F.col("x") < F.col("y"))).select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), "freq")


def pair_frequency(t: RepairTable, weight: str = "prob", places: DataFrame | None = None, digits: int | None = None) -> DataFrame:
    """(a, b, freq): how often two records are together, by probability or by the share of repairs. A lossy view.

    With ``places`` (rec_id, comp_id, pos) of a table over a line, members are not needed and pairs are made once, in bounded parts.
    """
    rounded = lambda x: x if digits is None else F.round(x, digits)
    if weight == "prob":
        rows = t.df.where("size > 1").withColumn("w", t.probability()).withColumn("of", F.lit(1.0))
    else:
        counted = repair_counts(t)
        rows = counted.where("size > 1").withColumn("w", F.col("repairs").cast("double")).withColumn("of", F.col("all_repairs").cast("double"))
    if places is not None:
        whole = F.lit(1.0) if weight == "prob" else F.lit(float(rows.agg(F.max("of")).first()[0] or 1))
        return _frequency_of_places(rows, places, rounded(F.col("w") / whole))
    one = rows.select("ent_id", (F.col("w") / F.col("of")).alias("w"), F.explode("members").alias("a"), "members")
    pairs = one.select("a", F.explode(F.filter("members", lambda m: m > F.col("a"))).alias("b"), "w")
    return pairs.groupBy("a", "b").agg(rounded(F.sum("w")).alias("freq"))


class LazySpace:
    """Nothing stored: the records, the algorithm and the knob; every request clusters anew (the baseline of extraction)."""

    def __init__(self, records: DataFrame, algorithm, knob):
        self.records, self.algorithm, self.knob = records, algorithm, knob

    def at(self, x: float) -> DataFrame:
        if not self.knob.lo <= x <= self.knob.hi:
            raise ValueError("outside the knob's range")
        return self.algorithm(self.records, x)


# -- isolated matching, the contrast


def pair_match_probability(pairs: DataFrame, weights: dict[str, tuple[float, float]], prior: float) -> DataFrame:
    """(a, b, prob, further columns) from agreements alone: log likelihood ratios of m and u shares; each pair on its own."""
    score = F.lit(math.log(prior / (1 - prior)))
    for c, (m, u) in weights.items():
        score = score + F.when(F.col(c), F.lit(math.log(m / u))).otherwise(F.lit(math.log((1 - m) / (1 - u))))
    return pairs.select(*[c for c in pairs.columns if c not in weights], (1 / (1 + F.exp(-score))).alias("prob"))


def _open_triples(a: np.ndarray, b: np.ndarray, likely: np.ndarray, above: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(a, b, c) of the triples of one block, in parts; only the block's pairs and one part are held."""
    ids, place = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = place[: len(a)], place[len(a) :]

    def lists(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return np.searchsorted(np.sort(src), np.arange(len(ids) + 1)), dst[np.argsort(src, kind="stable")]

    start, near = lists(np.concatenate([x[likely], y[likely]]), np.concatenate([y[likely], x[likely]]))
    first, known = lists(x[above], y[above])
    degree, mark = np.diff(start), np.full(len(ids), -1)
    out: list[tuple[np.ndarray, ...]] = []
    for i in range(len(ids)):
        mark[known[first[i] : first[i + 1]]] = i
        middle = near[start[i] : start[i + 1]]
        each = degree[middle]
        upto = np.cumsum(each)
        other = near[np.arange(upto[-1] if len(upto) else 0) + np.repeat(start[middle] - upto + each, each)]
        keep = np.flatnonzero((other > i) & (mark[other] != i))
        out.append((np.full(len(keep), ids[i]), ids[np.repeat(middle, each)[keep]], ids[other[keep]]))
        if sum(len(o[0]) for o in out) >= 200_000 or len(out) >= 1_000:
            yield tuple(np.concatenate(c) for c in zip(*out, strict=True))
            out = []
    if out:
        yield tuple(np.concatenate(c) for c in zip(*out, strict=True))


def _triple_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: list[pa.RecordBatch] = []

    def done() -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(held)
        for part in _open_triples(*(table.column(c).to_numpy() for c in ("a", "b", "likely", "above"))):
            if len(part[0]):
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in part], ["a", "b", "c"])

    for batch in batches:
        block = batch.column("block").to_numpy()
        cuts = [0, *(np.flatnonzero(block[1:] != block[:-1]) + 1).tolist(), len(block)]
        for lo, hi in zip(cuts, cuts[1:], strict=False):
            if hi > lo:
                if held and held[-1].column("block")[-1].as_py() != block[lo]:
                    yield from done()
                    held = []
                held.append(batch.slice(lo, hi - lo))
    if held:
        yield from done()


def inconsistent_triples(probs: DataFrame, high: float, low: float, within: str | None = None) -> DataFrame:
    """(a, b, c): two likely pairs whose third is unlikely (or no candidate at all).

    ``within`` names a long column that all pairs of a record share; then only pairs are shuffled, to one task for each of its
    values, and triples are made there. Without it triples meet the pairs in a join.
    """
    if within is not None:
        told = probs.select(F.col(within).alias("block"), F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b"), (F.col("prob") >= high).alias("likely"), (F.col("prob") > low).alias("above")).where("likely or above")
        return told.repartition("block").sortWithinPartitions("block").mapInArrow(_triple_batches, "a long, b long, c long")
    likely = probs.where(F.col("prob") >= high)
    both = likely.select("a", "b").unionByName(likely.select(F.col("b").alias("a"), F.col("a").alias("b")))
    paths = both.select(F.col("a").alias("m"), F.col("b").alias("x")).join(both.select(F.col("a").alias("m"), F.col("b").alias("y")), "m").where("x < y")
    third = probs.select(F.col("a").alias("x"), F.col("b").alias("y"), "prob")
    return paths.join(third, ["x", "y"], "left").where(F.coalesce("prob", F.lit(0.0)) <= low).select(F.col("x").alias("a"), F.col("m").alias("b"), F.col("y").alias("c"))


def pairwise_precision_recall(clusters: DataFrame, truth: DataFrame) -> DataFrame:
    """(precision, recall) of pairs from sizes only: (id, cluster_id) against (id, truth_id)."""
    pairs = lambda n: F.sum(n * (n - 1) / 2)
    both = clusters.join(truth, "id")
    count = F.col("n")
    hit = both.groupBy("cluster_id", "truth_id").agg(F.count("*").alias("n")).agg(pairs(count).alias("hit"))
    said = both.groupBy("cluster_id").agg(F.count("*").alias("n")).agg(pairs(count).alias("said"))
    real = both.groupBy("truth_id").agg(F.count("*").alias("n")).agg(pairs(count).alias("real"))
    return hit.crossJoin(said).crossJoin(real).select(F.coalesce(F.col("hit") / F.nullif("said", F.lit(0.0)), F.lit(1.0)).alias("precision"), F.coalesce(F.col("hit") / F.nullif("real", F.lit(0.0)), F.lit(1.0)).alias("recall"))


def all_partitions(ids: Sequence[int]) -> list[list[list[int]]]:
    """Every repair of at most eight records, the unrestricted space; for tests and small explanations only."""
    if len(ids) > 8:
        raise ValueError("the number of partitions is exponential; at most eight records")
    if not ids:
        return [[]]
    first, rest = ids[0], list(ids[1:])
    out = []
    for p in all_partitions(rest):
        out.append([[first], *p])
        out += [[*p[:i], [first, *c], *p[i + 1 :]] for i, c in enumerate(p)]
    return out
