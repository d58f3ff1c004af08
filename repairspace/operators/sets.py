"""Set operations by worlds: each side as its live cells, on which plain set operations are exact."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..knob import Knob
from ..relation import RepairTable
from .ordered import running


def live_cells(t: RepairTable, cells: DataFrame, attrs: list[str]) -> DataFrame:
    """(attrs, t, next): in which elementary intervals a value occurs; ``cells`` must refine the ends of both sides."""
    return in_cells(t.distinct_intervals(*attrs), cells, t.knob).select(*attrs, "t", "next")


def ranked_points(cells: DataFrame, knob: Knob) -> DataFrame:
    """(t, rank): the lower ends of the cells in order, and the top of the range."""
    top = cells.sparkSession.range(1).select(F.lit(float(knob.hi)).alias("t"), F.lit(1).alias("one"))
    return running(cells.select("t", F.lit(1).alias("one")).unionByName(top), "t", ["one"], knob.lo, knob.hi).select("t", F.col("rank__").alias("rank"))


def in_cells(rows: DataFrame, cells: DataFrame, knob: Knob) -> DataFrame:
    """``rows`` (with p_lo and p_hi at ends of cells) once for each cell that they cover: both ends are ranked by equality
    joins and the ranks between them unfolded, so that the work is that of the answer."""
    points = ranked_points(cells, knob)
    low, high = points.select(F.col("t").alias("p_lo"), F.col("rank").alias("a__")), points.select(F.col("t").alias("p_hi"), F.col("rank").alias("b__"))
    each = rows.join(low, "p_lo").join(high, "p_hi").withColumn("rank", F.explode(F.sequence(F.col("a__"), F.col("b__") - 1))).drop("a__", "b__")
    numbered = cells.join(points, "t").select("t", "next", "rank")
    return each.join(numbered, "rank").drop("rank")


def union(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.unionByName(b).distinct()


def intersect(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.intersect(b)


def minus(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.subtract(b)


def union_all(a: RepairTable, b: RepairTable) -> RepairTable:
    """Bag union: the rows of both tables with their own lives; attributes and knobs must agree."""
    if a.attrs != b.attrs or [k.name for k in a.knobs] != [k.name for k in b.knobs]:
        raise ValueError("both sides need the same attributes and knobs")
    both = [c for c in a.df.columns if c in set(b.df.columns)]
    return a.restricted(a.df.select(*both).unionByName(b.df.select(*both)))


def regions(t: RepairTable, attrs: list[str], name: str) -> DataFrame:
    """(attrs, region): the disjoint sorted intervals in which a value occurs."""
    own = t.distinct_intervals(*attrs)
    return own.groupBy(*attrs).agg(F.array_sort(F.collect_list(F.struct(F.col("p_lo").alias("lo"), F.col("p_hi").alias("hi")))).alias(name))


def left_outer(a: RepairTable, b: RepairTable, attrs: list[str]) -> DataFrame:
    """(attrs, matched, region): where a value of ``a`` has a partner in ``b``, and where it is without one."""
    from ..functions import formula as fm

    met = regions(a, attrs, "own").join(regions(b, attrs, "other"), attrs, "left")
    none = F.array().cast("array<struct<lo:double,hi:double>>")
    other = F.coalesce("other", none)
    sides = F.array(F.struct(F.lit(True).alias("matched"), fm.intersect_intervals(F.col("own"), other).alias("region")), F.struct(F.lit(False).alias("matched"), fm.minus_intervals(F.col("own"), other, a.knob).alias("region")))
    return met.select(*attrs, F.explode(sides).alias("s")).select(*attrs, "s.matched", "s.region").where(F.size("region") > 0)
