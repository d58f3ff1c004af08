"""Aggregates over repair tables as distributions: four strategies with one answer.

cells: every elementary interval is joined with its rows (quadratic; the baseline). sweep: signed states at both ends of each
life and running sums, for sums and counts. dyadic: each life is cut into at most 2 log m aligned nodes of the cell ranks, states meet
at the nodes, and each cell merges the states of its ancestors; for any mergeable state. grid: boxes over several knobs.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.scratch import Scratch
from ..relation import RepairTable, UnsupportedForPicks
from .ordered import running, with_next

MAX_CELLS = 4_000_000


@dataclass(frozen=True)
class StateAlgebra:
    """Partial states: a column per component (from the expression), how components merge, and the final value.

    Users give their own: any merge that is associative and commutative works with dyadic nodes and cells; a sum whose
    states can be taken back may say ``invertible`` and is swept.
    """

    init: dict[str, Callable[[Column], Column]]
    merge: dict[str, Callable[[str], Column]]
    finalize: Callable[[dict[str, Column]], Column]
    invertible: bool = False


def _one(x: Column) -> Column:
    return F.when(x.isNotNull(), F.lit(1).cast("bigint")).otherwise(F.lit(0).cast("bigint"))


def _zero(x: Column) -> Column:
    return F.coalesce(x, F.lit(0))


ALGEBRAS = {
    "count": StateAlgebra({"n": _one}, {"n": F.sum}, lambda s: F.coalesce(s["n"], F.lit(0).cast("bigint")), True),
    "sum": StateAlgebra({"n": _one, "s": _zero}, {"n": F.sum, "s": F.sum}, lambda s: F.when(s["n"] > 0, s["s"]), True),
    "avg": StateAlgebra({"n": _one, "s": _zero}, {"n": F.sum, "s": F.sum}, lambda s: F.when(s["n"] > 0, s["s"] / s["n"]), True),
    "var": StateAlgebra(
        {"n": _one, "s": _zero, "q": lambda x: _zero(x * x)}, {"n": F.sum, "s": F.sum, "q": F.sum},
        lambda s: F.when(s["n"] > 0, F.greatest(s["q"] / s["n"] - (s["s"] / s["n"]) * (s["s"] / s["n"]), F.lit(0.0))), True,
    ),
    "min": StateAlgebra({"m": lambda x: x}, {"m": F.min}, lambda s: s["m"]),
    "max": StateAlgebra({"m": lambda x: x}, {"m": F.max}, lambda s: s["m"]),
    # exact: states are sets of values; for attributes with few values
    "count_distinct": StateAlgebra(
        {"d": lambda x: F.when(x.isNotNull(), F.array(x))}, {"d": lambda c: F.array_distinct(F.flatten(F.collect_list(c)))}, lambda s: F.coalesce(F.size(s["d"]), F.lit(0)).cast("bigint"),
    ),
}


def algebra(agg: str | StateAlgebra) -> StateAlgebra:
    return agg if isinstance(agg, StateAlgebra) else ALGEBRAS[agg]


def lives(t: RepairTable, expr: Column | None) -> DataFrame:
    """(x, lo, hi): the expression of each row and its disjoint lives over the one knob."""
    if t.has_picks:
        raise UnsupportedForPicks("use expected_agg or sample_distribution")
    x = F.lit(1).cast("bigint") if expr is None else expr
    if t.layout == "flat":
        return t.df.select(x.alias("x"), F.col("p_lo").alias("lo"), F.col("p_hi").alias("hi"))
    from ..functions.formula import normalised_intervals

    t.knob  # one knob only
    return t.df.select(x.alias("x"), F.explode(normalised_intervals(F.col("support"))).alias("i")).select("x", "i.lo", "i.hi")


def end_points(rows: DataFrame, lo: float, hi: float) -> DataFrame:
    """Distinct ends with those of the range, which rows need not span after a selection."""
    ends = rows.select(F.explode(F.array(F.col("lo"), F.col("hi"), F.lit(float(lo)), F.lit(float(hi)))).alias("t"))
    rim = rows.sparkSession.range(1).select(F.explode(F.array(F.lit(float(lo)), F.lit(float(hi)))).alias("t"))
    return ends.unionByName(rim).where(F.col("t").between(float(lo), float(hi))).distinct()


def cells_of(t: RepairTable, rows: DataFrame | None = None) -> DataFrame:
    """(t, next): the elementary intervals."""
    k = t.knob
    return with_next(end_points(lives(t, None) if rows is None else rows, k.lo, k.hi), "t", k.lo, k.hi).where("next is not null")


def _states(rows: DataFrame, a: StateAlgebra, keys: list) -> DataFrame:
    return rows.groupBy(*keys).agg(*[a.merge[c](c).alias(c) for c in a.init])


def _distribution(cells: DataFrame, t: RepairTable, a: StateAlgebra, scale: int) -> DataFrame:
    value = a.finalize({c: F.col(c) for c in a.init}).alias("value")
    out = cells.select(value, t.knob.mass(F.col("t"), F.col("next")).alias("p"))
    if dict(out.dtypes)["value"] == "double":
        out = out.withColumn("value", F.round("value", scale))
    return out.groupBy("value").agg(F.sum("p").alias("prob"))


def aggregate_distribution(t: RepairTable, agg: str | StateAlgebra = "count", expr: Column | None = None, strategy: str = "auto", scale: int = 6) -> DataFrame:
    """(value, prob) of an aggregate over all repairs; the empty instance counts (null for all aggregates but count)."""
    a = algebra(agg)
    if len(t.knobs) > 1:
        return grid_distribution(t, a, expr, scale)
    if strategy == "auto":
        strategy = "sweep" if a.invertible else "dyadic"
    k, rows = t.knob, lives(t, expr)
    states = rows.select("lo", "hi", *[f(F.col("x")).alias(c) for c, f in a.init.items()])
    if strategy == "cells":
        cells = cells_of(t, rows)
        met = cells.join(states, (F.col("lo") <= F.col("t")) & (F.col("hi") >= F.col("next")), "left")
        return _distribution(_states(met, a, ["t", "next"]), t, a, scale)
    if strategy == "sweep":
        if not a.invertible:
            raise ValueError("sweep needs an aggregate whose states can be taken back")
        events = states.select(F.explode(F.array(*[F.struct(F.col(e).alias("t"), *[(F.col(c) * s).alias(c) for c in a.init]) for e, s in (("lo", 1), ("hi", -1))])).alias("e")).select("e.*")
        rim = end_points(rows, k.lo, k.hi).select("t", *[F.lit(0).cast(dict(events.dtypes)[c]).alias(c) for c in a.init])
        # events of one point meet before any order is needed
        events = events.unionByName(rim).groupBy("t").agg(*[F.sum(c).alias(c) for c in a.init])
        at = running(events, "t", list(a.init), k.lo, k.hi).drop("rank__")
        cells = with_next(at, "t", k.lo, k.hi).where("next is not null").where((F.col("t") >= k.lo) & (F.col("next") <= k.hi))
        return _distribution(cells, t, a, scale)
    if strategy != "dyadic":
        raise ValueError(f"unknown strategy {strategy}")
    points = running(end_points(rows, k.lo, k.hi).withColumn("one", F.lit(1)), "t", ["one"], k.lo, k.hi).select("t", F.col("rank__").alias("rank"))
    ranked = states.join(points.withColumnsRenamed({"t": "lo", "rank": "a__"}), "lo").join(points.withColumnsRenamed({"t": "hi", "rank": "b__"}), "hi")
    levels = F.sequence(F.lit(0), F.lit(40))

    def node(side: str):
        # at level l the block that starts at ceil(a / 2^l) is taken if odd, and that before floor(b / 2^l) if that is odd
        def of(level: Column) -> Column:
            step = F.expr("1L") * F.pow(F.lit(2.0), level).cast("bigint")
            low, high = F.ceil(F.col("a__") / step).cast("bigint"), F.floor(F.col("b__") / step).cast("bigint")
            take = (low < high) & ((low % 2 == 1) if side == "a" else (high % 2 == 1))
            pos = low if side == "a" else high - 1
            return F.when(take, F.struct(level.alias("level"), pos.alias("pos")))

        return of

    # the two sides may name one block: kept once by the set union
    found = F.array_union(F.transform(levels, node("a")), F.transform(levels, node("b")))
    nodes = ranked.select(F.explode(F.filter(found, lambda n: n.isNotNull())).alias("node__"), *a.init).select("node__.level", "node__.pos", *a.init)
    nodes = _states(nodes, a, ["level", "pos"])
    cells = with_next(points, "t", k.lo, k.hi).where("next is not null")
    above = cells.select("t", "next", F.explode(F.transform(levels, lambda level: F.struct(level.alias("level"), F.floor(F.col("rank") / F.pow(F.lit(2.0), level)).cast("bigint").alias("pos")))).alias("node__")).select("t", "next", "node__.level", "node__.pos")
    met = above.join(nodes, ["level", "pos"], "left")
    return _distribution(_states(met, a, ["t", "next"]), t, a, scale)


def grid_cells(t: RepairTable) -> DataFrame:
    """Cells over all knobs of a nested table: c0_lo, c0_hi, c1_lo, ... and ``mass``; their number is checked first."""
    boxes = t.df.select(F.explode("support").alias("c"))
    out, count = None, 1
    for i, k in enumerate(t.knobs):
        rows = boxes.select(F.get(F.col("c.box"), F.lit(i)).alias("b")).select("b.lo", "b.hi")
        axis = with_next(end_points(rows, k.lo, k.hi), "t", k.lo, k.hi).where("next is not null").select(F.col("t").alias(f"c{i}_lo"), F.col("next").alias(f"c{i}_hi"))
        count *= axis.count()
        if count > MAX_CELLS:
            raise ValueError(f"more than {MAX_CELLS} cells; use sample_distribution")
        out = axis if out is None else out.crossJoin(axis)
    mass = F.lit(1.0)
    for i, k in enumerate(t.knobs):
        mass = mass * k.mass(F.col(f"c{i}_lo"), F.col(f"c{i}_hi"))
    return out.withColumn("mass", mass)


def inside(t: RepairTable, support: str = "support") -> Column:
    """Does a row's region cover the cell of the same joined row?"""

    def covers(c: Column) -> Column:
        out = F.lit(True)
        for i in range(len(t.knobs)):
            b = F.get(c["box"], F.lit(i))
            out = out & (b["lo"] <= F.col(f"c{i}_lo")) & (b["hi"] >= F.col(f"c{i}_hi"))
        return out

    return F.exists(support, covers)


def corner_events(t: RepairTable, states: dict[str, Column]) -> DataFrame:
    """Signed states at the corners of the rows' only boxes: a box adds at its lower corner and takes back beyond its ends."""
    corners = list(itertools.product(*[(("lo", 1), ("hi", -1))] * len(t.knobs)))
    rows = t.df.select(F.get("support", F.lit(0))["box"].alias("b__"), *[s.alias(c) for c, s in states.items()])
    each = [F.struct(*[F.get("b__", F.lit(i))[e].alias(f"c{i}_lo") for i, (e, _) in enumerate(own)], *[(F.col(c) * math.prod(s for _, s in own)).alias(c) for c in states]) for own in corners]
    keys = [f"c{i}_lo" for i in range(len(t.knobs))]
    return rows.select(F.explode(F.array(*each)).alias("e")).select("e.*").groupBy(*keys).agg(*[F.sum(c).alias(c) for c in states])


def prefix_sums(cells: DataFrame, events: DataFrame, sums: list[str]) -> DataFrame:
    """Cells with the sums of all events at or below their lower corner: one window for each axis, partitioned by the others."""
    keys = [c for c in cells.columns if c.endswith("_lo")]
    out = cells.join(events, keys, "left")
    for k in keys:
        others = [F.col(c) for c in keys if c != k] or [F.lit(0)]
        w = Window.partitionBy(*others).orderBy(k).rowsBetween(Window.unboundedPreceding, 0)
        out = out.select(*cells.columns, *[F.coalesce(F.sum(c).over(w), F.lit(0)).alias(c) for c in sums])
    return out


def grid_distribution(t: RepairTable, a: StateAlgebra, expr: Column | None, scale: int) -> DataFrame:
    """Aggregates over results with several knobs, by cells; the number of cells is checked before anything is joined.

    With an invertible state and one box for each row, the corners of boxes are signed events and cells their running sums
    along one axis after the other.
    """
    if t.has_picks:
        raise UnsupportedForPicks("use expected_agg or sample_distribution")
    x = F.lit(1).cast("bigint") if expr is None else expr
    # written: axes, corners and the number of boxes are all read from it, and the query behind it runs once
    t = t.restricted(Scratch(t.df.sparkSession, "grid").write(t.df.select("support", x.alias("x")), "rows"))
    x = F.col("x")
    cells = grid_cells(t)
    keys = [f"c{i}_{e}" for i in range(len(t.knobs)) for e in ("lo", "hi")]
    single = t.df.select(F.max(F.size("support"))).first()[0] or 0
    if a.invertible and single <= 1:
        events = corner_events(t, {c: f(x) for c, f in a.init.items()})
        states = prefix_sums(cells, events, list(a.init))
    else:
        rows = t.df.select("support", *[f(x).alias(c) for c, f in a.init.items()])
        states = _states(cells.join(rows, inside(t), "left"), a, [*keys, "mass"])
    out = states.select(a.finalize({c: F.col(c) for c in a.init}).alias("value"), "mass")
    if dict(out.dtypes)["value"] == "double":
        out = out.withColumn("value", F.round("value", scale))
    return out.groupBy("value").agg(F.sum("mass").alias("prob"))


def joined_cells(left: RepairTable, right: RepairTable, at_least: tuple[Column, Column], marks: int = 0) -> DataFrame:
    """Cells of the join of two flat tables over different knobs with left value >= right value: their pairs are counted, not made.

    ``n`` is the number of pairs alive in a cell; ``s1``, ``s2``, ... are sums over these pairs of products of random numbers of 40
    bits, one of each row. A corner along the right knob has running sums over the right values; a left row reads them at its own
    value. So work grows with the left rows (and the right ones) times the distinct bounds of the right knob.
    """
    if left.layout != "flat" or right.layout != "flat" or left.has_picks or right.has_picks or left.knob.name == right.knob.name:
        raise ValueError("counted joins need flat tables over two knobs, without merge outcomes")
    scratch = Scratch(left.df.sparkSession, "joined")
    sums = ["n", *[f"s{i}" for i in range(1, marks + 1)]]
    # decimals: sums of products of two such numbers fit for 2^46 pairs, and an overflow is an error
    own = lambda: [F.lit(1).cast("decimal(1,0)").alias("n"), *[F.pmod(F.xxhash64("ent_id", F.lit(i)), F.lit(1 << 40)).cast("decimal(13,0)").alias(f"s{i}") for i in range(1, marks + 1)]]

    def written(t: RepairTable, value: Column, name: str) -> DataFrame:
        return scratch.write(t.df.select(value.alias("x"), F.col("p_lo").alias("lo"), F.col("p_hi").alias("hi"), *own()).where("x is not null"), name)

    a, b = written(left, at_least[0], "left"), written(right, at_least[1], "right")
    # rows without a partner make no corners
    most, least = a.agg(F.max("x")).first()[0], b.agg(F.min("x")).first()[0]
    a, b = a.where(F.col("x") >= F.lit(least)), b.where(F.col("x") <= F.lit(most))
    out, count = None, 1
    for i, (k, rows) in enumerate(((left.knob, a), (right.knob, b))):
        axis = scratch.write(with_next(end_points(rows, k.lo, k.hi), "t", k.lo, k.hi).where("next is not null").select(F.col("t").alias(f"c{i}_lo"), F.col("next").alias(f"c{i}_hi")), f"axis{i}")
        count *= axis.count()
        if count > MAX_CELLS:
            raise ValueError(f"more than {MAX_CELLS} cells; use sample_distribution")
        out = axis if out is None else out.crossJoin(axis)
    cells = out.withColumn("mass", left.knob.mass(F.col("c0_lo"), F.col("c0_hi")) * right.knob.mass(F.col("c1_lo"), F.col("c1_hi")))

    def corners(rows: DataFrame, name: str) -> DataFrame:
        each = F.explode(F.array(*[F.struct(F.col(e).alias(name), F.lit(s).alias("sign")) for e, s in (("lo", 1), ("hi", -1))])).alias("e")
        signed = rows.select("x", *sums, each).select("x", f"e.{name}", *[(F.col(c) * F.col("e.sign").cast("decimal(1,0)")).alias(c) for c in sums])
        return signed.groupBy("x", name).agg(*[F.sum(c).cast("decimal(38,0)").alias(c) for c in sums])

    along, across = corners(a, "c0_lo"), corners(b, "c1_lo")
    asked = along.select("x").distinct().crossJoin(across.select("c1_lo").distinct())
    both = across.select("x", "c1_lo", *sums, F.lit(0).alias("ask")).unionByName(asked.select("x", "c1_lo", *[F.lit(0).cast("decimal(38,0)").alias(c) for c in sums], F.lit(1).alias("ask")))
    w = Window.partitionBy("c1_lo").orderBy("x", "ask").rowsBetween(Window.unboundedPreceding, 0)
    upto = both.select("x", "c1_lo", "ask", *[F.sum(c).over(w).cast("decimal(38,0)").alias(f"{c}_r") for c in sums]).where("ask = 1").drop("ask")
    events = along.join(upto, "x").groupBy("c0_lo", "c1_lo").agg(*[F.sum((F.col(c) * F.col(f"{c}_r")).cast("decimal(38,0)")).alias(c) for c in sums])
    # bounds at the knobs' tops begin no cell
    return prefix_sums(cells, events, sums).withColumn("n", F.col("n").cast("bigint"))


def joined_count_distribution(left: RepairTable, right: RepairTable, at_least: tuple[Column, Column]) -> DataFrame:
    """(value, prob) of the number of pairs with left value >= right value, over both knobs."""
    return joined_cells(left, right, at_least).groupBy(F.col("n").alias("value")).agg(F.sum("mass").alias("prob"))


def extreme_lives(t: RepairTable, keys: list[str], value: str, how: str) -> DataFrame:
    """(keys, x, p_lo, p_hi): the greatest (``max``) or least (``min``) value of the rows alive, as disjoint intervals; none where no row lives.

    A group is one task's work: rows are taken from the extreme one on, and each elementary interval is given to the first row that has it.
    """
    import numpy as np
    import pandas as pd

    def group(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("x", ascending=how == "min", kind="stable")
        ends = np.unique(np.r_[rows["p_lo"].to_numpy(), rows["p_hi"].to_numpy()])
        first, last = (np.searchsorted(ends, rows[c].to_numpy()).tolist() for c in ("p_lo", "p_hi"))
        free = list(range(len(ends) + 1))  # the next interval at or after a place that nobody has yet
        found: list[tuple[int, int, int]] = []
        for i, (a, b) in enumerate(zip(first, last, strict=True)):
            at = a
            while True:
                root = at
                while free[root] != root:
                    root = free[root]
                while free[at] != root:
                    free[at], at = root, free[at]
                if root >= b:
                    break
                free[root] = root + 1
                if found and found[-1][0] == i and found[-1][2] == root:
                    found[-1] = (i, found[-1][1], root + 1)
                else:
                    found.append((i, root, root + 1))
                at = root + 1
        own = np.array(found, np.int64).reshape(-1, 3)
        out = rows.iloc[own[:, 0]][[*keys, "x"]].reset_index(drop=True)
        return out.assign(p_lo=ends[own[:, 1]], p_hi=ends[own[:, 2]])

    rows = t.df.select(*keys, F.col(value).cast("double").alias("x"), "p_lo", "p_hi").where("x is not null")
    return rows.groupBy(*keys).applyInPandas(group, rows.schema)


def joined_exists(left: RepairTable, right: RepairTable, keys: tuple[str, str], above: tuple[str, str]) -> DataFrame:
    """(key, prob): the probability that two rows of one key live together with left value > right value, over two knobs.

    Some pair lives where the greatest left value is above the least right one. The two are independent, so their
    distributions meet by running sums over values; no pair and no union of boxes is made. Keys without a pair have no row.
    """
    if left.layout != "flat" or right.layout != "flat" or left.has_picks or right.has_picks or left.knob.name == right.knob.name:
        raise ValueError("counted joins need flat tables over two knobs, without merge outcomes")

    def masses(t: RepairTable, key: str, value: str, how: str) -> DataFrame:
        return extreme_lives(t, [key], value, how).where(F.col(key).isNotNull()).groupBy(F.col(key).alias("key"), "x").agg(F.sum(t.knob.mass(F.col("p_lo"), F.col("p_hi"))).alias("p"))

    zero = F.lit(0.0)
    high = masses(left, keys[0], above[0], "max").select("key", "x", F.lit(1).alias("ask"), F.col("p").alias("own"), zero.alias("least"))
    low = masses(right, keys[1], above[1], "min").select("key", "x", F.lit(0).alias("ask"), zero.alias("own"), F.col("p").alias("least"))
    # at a value, left rows come first: they see the right values that are really below
    w = Window.partitionBy("key").orderBy("x", F.desc("ask")).rowsBetween(Window.unboundedPreceding, 0)
    both = high.unionByName(low).select("key", "own", F.sum("least").over(w).alias("below"))
    return both.groupBy("key").agg(F.sum(F.col("own") * F.col("below")).alias("prob")).where("prob > 0")


def cumulative(pdf: DataFrame) -> DataFrame:
    """(value, prob, upto) of a (value, prob) distribution, ordered through buckets of its values."""
    rows = pdf.where("value is not null").select(F.col("value").cast("double").alias("value"), "prob")
    ends = rows.agg(F.min("value").alias("lo"), F.max("value").alias("hi")).first()
    lo, hi = (0.0, 1.0) if ends["lo"] is None else (ends["lo"], ends["hi"] + 1.0)
    return running(rows.withColumn("upto", F.col("prob")), "value", ["upto"], lo, hi).drop("rank__")


def quantiles(pdf: DataFrame, shares: list[float]) -> DataFrame:
    """(share, value): the least value whose cumulative probability reaches each share."""
    rows = cumulative(pdf)
    asked = F.explode(F.array(*[F.lit(float(s)) for s in shares])).alias("share")
    return rows.select("value", "upto", asked).where(F.col("upto") >= F.col("share") - 1e-12).groupBy("share").agg(F.min("value").alias("value"))


def tail_probability(pdf: DataFrame, least: float) -> DataFrame:
    """(prob) that the aggregate is ``least`` or more."""
    return pdf.agg(F.coalesce(F.sum(F.when(F.col("value") >= least, F.col("prob"))), F.lit(0.0)).alias("prob"))


def distribution_summary(pdf: DataFrame, level: float = 0.95) -> DataFrame:
    """min, max, mean, variance and the central interval of ``level`` of a (value, prob) distribution."""
    rows = cumulative(pdf)
    tail = (1 - level) / 2
    return rows.agg(
        F.min("value").alias("min"), F.max("value").alias("max"), F.sum(F.col("value") * F.col("prob")).alias("mean"),
        (F.sum(F.col("value") * F.col("value") * F.col("prob")) - F.sum(F.col("value") * F.col("prob")) * F.sum(F.col("value") * F.col("prob"))).alias("variance"),
        F.min(F.when(F.col("upto") >= tail - 1e-12, F.col("value"))).alias("lo"), F.min(F.when(F.col("upto") >= 1 - tail - 1e-12, F.col("value"))).alias("hi"),
    )


def expected_agg(t: RepairTable, keys: list[str], expr: Column | None = None, how: str = "group") -> DataFrame:
    """Expected sum (count without an expression) by linearity, over groups, rollups or cubes; exact with picks as well."""
    x = F.lit(1) if expr is None else expr
    rows = t.df.select(*keys, (x * t.probability()).alias("e"))
    grouped = {"group": rows.groupBy, "rollup": rows.rollup, "cube": rows.cube}[how](*keys)
    return grouped.agg(F.sum("e").alias("expected"))


def group_distribution(t: RepairTable, keys: list[str], agg: str = "count", expr: Column | None = None) -> DataFrame:
    """(keys, value, prob): a distribution for each group that occurs in some repair; sweeps inside the groups."""
    a = algebra(agg)
    if not a.invertible:
        raise ValueError("grouped distributions need an invertible state")
    k = t.knob
    x = F.lit(1).cast("bigint") if expr is None else expr
    rows = t.df.select(*keys, F.col("p_lo").alias("lo"), F.col("p_hi").alias("hi"), *[f(x).alias(c) for c, f in a.init.items()])
    events = rows.select(*keys, F.explode(F.array(*[F.struct(F.col(e).alias("t"), *[(F.col(c) * s).alias(c) for c in a.init]) for e, s in (("lo", 1), ("hi", -1))])).alias("e")).select(*keys, "e.*")
    rim = rows.select(*keys).distinct().select(*keys, F.explode(F.array(F.lit(float(k.lo)), F.lit(float(k.hi)))).alias("t"), *[F.lit(0).cast(dict(events.dtypes)[c]).alias(c) for c in a.init])
    events = events.unionByName(rim).groupBy(*keys, "t").agg(*[F.sum(c).alias(c) for c in a.init])
    w = Window.partitionBy(*keys).orderBy("t")
    cells = events.select(*keys, "t", F.lead("t").over(w).alias("next"), *[F.sum(c).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias(c) for c in a.init]).where("next is not null")
    out = cells.select(*keys, a.finalize({c: F.col(c) for c in a.init}).alias("value"), k.mass(F.col("t"), F.col("next")).alias("p"))
    return out.groupBy(*keys, "value").agg(F.sum("p").alias("prob"))


def sample_distribution(t: RepairTable, agg: str = "count", expr: Column | None = None, draws: int = 200, seed: int = 7) -> DataFrame:
    """(value, prob, error): an estimate from random knob and merge settings; 95 % half-width of each share.

    Draws are a literal table of ``draws`` rows. A pick is drawn per variable and draw by a hash, so that no state is kept.
    """
    import random

    rng, a = random.Random(seed), algebra(agg)
    points = []
    for d in range(draws):
        own = {}
        for k in t.knobs:
            u, low, high = rng.random(), k.lo, k.hi
            for _ in range(60):
                mid = (low + high) / 2
                low, high = (mid, high) if k.density.value(mid, k.lo, k.hi) < u else (low, mid)
            own[k.name] = high
        points.append((d, *[own[k.name] for k in t.knobs]))
    x = F.lit(1).cast("bigint") if expr is None else expr
    spark = t.df.sparkSession
    draws_df = spark.createDataFrame(points, ", ".join(["draw int", *[f"`u{i}` double" for i in range(len(t.knobs))]]))
    if t.layout == "flat":
        rows = t.df.select("p_lo", "p_hi", *([c for c in ("pick_var", "pick_outcome", "pick_from", "pick_prob") if c in t.df.columns]), *[f(x).alias(c) for c, f in a.init.items()])
        alive = (F.col("p_lo") <= F.col("u0")) & (F.col("u0") < F.col("p_hi"))
        if t.has_picks:
            # a uniform number for each variable and draw; outcome o owns [pick_from, pick_from + pick_prob)
            u = F.pmod(F.xxhash64("pick_var", "draw", F.lit(seed)), F.lit(1 << 40)) / F.lit(float(1 << 40))
            alive = alive & (F.col("pick_var").isNull() | (u >= F.col("pick_from")) & (u < F.col("pick_from") + F.col("pick_prob")))
    else:
        rows = t.df.select("support", *[f(x).alias(c) for c, f in a.init.items()])

        def covers(c: Column) -> Column:
            out = F.lit(True)
            for i in range(len(t.knobs)):
                b = F.get(c["box"], F.lit(i))
                out = out & (b["lo"] <= F.col(f"u{i}")) & (F.col(f"u{i}") < b["hi"])
            return out

        alive = F.exists("support", covers)
    met = rows.join(F.broadcast(draws_df), alive)
    states = draws_df.join(_states(met, a, ["draw"]), "draw", "left")
    out = states.select(a.finalize({c: F.col(c) for c in a.init}).alias("value")).groupBy("value").agg((F.count("*") / draws).alias("prob"))
    return out.withColumn("error", 1.96 * F.sqrt(F.col("prob") * (1 - F.col("prob")) / draws))
