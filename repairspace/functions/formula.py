"""Lineage and support as clause-aligned arrays, and the operations on them.

lineage: array<array<struct<rel, members>>>, a disjunction of conjunctions of clusters.
support: array<struct<box: array<struct<lo, hi>>, picks: array<struct<var, outcome>>>>, the i-th clause belonging to the i-th
of the lineage; boxes hold one interval for each knob of the table, in the table's order.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

from ..knob import Knob

LINEAGE = "array<array<struct<rel:string,members:array<bigint>>>>"
SUPPORT = "array<struct<box:array<struct<lo:double,hi:double>>,picks:array<struct<var:bigint,outcome:int>>>>"


def base_lineage(rel: str, members: Column) -> Column:
    return F.array(F.array(F.struct(F.lit(rel).alias("rel"), members.alias("members")))).cast(LINEAGE)


def base_support(lo: Column, hi: Column, var: Column | None = None, outcome: Column | None = None) -> Column:
    none = F.array().cast("array<struct<var:bigint,outcome:int>>")
    picks = none if var is None else F.when(var.isNull(), none).otherwise(F.array(F.struct(var.cast("bigint").alias("var"), outcome.cast("int").alias("outcome"))))
    return F.array(F.struct(F.array(F.struct(lo.cast("double").alias("lo"), hi.cast("double").alias("hi"))).alias("box"), picks.alias("picks"))).cast(SUPPORT)


def pad(support: Column, own: Sequence[str], wanted: Sequence[Knob]) -> Column:
    """Boxes over more knobs: the full range on those that the table doesn't have."""

    def box(c: Column) -> Column:
        at = {n: i for i, n in enumerate(own)}
        return F.array(*[F.get(c["box"], F.lit(at[k.name])) if k.name in at else F.struct(F.lit(float(k.lo)).alias("lo"), F.lit(float(k.hi)).alias("hi")) for k in wanted])

    return F.transform(support, lambda c: F.struct(box(c).alias("box"), c["picks"].alias("picks"))).cast(SUPPORT)


def zipped(lineage: Column, support: Column) -> Column:
    """Pairs of clauses; the two columns are only ever deduplicated together."""
    return F.zip_with(lineage, support, lambda a, b: F.struct(a.alias("c"), b.alias("p")))


def possible(clause: Column) -> Column:
    """Every interval has a width and no variable has two outcomes."""
    wide = F.forall(clause["box"], lambda i: i["lo"] < i["hi"])
    once = F.size(F.array_distinct(F.transform(clause["picks"], lambda x: x["var"]))) == F.size(clause["picks"])
    return wide & once


def conjunction(a_lineage: Column, a_support: Column, b_lineage: Column, b_support: Column) -> Column:
    """Pairs of clauses of the AND, in disjunctive form, without impossible ones; both supports have the same knobs."""

    def both(x: Column, y: Column) -> Column:
        box = F.zip_with(x["p"]["box"], y["p"]["box"], lambda i, j: F.struct(F.greatest(i["lo"], j["lo"]).alias("lo"), F.least(i["hi"], j["hi"]).alias("hi")))
        picks = F.array_sort(F.array_union(x["p"]["picks"], y["p"]["picks"]))
        return F.struct(F.array_sort(F.array_union(x["c"], y["c"])).alias("c"), F.struct(box.alias("box"), picks.alias("picks")).alias("p"))

    left, right = zipped(a_lineage, a_support), zipped(b_lineage, b_support)
    pairs = F.flatten(F.transform(left, lambda x: F.transform(right, lambda y: both(x, y))))
    return F.array_sort(F.array_distinct(F.filter(pairs, lambda c: possible(c["p"]))))


def lineage_of(pairs: Column) -> Column:
    return F.transform(pairs, lambda c: c["c"]).cast(LINEAGE)


def support_of(pairs: Column) -> Column:
    return F.transform(pairs, lambda c: c["p"]).cast(SUPPORT)


def disjunction(lineage: Column, support: Column) -> Column:
    """Aggregate: pairs of clauses of the OR over a group."""
    return F.array_sort(F.array_distinct(F.flatten(F.collect_list(zipped(lineage, support)))))


def support_contains(support: Column, knobs: Sequence[Knob], at: dict[str, float]) -> Column:
    """Is the point (a value for some of the knobs) in the region? Picks are left open."""
    tests = [(i, k, at[k.name]) for i, k in enumerate(knobs) if k.name in at]

    def inside(c: Column) -> Column:
        out = F.lit(True)
        for i, k, x in tests:
            interval = F.get(c["box"], F.lit(i))
            out = out & k.contains(interval["lo"], interval["hi"], x)
        return out

    return F.exists(support, inside)


def lineage_covers(lineage: Column, ids: Sequence[int]) -> Column:
    """Are the records all in one cluster of some clause?"""
    wanted = F.array(*[F.lit(i).cast("bigint") for i in ids])
    return F.exists(lineage, lambda clause: F.exists(clause, lambda c: F.size(F.array_except(wanted, c["members"])) == 0))


def normalised_intervals(support: Column) -> Column:
    """Disjoint sorted intervals of a support with one knob and no picks."""
    intervals = F.array_sort(F.transform(support, lambda c: F.get(c["box"], F.lit(0))))
    empty = F.array().cast("array<struct<lo:double,hi:double>>")

    def add(done: Column, i: Column) -> Column:
        last = F.get(done, F.size(done) - 1)
        joined = F.concat(F.slice(done, F.lit(1), F.size(done) - 1), F.array(F.struct(last["lo"].alias("lo"), F.greatest(last["hi"], i["hi"]).alias("hi"))))
        return F.when((F.size(done) > 0) & (last["hi"] >= i["lo"]), joined).otherwise(F.concat(done, F.array(i)))

    return F.aggregate(intervals, empty, add)


def complement_intervals(intervals: Column, knob: Knob) -> Column:
    """The part of the knob's range outside disjoint sorted intervals."""
    at = lambda x: F.lit(float(x))
    lows = F.concat(F.array(at(knob.lo)), F.transform(intervals, lambda i: i["hi"]))
    highs = F.concat(F.transform(intervals, lambda i: i["lo"]), F.array(at(knob.hi)))
    return F.filter(F.zip_with(lows, highs, lambda a, b: F.struct(a.alias("lo"), b.alias("hi"))), lambda i: i["lo"] < i["hi"])


def intersect_intervals(a: Column, b: Column) -> Column:
    """The common part of two regions of disjoint sorted intervals."""
    pairs = F.flatten(F.transform(a, lambda x: F.transform(b, lambda y: F.struct(F.greatest(x["lo"], y["lo"]).alias("lo"), F.least(x["hi"], y["hi"]).alias("hi")))))
    return F.array_sort(F.filter(pairs, lambda i: i["lo"] < i["hi"]))


def minus_intervals(a: Column, b: Column, knob: Knob) -> Column:
    return intersect_intervals(a, complement_intervals(b, knob))


def measure_intervals(intervals: Column, knob: Knob) -> Column:
    return F.aggregate(intervals, F.lit(0.0), lambda s, i: s + knob.mass(i["lo"], i["hi"]))


def clause_mass(clause: Column, knobs: Sequence[Knob]) -> Column:
    out = F.lit(1.0)
    for i, k in enumerate(knobs):
        interval = F.get(clause["box"], F.lit(i))
        out = out * k.mass(interval["lo"], interval["hi"])
    return out


def union_mass(boxes: list[list[tuple[float, float]]], knobs: Sequence[Knob], most_cells: int = 8_000_000) -> float:
    """Mass of a union of boxes: corners as signed counts on the grid of their ends, running sums, mass of the cells covered.

    Grids of more than ``most_cells`` cells are taken strip by strip along the first axis.
    """
    axes = [np.unique([e for b in boxes for e in b[i]]) for i in range(len(knobs))]
    mass = [np.diff([k.mass_of(k.lo, e) for e in a.tolist()]) for k, a in zip(knobs, axes, strict=True)]
    if len(knobs) > 1 and math.prod(len(a) for a in axes) > most_cells:
        first = [(b[0], b[1:]) for b in boxes]
        strips = zip(axes[0][:-1].tolist(), axes[0][1:].tolist(), mass[0].tolist(), strict=True)
        return sum(m * union_mass(own, knobs[1:], most_cells) for lo, hi, m in strips if m and (own := [rest for (a, b), rest in first if a <= lo and hi <= b]))
    count = np.zeros([len(a) for a in axes], np.int32)
    place = [np.searchsorted(axes[i], [b[i] for b in boxes]) for i in range(len(knobs))]
    for corner in itertools.product((0, 1), repeat=len(knobs)):
        np.add.at(count, tuple(p[:, c] for p, c in zip(place, corner, strict=True)), (-1) ** sum(corner))
    for i in range(len(knobs)):
        np.cumsum(count, axis=i, out=count)
    covered = (count > 0)[tuple(slice(0, -1) for _ in knobs)].astype(float)
    for m in reversed(mass):
        covered = covered @ m
    return float(covered)


def formula_probability(clauses: list, knobs: Sequence[Knob], pick_prob: dict[tuple[int, int], float]) -> float:
    """Exact probability of any support: cells of the knob space, and in each the picks by expansion on one variable at a time."""
    if not clauses:
        return 0.0
    if not any(c["picks"] is not None and len(c["picks"]) for c in clauses):
        return union_mass([[(b["lo"], b["hi"]) for b in c["box"]] for c in clauses], knobs)
    axes = [sorted({e for c in clauses for e in (c["box"][i]["lo"], c["box"][i]["hi"])}) for i in range(len(knobs))]

    def any_of(terms: list[frozenset]) -> float:
        if not terms:
            return 0.0
        if any(not t for t in terms):
            return 1.0
        var = min(v for t in terms for v, _ in t)
        outcomes = {o for t in terms for v, o in t if v == var}
        rest = [t for t in terms if all(v != var for v, _ in t)]
        total, seen = 0.0, 0.0
        for o in outcomes:
            p = pick_prob[(var, o)]
            seen += p
            total += p * any_of(rest + [t - {(var, o)} for t in terms if (var, o) in t])
        return total + (1 - seen) * any_of(rest)

    total = 0.0
    for cell in itertools.product(*[list(zip(a, a[1:], strict=False)) for a in axes]):
        live = [frozenset((p["var"], p["outcome"]) for p in (() if c["picks"] is None else c["picks"])) for c in clauses if all(c["box"][i]["lo"] <= lo and hi <= c["box"][i]["hi"] for i, (lo, hi) in enumerate(cell))]
        if live:
            mass = 1.0
            for k, (lo, hi) in zip(knobs, cell, strict=True):
                mass *= k.mass_of(lo, hi)
            total += mass * any_of(live)
    return total


def support_probability(support: Column, knobs: Sequence[Knob], pick_prob: dict[tuple[int, int], float] | None = None) -> Column:
    """Membership probability. Native for one clause or one knob without picks; an Arrow function for unions of boxes or picks."""
    pick_prob = pick_prob or {}

    @F.pandas_udf("double")
    def general(rows: pd.Series) -> pd.Series:
        return pd.Series([None if r is None else formula_probability(list(r), knobs, pick_prob) for r in rows], dtype="float64")

    if pick_prob:
        return general(support)
    if len(knobs) == 1:
        k = knobs[0]
        return F.aggregate(normalised_intervals(support), F.lit(0.0), lambda a, i: a + k.mass(i["lo"], i["hi"]))
    one = clause_mass(F.get(support, F.lit(0)), knobs)
    # Spark hands every row to a Python function, also where its value is not used: single clauses go as nulls
    return F.when(F.size(support) == 1, one).when(F.size(support) == 0, F.lit(0.0)).otherwise(general(F.when(F.size(support) > 1, support)))


def members_text(members: Column) -> Column:
    return F.concat(F.lit("{"), F.array_join(F.transform(F.array_sort(members), lambda m: m.cast("string")), ","), F.lit("}"))


def lineage_text(lineage: Column) -> Column:
    clause = F.transform(lineage, lambda c: F.array_join(F.array_sort(F.transform(c, lambda x: members_text(x["members"]))), " & "))
    return F.array_join(F.array_sort(clause), " | ")


def support_text(support: Column) -> Column:
    """Intervals of the clauses, in canonical order; numbers that are whole are written so."""
    number = lambda x: F.when(x == F.floor(x), x.cast("bigint").cast("string")).otherwise(x.cast("string"))
    box = lambda c: F.array_join(F.transform(c["box"], lambda i: F.concat(F.lit("["), number(i["lo"]), F.lit(","), number(i["hi"]), F.lit(")"))), "x")
    picks = lambda c: F.array_join(F.transform(c["picks"], lambda p: F.concat(F.lit("&"), p["var"].cast("string"), F.lit("="), p["outcome"].cast("string"))), "")
    return F.array_join(F.array_sort(F.transform(support, lambda c: F.concat(box(c), picks(c)))), " | ")
