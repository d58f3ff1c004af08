"""SQL surface: repair tables as temporary views, formulas as SQL functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from .relation import RepairTable

CONTAINS = "CREATE OR REPLACE TEMPORARY FUNCTION rs_contains(p_lo DOUBLE, p_hi DOUBLE, x DOUBLE) RETURNS BOOLEAN RETURN p_lo <= x AND x < p_hi"
COVERS = "CREATE OR REPLACE TEMPORARY FUNCTION rs_covers(members ARRAY<BIGINT>, ids ARRAY<BIGINT>) RETURNS BOOLEAN RETURN size(array_except(ids, members)) = 0"
UNIFORM = "CREATE OR REPLACE TEMPORARY FUNCTION rs_prob_uniform(p_lo DOUBLE, p_hi DOUBLE, lo DOUBLE, hi DOUBLE) RETURNS DOUBLE RETURN (least(p_hi, hi) - greatest(p_lo, lo)) / (hi - lo)"
INTERVALS = "ARRAY<STRUCT<lo DOUBLE, hi DOUBLE>>"
#: Boxes over any number of knobs: one interval for each knob, in one order.
BOX_CONTAINS = f"CREATE OR REPLACE TEMPORARY FUNCTION rs_box_contains(box {INTERVALS}, at ARRAY<DOUBLE>) RETURNS BOOLEAN RETURN forall(zip_with(box, at, (i, x) -> i.lo <= x AND x < i.hi), t -> t)"
BOX_AND = f"CREATE OR REPLACE TEMPORARY FUNCTION rs_box_and(a {INTERVALS}, b {INTERVALS}) RETURNS {INTERVALS} RETURN zip_with(a, b, (i, j) -> named_struct('lo', greatest(i.lo, j.lo), 'hi', least(i.hi, j.hi)))"
BOX_POSSIBLE = f"CREATE OR REPLACE TEMPORARY FUNCTION rs_box_possible(box {INTERVALS}) RETURNS BOOLEAN RETURN forall(box, i -> i.lo < i.hi)"
BOX_PROB = f"CREATE OR REPLACE TEMPORARY FUNCTION rs_box_prob_uniform(box {INTERVALS}, axes {INTERVALS}) RETURNS DOUBLE RETURN aggregate(zip_with(box, axes, (i, k) -> (least(i.hi, k.hi) - greatest(i.lo, k.lo)) / (k.hi - k.lo)), 1D, (s, x) -> s * greatest(x, 0D))"
MEASURE = f"CREATE OR REPLACE TEMPORARY FUNCTION rs_measure(region {INTERVALS}) RETURNS DOUBLE RETURN aggregate(region, 0D, (s, i) -> s + i.hi - i.lo)"
REGION_CONTAINS = f"CREATE OR REPLACE TEMPORARY FUNCTION rs_region_contains(region {INTERVALS}, x DOUBLE) RETURNS BOOLEAN RETURN exists(region, i -> i.lo <= x AND x < i.hi)"
OVERLAP = "CREATE OR REPLACE TEMPORARY FUNCTION rs_and(a STRUCT<lo DOUBLE, hi DOUBLE>, b STRUCT<lo DOUBLE, hi DOUBLE>) RETURNS STRUCT<lo DOUBLE, hi DOUBLE> RETURN named_struct('lo', greatest(a.lo, b.lo), 'hi', least(a.hi, b.hi))"


def register(spark: SparkSession, **tables: RepairTable) -> None:
    """Functions for the session and a view for each table; extraction and probability are plain SQL on top."""
    for f in (CONTAINS, COVERS, UNIFORM, OVERLAP, BOX_CONTAINS, BOX_AND, BOX_POSSIBLE, BOX_PROB, MEASURE, REGION_CONTAINS):
        spark.sql(f)
    for name, t in tables.items():
        t.df.createOrReplaceTempView(name)


def register_table_functions(spark: SparkSession) -> None:
    """rs_dyadic_nodes(a, b): the aligned blocks (level, pos) that divide the ranks from a on and below b."""

    @udtf(returnType="level int, pos bigint")
    class DyadicNodes:
        def eval(self, a: int, b: int):
            level = 0
            while a < b:
                if a & 1:
                    yield level, a
                    a += 1
                if b & 1:
                    b -= 1
                    yield level, b
                a, b, level = a >> 1, b >> 1, level + 1

    spark.udtf.register("rs_dyadic_nodes", DyadicNodes)


def most_probable_view(spark: SparkSession, name: str, t: RepairTable) -> None:
    """The likeliest region as a one-row view, since SQL function bodies cannot hold that query."""
    from .operators.repairs import most_probable_region

    most_probable_region(t).createOrReplaceTempView(name)
