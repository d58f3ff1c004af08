"""Joins that are counted, written as texts or stored, without formulas for pairs."""

import random

import pytest
from pyspark.sql import functions as F

from repairspace.functions import formula as fm
from repairspace.knob import Knob
from repairspace.operators import aggregate as A
from repairspace.operators import linkage as L
from repairspace.operators import repairs as R


@pytest.fixture(scope="module")
def sides(spark):
    """Two tables over two knobs, with copies and with values that are equal on both sides."""
    rng = random.Random(11)
    a = [(i, rng.choice("xyz"), rng.randrange(60)) for i in range(40)] + [(100, "w", 1)]
    b = [(i, rng.choice("xyz"), rng.randrange(60)) for i in range(30)] + [(100, "w", 1)]
    left = spark.createDataFrame(a, "i long, k string, v long").withColumn("high", F.col("v"))
    right = spark.createDataFrame(b, "j long, g string, u long").withColumn("low", F.col("u"))
    return (
        L.build_line_linkage(left, id_col="i", value="v", knob=Knob("s", 0, 9), block=["k"], merge={"high": "avg"}, name="a"),
        L.build_line_linkage(right, id_col="j", value="u", knob=Knob("t", 0, 7), block=["g"], merge={"low": "avg"}, name="b"),
    )


def test_counted_join_against_its_pairs(sides):
    a, b = sides[0].select("high"), sides[1].select("low")
    met = a.join(b, F.col("high") >= F.col("low"))
    key = (F.col("high"), F.col("low"))
    want = {r["value"]: r["prob"] for r in A.aggregate_distribution(met, "count").collect()}
    got = {r["value"]: r["prob"] for r in A.joined_count_distribution(a, b, key).collect()}
    assert got.keys() == want.keys() and len(got) > 5
    assert all(abs(got[v] - want[v]) < 1e-9 for v in want)
    best = R.most_probable_cells(met).agg(F.max("prob")).first()[0]
    assert abs(R.most_probable_joined(a, b, key).agg(F.max("prob")).first()[0] - best) < 1e-9
    none = A.joined_count_distribution(a.where("high < -1"), b, key).collect()
    assert [(r["value"], round(r["prob"], 9)) for r in none] == [(0, 1.0)]


def test_existence_of_a_pair_against_a_union_of_boxes(sides):
    a, b = sides[0].select("k", "high"), sides[1].select("g", "low")
    met = a.join(b, (F.col("k") == F.col("g")) & (F.col("high") > F.col("low"))).select_distinct("k")
    want = {r["k"]: r["p"] for r in met.df.select("k", met.probability().alias("p")).collect()}
    got = {r["key"]: r["prob"] for r in A.joined_exists(a, b, ("k", "g"), ("high", "low")).collect()}
    # equal values alone make no pair
    assert got.keys() == want.keys() == {"x", "y", "z"}
    assert all(abs(got[k] - want[k]) < 1e-9 for k in want)


@pytest.mark.parametrize("parts", [1, 3])
def test_rows_of_a_join_against_its_formulas(sides, parts):
    a, b = sides[0].select("k", "high"), sides[1].select("g", "low")
    met = a.join(b, F.col("high") >= F.col("low"))
    want = sorted((r[0], r[1], r[2], round(r[3], 9)) for r in met.df.select("high", "low", fm.lineage_text(F.col("lineage")), met.probability()).collect())
    text = F.concat(F.least("text_1", "text_2"), F.lit(" & "), F.greatest("text_1", "text_2"))
    for how in ({"on": F.col("high") >= F.col("low")}, {"at_least": (F.col("high"), F.col("low"), 5.0)}):
        got = a.join_rows(b, **how, texts=True, parts=parts).select("high", "low", text, "prob").collect()
        assert sorted((r[0], r[1], r[2], round(r[3], 9)) for r in got) == want
    # over one knob, only rows that live together meet
    u = sides[0].rename("k", "q").rename("high", "h2").select("q", "h2")
    both = a.join(u, F.col("k") == F.col("q"))
    want = sorted((r[0], r[1], round(r[2], 9)) for r in both.df.select("high", "h2", both.probability()).collect())
    got = a.join_rows(u, F.col("k") == F.col("q"), parts=parts).select("high", "h2", "prob").collect()
    assert sorted((r[0], r[1], round(r[2], 9)) for r in got) == want


def test_region_index_of_boxes_without_lineage(spark, sides, tmp_path):
    a, b = sides[0].select("k", "high"), sides[1].select("g", "low")
    on = (F.col("k") == F.col("g")) & (F.col("high") > F.col("low"))
    t = a.join_boxes(b, on, parts=2)
    assert "lineage" not in t.df.columns
    R.RegionIndex.build(t, str(tmp_path / "i"))
    index, full = R.RegionIndex(spark, str(tmp_path / "i")), a.join(b, on)
    for x, y in ((0.0, 0.0), (4.5, 3.5), (9.0, 7.0), (1.0, 5.0)):
        want = sorted(tuple(r) for r in full.at(s=x, t=y).collect())
        assert sorted(tuple(r) for r in index.lookup({"s": x, "t": y}).collect()) == want and want
