"""A region index of a join that stores the sides of its pairs."""

import random

from pyspark.sql import functions as F

from repairspace.knob import Knob
from repairspace.operators import linkage as L
from repairspace.operators import repairs as R


def _table(spark, seed, n, key, value, knob, name):
    rng = random.Random(seed)
    rows = spark.createDataFrame([(i, rng.choice("xyz"), rng.randrange(160)) for i in range(n)], f"i long, {key} string, v long").withColumn(value, F.col("v"))
    return L.build_line_linkage(rows, id_col="i", value="v", knob=knob, block=[key], merge={value: "avg"}, name=name).select(key, value)


def test_sides_instead_of_pairs(spark, tmp_path):
    a = _table(spark, 2, 90, "k", "high", Knob("s", 0, 8), "a")
    b = _table(spark, 3, 80, "g", "low", Knob("t", 0, 16), "b")
    on = "k = g and high > low"
    t, full = a.join_boxes(b, on), a.join(b, F.expr(on))
    sides = a.df.count() + b.df.count()
    R.RegionIndex.build(t, str(tmp_path / "i"))
    stored = sum(spark.read.parquet(str(p)).count() for p in (tmp_path / "i").iterdir() if p.name != "axes")
    # no row lies in more than three tiles of its level here, and pairs are not stored
    assert stored <= 3 * sides < t.df.count()
    index = R.RegionIndex(spark, str(tmp_path / "i"))
    for x, y in ((0.0, 0.0), (4.0, 8.0), (0.5, 15.9)):
        want = sorted(tuple(r) for r in full.at(s=x, t=y).collect())
        assert sorted(tuple(r) for r in index.lookup({"s": x, "t": y}).collect()) == want and want


def test_rows_that_were_selected_are_stored_as_pairs(spark, tmp_path):
    a = _table(spark, 2, 40, "k", "high", Knob("s", 0, 8), "a")
    b = _table(spark, 3, 30, "g", "low", Knob("t", 0, 16), "b")
    t = a.join_boxes(b, "k = g and high > low").where("high > low + 40")
    R.RegionIndex.build(t, str(tmp_path / "i"))
    got = sorted(tuple(r) for r in R.RegionIndex(spark, str(tmp_path / "i")).lookup({"s": 1.0, "t": 3.0}).collect())
    assert got == sorted(tuple(r) for r in t.at(s=1.0, t=3.0).collect()) and got
