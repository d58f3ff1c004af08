"""Joins whose rows come from products of written sides: no row is shuffled for its pairs."""

import random

import pytest
from pyspark.sql import functions as F

from repairspace.knob import Knob
from repairspace.operators import linkage as L


@pytest.fixture(scope="module")
def sides(spark):
    def table(seed, key, value, knob, name):
        rng = random.Random(seed)
        rows = [(i, rng.choice(["x", "y", "z", None]), rng.randrange(40)) for i in range(24)]
        df = spark.createDataFrame(rows, f"i long, {key} string, v long").withColumn(value, F.col("v"))
        return L.build_line_linkage(df, id_col="i", value="v", knob=Knob(knob, 0, 6), block=[], merge={key: "min", value: "avg"}, name=name).select(key, value)

    return table(1, "k", "high", "s", "a"), table(2, "g", "low", "t", "b"), table(1, "q", "h2", "s", "a")


def _rows(df):
    columns = [c for c in sorted(df.columns) if c != "row_id"]
    return sorted((tuple(r) for r in df.select(*columns).collect()), key=str)


def _shuffles(df):
    return df._jdf.queryExecution().executedPlan().toString().count("Exchange")


def test_range_join_without_a_shuffle(sides):
    a, b, _ = sides
    want = a.join_rows(b, F.col("high") >= F.col("low"), texts=True)
    got = a.join_rows(b, at_least=(F.col("high"), F.col("low"), 5.0), texts=True)
    assert _rows(got) == _rows(want) and _rows(got)
    assert _shuffles(got) == 0
    assert a.join_rows(b.where("low > 1000"), at_least=(F.col("high"), F.col("low"), 5.0)).isEmpty()
    assert a.where("high < -1").join_rows(b, at_least=(F.col("high"), F.col("low"), 5.0)).isEmpty()


def test_key_join_without_a_shuffle(sides):
    a, b, u = sides
    for other, key, more in ((u, ("k", "q"), F.col("high") != F.col("h2")), (b, ("k", "g"), None)):
        equal = F.col(key[0]) == F.col(key[1])
        want = a.join_rows(other, equal if more is None else equal & more, texts=True)
        got = a.join_rows(other, more, texts=True, key=key)
        assert _rows(got) == _rows(want) and _rows(got)
        assert _shuffles(got) == 0
