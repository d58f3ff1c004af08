"""Global order without a global window: next value, running sums and ranks through buckets of a fixed number."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

BUCKETS = 1024


def _bucket(t: Column, lo: float, hi: float) -> Column:
    return F.greatest(F.lit(0), F.least(F.floor((t - lo) / (hi - lo) * BUCKETS), F.lit(BUCKETS - 1))).cast("int")


def with_next(points: DataFrame, col: str, lo: float, hi: float, name: str = "next") -> DataFrame:
    """The following value of each distinct point; the last point gets none. The table over buckets has BUCKETS rows at most."""
    rows = points.withColumn("b__", _bucket(F.col(col), lo, hi))
    firsts = rows.groupBy("b__").agg(F.min(col).alias("first__"))
    after = firsts.select("b__", F.lead("first__").over(Window.orderBy("b__")).alias("after__"))
    own = F.lead(col).over(Window.partitionBy("b__").orderBy(col))
    return rows.withColumn(name, own).join(F.broadcast(after), "b__").withColumn(name, F.coalesce(name, "after__")).drop("b__", "after__")


def running(events: DataFrame, col: str, sums: list[str], lo: float, hi: float, then: tuple[str, ...] = ()) -> DataFrame:
    """Running sums up to and with each point, in the order of ``col`` and ``then``, and its rank from 0 as ``rank__``."""
    rows = events.withColumn("b__", _bucket(F.col(col), lo, hi))
    totals = rows.groupBy("b__").agg(F.count("*").alias("n__"), *[F.sum(c).alias(f"t_{c}") for c in sums])
    before = Window.orderBy("b__").rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select("b__", F.coalesce(F.sum("n__").over(before), F.lit(0)).alias("n__"), *[F.coalesce(F.sum(f"t_{c}").over(before), F.lit(0)).alias(f"t_{c}") for c in sums])
    w = Window.partitionBy("b__").orderBy(col, *then)
    upto = w.rowsBetween(Window.unboundedPreceding, 0)
    rows = rows.select("*", *[F.sum(c).over(upto).alias(f"r_{c}") for c in sums], F.row_number().over(w).alias("k__")).join(F.broadcast(totals), "b__")
    return rows.select(*[c for c in events.columns if c not in sums], *[(F.col(f"r_{c}") + F.col(f"t_{c}")).alias(c) for c in sums], (F.col("k__") + F.col("n__") - 1).cast("bigint").alias("rank__"))
