"""A dirty relation from a clean one: arithmetic only, so that any engine makes the same rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def make_dirty(customers: DataFrame, share: int) -> DataFrame:
    """Customers (key, name, nation, cents, segment, truth) with ``share`` % first and ``share`` per mille second copies.

    A copy's balance is moved by up to 200 cents and one character of its name is replaced.
    """
    base = customers.select(F.col("c_custkey").alias("key"), F.col("c_name").alias("name"), F.col("c_nationkey").alias("nation"), F.round(F.col("c_acctbal") * 100).cast("bigint").alias("cents"), F.col("c_mktsegment").alias("segment"))
    key, at = F.col("key"), F.col("key") % F.greatest(F.length("name"), F.lit(1))
    broken = F.concat(F.substring("name", F.lit(1), at.cast("int")), F.lit("#"), F.substring("name", at.cast("int") + 2, F.length("name")))

    def copies(rows: DataFrame, shift: int) -> DataFrame:
        return rows.select((key + shift).alias("key"), broken.alias("name"), "nation", (F.col("cents") + (key * 7919) % 401 - 200).alias("cents"), "segment")

    out = base.unionByName(copies(base.where(key % 100 < share), 10_000_000)).unionByName(copies(base.where(key % 1000 < share), 20_000_000))
    return out.withColumn("truth", F.col("key") % 10_000_000)
