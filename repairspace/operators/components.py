"""Connected components by alternating star contractions; each round is written to the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.scratch import Scratch


def _stars(pairs: DataFrame) -> bool:
    """Whether every node is either an a of one pair or a b: with a > b throughout, b is then the smallest of its component."""
    ends = pairs.select("a", F.lit(1).alias("as_a"), F.lit(0).alias("as_b")).unionByName(pairs.select(F.col("b").alias("a"), F.lit(0).alias("as_a"), F.lit(1).alias("as_b")))
    roles = ends.groupBy("a").agg(F.sum("as_a").alias("as_a"), F.max("as_b").alias("as_b"))
    return roles.where("as_a > 1 or as_a > 0 and as_b > 0").isEmpty()


def connected_components(edges: DataFrame, scratch: Scratch, name: str = "cc", max_rounds: int = 40) -> DataFrame:
    """(node, root) for every node of ``edges`` (columns a, b of one orderable type); root is the smallest node reachable.

    Null ends and loops are ignored. Only minima are aggregated, so a hub of any degree costs its own edges; the driver sees
    whether only stars are left, before each round, so that edges which are stars already cost none.
    """
    pairs = edges.where("a is not null and b is not null and a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    pairs = scratch.write(pairs, f"{name}-0")
    k = 0
    while not _stars(pairs):
        k += 1
        if k > max_rounds:
            raise RuntimeError("components did not settle")
        # large star: larger neighbours move to the smallest one
        both = pairs.select("a", "b").unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b")))
        # minima are written, so that both sides of their join are plain exchanges and Spark can split a hub
        low = scratch.write(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("u"), F.least("a", "m").alias("m")), f"{name}-low")
        large = both.join(low, both.a == low.u).where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        # small star: smaller neighbours and the node itself move to the smallest one
        low = large.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("u"), "m")
        joined = large.join(low, large.a == low.u)
        small = joined.select(F.explode(F.array(F.struct(F.col("b").alias("a"), F.col("m").alias("b")), F.struct("a", F.col("m").alias("b")))).alias("e")).select("e.a", "e.b")
        pairs = scratch.write(small.where("a <> b").distinct(), f"{name}-{k}")
        scratch.drop(f"{name}-{k - 1}")
    roots = pairs.select(F.col("b").alias("node")).distinct().select("node", F.col("node").alias("root"))
    return pairs.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(roots)
