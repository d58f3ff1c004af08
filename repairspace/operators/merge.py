"""Representative records of clusters, certain and uncertain."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..relation import RepairTable


def _policy(attr: str, policy: str, id_col: str) -> Column:
    c = F.col(attr)
    if policy in ("avg", "sum", "min", "max"):
        return getattr(F, policy)(c)
    if policy == "count":
        return F.count("*")
    if policy == "longest":
        return F.min(F.when(c.isNotNull(), F.struct((-F.length(c)).alias("n"), c.alias("v"))))["v"]
    if policy == "latest":
        return F.max(c)
    if policy.startswith("first_by"):
        return F.min_by(c, F.col(id_col))
    if policy in ("median_low", "median_high"):
        own = F.array_sort(F.collect_list(c))
        at = F.floor((F.size(own) - 1) / 2) if policy == "median_low" else F.floor(F.size(own) / 2)
        return F.get(own, at.cast("int"))
    if policy == "majority":
        own = F.array_sort(F.collect_list(c))
        counted = F.transform(F.array_distinct(own), lambda v: F.struct((-F.size(F.filter(own, lambda x: x == v))).alias("n"), v.alias("v")))
        return F.array_min(counted)["v"]
    if policy == "concat_distinct":
        return F.array_join(F.array_sort(F.collect_set(c.cast("string"))), ",")
    raise ValueError(f"unknown merge policy {policy}")


def merge_members(clusters: DataFrame, records: DataFrame, id_col: str, merge: dict[str, str]) -> DataFrame:
    """(ent_id, attributes) merged over each cluster's members; only members are exploded, records come by a join."""
    rows = clusters.select("ent_id", F.explode("members").alias("m__")).join(records.select(id_col, *[a for a in merge if a != id_col]), F.col("m__") == F.col(id_col))
    return rows.groupBy("ent_id").agg(*[_policy(a, p, id_col).alias(a) for a, p in merge.items()])


def build_uncertain_merge(table: RepairTable, records: DataFrame, id_col: str, attr: str, outcomes: list[tuple[str, float]]) -> RepairTable:
    """A row for each distinct outcome of merging ``attr`` by several policies with given probabilities.

    Outcomes with one value are one row with their summed probability; a cluster with a single outcome needs no variable.
    The variable of a cluster is its ent_id; ``pick_from`` gives each outcome a share of [0, 1) for sampling.
    """
    total = sum(p for _, p in outcomes)
    clusters = table.df.select("ent_id", "members")
    parts = clusters.select("ent_id", F.explode("members").alias("m__")).join(records.select(id_col, F.col(attr).alias("v__")), F.col("m__") == F.col(id_col))
    values = parts.groupBy("ent_id").agg(*[_policy("v__", p, id_col).cast("double").alias(f"o{i}") for i, (p, _) in enumerate(outcomes)])
    each = values.select("ent_id", F.explode(F.array(*[F.struct(F.col(f"o{i}").alias(attr), F.lit(p / total).alias("p"), F.lit(i).alias("i")) for i, (_, p) in enumerate(outcomes)])).alias("o")).select("ent_id", "o.*")
    each = each.groupBy("ent_id", attr).agg(F.sum("p").alias("pick_prob"), F.min("i").alias("i"))
    w = Window.partitionBy("ent_id").orderBy("i")
    each = each.select("ent_id", attr, "pick_prob", F.row_number().over(w).alias("pick_outcome"), (F.sum("pick_prob").over(w) - F.col("pick_prob")).alias("pick_from"), F.count("*").over(Window.partitionBy("ent_id")).alias("n"))
    rows = table.df.drop(attr).join(each, "ent_id").withColumn("pick_var", F.when(F.col("n") > 1, F.col("ent_id"))).drop("n")
    return replace(table, df=rows, attrs=[*(a for a in table.attrs if a != attr), attr], uncertain=True)


def members_as_outcomes(table: RepairTable, records: DataFrame, id_col: str, attr: str) -> RepairTable:
    """Each member's value is an outcome, all members equally likely."""
    parts = table.df.select("ent_id", F.explode("members").alias("m__")).join(records.select(id_col, F.col(attr).alias("v__")), F.col("m__") == F.col(id_col))
    each = parts.groupBy("ent_id", F.col("v__").alias(attr)).agg(F.count("*").alias("k"))
    w, whole = Window.partitionBy("ent_id").orderBy(attr), Window.partitionBy("ent_id")
    each = each.withColumn("pick_prob", F.col("k") / F.sum("k").over(whole)).withColumn("pick_outcome", F.row_number().over(w)).withColumn("pick_from", F.sum("pick_prob").over(w) - F.col("pick_prob"))
    each = each.withColumn("pick_var", F.when(F.count("*").over(whole) > 1, F.col("ent_id"))).drop("k")
    return replace(table, df=table.df.drop(attr).join(each, "ent_id"), attrs=[*(a for a in table.attrs if a != attr), attr], uncertain=True)


def pick_probs(table: RepairTable) -> DataFrame:
    """(var, outcome, prob) of all merge variables."""
    return table.df.where("pick_var is not null").select(F.col("pick_var").alias("var"), F.col("pick_outcome").alias("outcome"), F.col("pick_prob").alias("prob")).distinct()


def projected_probability(table: RepairTable, attr: str) -> DataFrame:
    """(attr, prob) of a duplicate-free projection of a flat table with uncertain merging, without arrays or Python.

    In a cell of the knob the live rows of one value belong to disjoint clusters, whose variables are independent: the value
    is missing with the product of (1 - outcome share) over the clusters. Products are sums of logarithms.
    """
    k = table.knob
    rows = table.df.select(attr, "ent_id", "p_lo", "p_hi", F.coalesce("pick_prob", F.lit(1.0)).alias("q"))
    rows = rows.groupBy(attr, "ent_id", "p_lo", "p_hi").agg(F.sum("q").alias("q"))
    ends = rows.select(attr, F.explode(F.array("p_lo", "p_hi")).alias("t")).distinct()
    cells = ends.select(attr, "t", F.lead("t").over(Window.partitionBy(attr).orderBy("t")).alias("next")).where("next is not null")
    live = cells.join(rows, attr).where("p_lo <= t and p_hi >= next")
    sure = F.max(F.when(F.col("q") >= 1 - 1e-12, 1).otherwise(0))
    none = F.exp(F.sum(F.when(F.col("q") < 1 - 1e-12, F.log(1 - F.col("q"))).otherwise(0.0)))
    per_cell = live.groupBy(attr, "t", "next").agg(F.when(sure == 1, 1.0).otherwise(1 - none).alias("p"))
    return per_cell.groupBy(attr).agg(F.sum(F.col("p") * k.mass(F.col("t"), F.col("next"))).alias("prob"))
