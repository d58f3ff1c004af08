"""Repair tables and relational algebra over them.

A flat table has one row per cluster with scalar bounds ``p_lo`` and ``p_hi`` (and ``pick_var``, ``pick_outcome`` where merging
is uncertain). A nested table holds results of joins and duplicate-free projections: ``lineage`` and ``support`` arrays. Selection,
bag projection and joins over a shared knob stay flat; everything is declared as DataFrame operations.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import formula as fm
from .knob import Discrete, Histogram, Knob, Restricted, Triangular, TruncatedExponential, TruncatedNormal, Uniform

_DENSITIES = {c.__name__: c for c in (Uniform, Histogram, Triangular, TruncatedNormal, TruncatedExponential, Discrete)}


class UnsupportedForPicks(ValueError):
    """The exact algorithm is exponential in the merge outcomes; expected_agg and sample_distribution are not."""


def density_json(d) -> dict:
    if isinstance(d, Restricted):
        return {"kind": "Restricted", "base": density_json(d.base), "regions": d.regions}
    return {"kind": type(d).__name__} | {k: v for k, v in vars(d).items()}


def density_of(spec: dict):
    spec = dict(spec)
    kind = spec.pop("kind")
    if kind == "Restricted":
        return Restricted(density_of(spec["base"]), tuple(map(tuple, spec["regions"])))
    return _DENSITIES[kind](**{k: tuple(v) if isinstance(v, list) else v for k, v in spec.items()})


@dataclass(frozen=True)
class RepairTable:
    df: DataFrame
    knobs: list[Knob]
    attrs: list[str]
    layout: str = "flat"
    name: str = "r"
    pick_prob: dict[tuple[int, int], float] = field(default_factory=dict)
    #: Merge outcomes with their shares in the columns pick_var, pick_outcome and pick_prob of a flat table.
    uncertain: bool = False
    #: (rec_id, comp_id, pos) of a hierarchy: the places to which left and right refer.
    leaves: DataFrame | None = None
    #: (rows, left, right, condition) of a join of boxes: while ``df`` is still those rows, the sides stand for their pairs.
    product: tuple[DataFrame, RepairTable, RepairTable, str] | None = None

    # -- layout

    @property
    def knob(self) -> Knob:
        if len(self.knobs) != 1:
            raise ValueError("the table has several knobs")
        return self.knobs[0]

    @property
    def has_picks(self) -> bool:
        return self.uncertain or bool(self.pick_prob)

    def with_members(self) -> RepairTable:
        """The same flat table with the sorted members of each cluster, from the places of the records."""
        if "members" in self.df.columns or self.leaves is None:
            return self
        spans = self.df.select("ent_id", "comp_id", "left", "right")
        own = spans.join(self.leaves, "comp_id").where("pos between left and right").groupBy("ent_id").agg(F.sort_array(F.collect_list("rec_id")).alias("members"))
        return replace(self, df=self.df.join(own, "ent_id"))

    def nested(self) -> RepairTable:
        """The same table with lineage and support as arrays."""
        if self.layout == "nested":
            return self
        c = self.df.columns
        picks = ("pick_var", "pick_outcome") if "pick_var" in c else (None, None)
        support = fm.base_support(F.col("p_lo"), F.col("p_hi"), *(F.col(p) if p else None for p in picks))
        out = self.df.select(*self.attrs, fm.base_lineage(self.name, F.col("members")).alias("lineage"), support.alias("support"))
        return replace(self, df=out, layout="nested")

    def to_df(self) -> DataFrame:
        return self.df

    def restricted(self, df: DataFrame) -> RepairTable:
        return replace(self, df=df)

    # -- relational operators

    def where(self, condition: Column | str) -> RepairTable:
        """Selection: rows that satisfy the condition, lineage and support as they are."""
        return self.restricted(self.df.filter(condition))

    def select(self, *attrs: str) -> RepairTable:
        """Projection with duplicates."""
        other = [c for c in self.df.columns if c not in self.attrs]
        return replace(self, df=self.df.select(*attrs, *other), attrs=list(attrs))

    def with_column(self, name: str, expr: Column) -> RepairTable:
        attrs = self.attrs if name in self.attrs else [*self.attrs, name]
        return replace(self, df=self.df.withColumn(name, expr), attrs=attrs)

    def rename(self, old: str, new: str) -> RepairTable:
        return replace(self, df=self.df.withColumnRenamed(old, new), attrs=[new if a == old else a for a in self.attrs])

    def order_by(self, *by) -> DataFrame:
        return self.df.orderBy(*by)

    def limit(self, n: int, *by) -> DataFrame:
        """The first rows in an order, for presentation: what is left is no repair table."""
        return self.df.orderBy(*by).limit(n)

    def select_distinct(self, *attrs: str) -> RepairTable:
        """Duplicate-free projection: equal rows become one, whose formulas are the OR of theirs."""
        t = self.nested()
        rows = t.df.groupBy(*attrs).agg(fm.disjunction(F.col("lineage"), F.col("support")).alias("pairs"))
        return replace(t, df=rows.select(*attrs, fm.lineage_of(F.col("pairs")).alias("lineage"), fm.support_of(F.col("pairs")).alias("support")), attrs=list(attrs))

    def distinct_intervals(self, *attrs: str) -> DataFrame:
        """(attrs, p_lo, p_hi) of the union of equal rows' intervals, disjoint; for groups too large for an array.

        A row opens a new interval if no earlier one of its group reaches it; two windows per group, no arrays.
        """
        from pyspark.sql import Window

        w = Window.partitionBy(*attrs).orderBy("p_lo", "p_hi")
        rows = self.df.select(*attrs, "p_lo", "p_hi").withColumn("reach", F.max("p_hi").over(w.rowsBetween(Window.unboundedPreceding, -1)))
        rows = rows.withColumn("part", F.sum(F.when(F.col("reach") >= F.col("p_lo"), 0).otherwise(1)).over(w.rowsBetween(Window.unboundedPreceding, 0)))
        return rows.groupBy(*attrs, "part").agg(F.min("p_lo").alias("p_lo"), F.max("p_hi").alias("p_hi")).drop("part")

    def rename_knob(self, new: str) -> RepairTable:
        """An independent copy: its knob is another variable."""
        return replace(self, knobs=[replace(self.knob, name=new)], name=new)

    def join(self, other: RepairTable, on: Column | None = None, keep_impossible: bool = False, at_least: tuple[Column, Column, float] | None = None) -> RepairTable:
        """Join on a condition over the attributes (which must have different names); formulas are ANDed.

        If both tables are flat over the same knob, the overlap of their lives is part of the join condition. ``at_least``
        (a column of this table, one of the other, a bucket width) asks for pairs whose first value is not below the
        second, found through buckets instead of comparing all pairs; ``on`` then holds further conditions.
        """
        from .operators.candidates import range_join_ge

        def met_by(left: DataFrame, right: DataFrame, condition: Column | None) -> DataFrame:
            if at_least is None:
                return left.join(right, condition)
            met = range_join_ge(left, at_least[0], right, at_least[1], at_least[2])
            return met if condition is None else met.where(condition)

        clash = set(self.attrs) & set(other.attrs)
        if clash:
            raise ValueError(f"attributes of both sides: {sorted(clash)}")
        knobs = [*self.knobs, *(k for k in other.knobs if k.name not in {x.name for x in self.knobs})]
        both_flat = self.layout == other.layout == "flat"
        if both_flat and not keep_impossible and {k.name for k in self.knobs} & {k.name for k in other.knobs}:
            left = self.df.select(*self.attrs, F.col("p_lo").alias("lo_1"), F.col("p_hi").alias("hi_1"), *self._formula_parts("1"))
            right = other.df.select(*other.attrs, F.col("p_lo").alias("lo_2"), F.col("p_hi").alias("hi_2"), *other._formula_parts("2"))
            overlap = (F.col("lo_1") < F.col("hi_2")) & (F.col("lo_2") < F.col("hi_1"))
            met = met_by(left, right, overlap if on is None else on & overlap)
            if not self.has_picks and not other.has_picks and len(knobs) == 1:
                # one clause each: scalar bounds beside the formulas, so that a probability needs no array
                attrs = [*self.attrs, *other.attrs]
                lineage = F.array(F.array_sort(F.array_union(F.get("lineage_1", F.lit(0)), F.get("lineage_2", F.lit(0))))).cast(fm.LINEAGE)
                lo, hi = F.greatest("lo_1", "lo_2"), F.least("hi_1", "hi_2")
                out = met.select(*attrs, lineage.alias("lineage"), fm.base_support(lo, hi).alias("support"), lo.alias("p_lo"), hi.alias("p_hi"))
                return RepairTable(out, knobs, attrs, "nested", f"{self.name}*{other.name}")
        else:
            left, right = self._prepared("1"), other._prepared("2")
            met = met_by(left, right, on)
        s1 = fm.pad(F.col("support_1"), [k.name for k in self.knobs], knobs)
        s2 = fm.pad(F.col("support_2"), [k.name for k in other.knobs], knobs)
        pairs = fm.conjunction(F.col("lineage_1"), s1, F.col("lineage_2"), s2)
        attrs = [*self.attrs, *other.attrs]
        out = met.select(*attrs, pairs.alias("pairs"))
        if not keep_impossible:
            out = out.where(F.size("pairs") > 0)
        out = out.select(*attrs, fm.lineage_of(F.col("pairs")).alias("lineage"), fm.support_of(F.col("pairs")).alias("support"))
        return RepairTable(out, knobs, attrs, "nested", f"{self.name}*{other.name}", self.pick_prob | other.pick_prob, self.uncertain or other.uncertain)

    #: Classes of keys that meet apart in a product without a shuffle.
    KEY_CLASSES = 16

    def join_rows(self, other: RepairTable, on: Column | None = None, at_least: tuple[Column, Column, float] | None = None, texts: bool = False, parts: int = 1, key: tuple[str, str] | None = None) -> DataFrame:
        """The join's rows without formulas: attributes, ``row_id``, and ``prob``; each side's bounds as ``lo_1``, ``hi_1``, ``lo_2`` and ``hi_2``.

        For flat tables without merge outcomes. Texts of the sides' members (``text_1``, ``text_2``) and, for different knobs, their
        masses are made before the join, so that a pair only copies them. With ``at_least`` or a ``key`` (equal columns of both sides) each
        side is written once and the pairs come from products of the written parts: no row is shuffled or copied for its pairs. Otherwise
        rows are dealt into ``parts``.
        """
        if self.layout != "flat" or other.layout != "flat" or self.has_picks or other.has_picks:
            raise ValueError("plain rows need flat tables without merge outcomes")
        clash = set(self.attrs) & set(other.attrs)
        if clash:
            raise ValueError(f"attributes of both sides: {sorted(clash)}")
        shared = self.knob.name == other.knob.name

        def side(t: RepairTable, tag: str) -> DataFrame:
            own = [F.col("ent_id").alias(f"ent_{tag}"), F.col("p_lo").alias(f"lo_{tag}"), F.col("p_hi").alias(f"hi_{tag}"), t.knob.mass(F.col("p_lo"), F.col("p_hi")).alias(f"mass_{tag}")]
            return t.df.select(*t.attrs, *own, *([fm.members_text(F.col("members")).alias(f"text_{tag}")] if texts else []))

        left, right = side(self, "1"), side(other, "2")
        overlap = (F.col("lo_1") < F.col("hi_2")) & (F.col("lo_2") < F.col("hi_1"))
        condition = overlap if shared and on is None else on & overlap if shared else on
        if at_least is not None or key is not None:
            met = self._product(left, right, condition, at_least, key)
        else:
            if parts > 1:
                left = left.withColumn("part_1", F.pmod(F.xxhash64("ent_1"), F.lit(parts)))
                right = right.withColumn("part_2", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(parts - 1).cast("bigint"))))
                dealt = F.col("part_1") == F.col("part_2")
                condition = dealt if condition is None else condition & dealt
            met = left.join(right, condition)
        prob = self.knob.mass(F.greatest("lo_1", "lo_2"), F.least("hi_1", "hi_2")) if shared else F.col("mass_1") * F.col("mass_2")
        kept = ["lo_1", "hi_1", "lo_2", "hi_2", *(("text_1", "text_2") if texts else ())]
        return met.select(*self.attrs, *other.attrs, *kept, F.xxhash64("ent_1", "ent_2").alias("row_id"), prob.alias("prob"))

    def _product(self, left: DataFrame, right: DataFrame, condition: Column | None, at_least: tuple[Column, Column, float] | None, key: tuple[str, str] | None) -> DataFrame:
        """Pairs of rows from written sides: every part of the left files with every part of the right ones, by classes of the key.

        With ``at_least`` only left rows that reach the least right value are written, and only right rows that the greatest left value reaches are read.
        """
        from .plans.scratch import Scratch

        spark = self.df.sparkSession
        scratch = Scratch(spark, "sides")

        def written(df: DataFrame, name: str, column: str | None) -> DataFrame:
            if column is None:
                return scratch.write(df, name)
            df = df.withColumn("class__", F.pmod(F.xxhash64(column), F.lit(self.KEY_CLASSES)).cast("int"))
            df.write.mode("overwrite").partitionBy("class__").parquet(f"{scratch.path}/{name}")
            return spark.read.schema(df.schema).parquet(f"{scratch.path}/{name}")

        one, two = key or (None, None)
        if at_least is not None:
            left, right = left.withColumn("h__", at_least[0]), right.withColumn("l__", at_least[1])
        right = written(right, "right", two)
        if at_least is not None:
            left = left.where(F.col("h__") >= F.lit(right.agg(F.min("l__")).first()[0]))
        left = written(left, "left", one)
        if at_least is not None:
            right = right.where(F.col("l__") <= F.lit(left.agg(F.max("h__")).first()[0]))
            reached = F.col("h__") >= F.col("l__")
            condition = reached if condition is None else condition & reached
        if key is None:
            return left.hint("shuffle_replicate_nl").join(right, condition).drop("h__", "l__")
        equal = F.col(one) == F.col(two)
        condition = equal if condition is None else equal & condition
        met = None
        for k in range(self.KEY_CLASSES):
            own, others = (df.where(F.col("class__") == k).drop("class__") for df in (left, right))
            each = own.hint("shuffle_replicate_nl").join(others, condition)
            met = each if met is None else met.unionByName(each)
        return met.drop("h__", "l__")

    def join_boxes(self, other: RepairTable, on: Column | str | None = None, at_least: tuple[Column, Column, float] | None = None, parts: int = 1) -> RepairTable:
        """The join of flat tables over different knobs with one box a row and ``row_id`` in place of the lineage.

        A condition as SQL text can be stored, so that a region index keeps the sides of the pairs instead of the pairs.
        """
        if self.knob.name == other.knob.name:
            raise ValueError("the tables share their knob")
        attrs = [*self.attrs, *other.attrs]
        met = self.join_rows(other, F.expr(on) if isinstance(on, str) else on, at_least, parts=parts)
        box = F.array(*[F.struct(F.col(f"lo_{i}").alias("lo"), F.col(f"hi_{i}").alias("hi")) for i in (1, 2)])
        none = F.array().cast("array<struct<var:bigint,outcome:int>>")
        support = F.array(F.struct(box.alias("box"), none.alias("picks"))).cast(fm.SUPPORT)
        rows = met.select(*attrs, "row_id", support.alias("support"))
        product = (rows, self, other, on) if isinstance(on, str) and at_least is None else None
        return RepairTable(rows, [self.knob, other.knob], attrs, "nested", f"{self.name}*{other.name}", product=product)

    def _formula_parts(self, tag: str) -> list[Column]:
        picks = ("pick_var", "pick_outcome") if "pick_var" in self.df.columns else (None, None)
        return [fm.base_lineage(self.name, F.col("members")).alias(f"lineage_{tag}"), fm.base_support(F.col("p_lo"), F.col("p_hi"), *(F.col(p) if p else None for p in picks)).alias(f"support_{tag}")]

    def _prepared(self, tag: str) -> DataFrame:
        t = self.nested()
        return t.df.withColumnsRenamed({"lineage": f"lineage_{tag}", "support": f"support_{tag}"})

    # -- probability and extraction

    def probability(self) -> Column:
        """Membership probability of a row, from its support."""
        if self.layout == "flat":
            mass = self.knob.mass(F.col("p_lo"), F.col("p_hi"))
            if "pick_prob" in self.df.columns:
                return mass * F.coalesce(F.col("pick_prob"), F.lit(1.0))
            if not self.has_picks:
                return mass
            pairs = [x for (v, o), p in self.pick_prob.items() for x in (F.struct(F.lit(v).cast("bigint").alias("v"), F.lit(o).alias("o")), F.lit(p))]
            found = F.element_at(F.create_map(*pairs), F.struct(F.col("pick_var").cast("bigint").alias("v"), F.col("pick_outcome").alias("o")))
            return mass * F.when(F.col("pick_var").isNull(), F.lit(1.0)).otherwise(found)
        if self.uncertain and not self.pick_prob:
            raise UnsupportedForPicks("formulas with merge outcomes need their probabilities in pick_prob; see merge.projected_probability")
        if len(self.knobs) == 1 and "p_lo" in self.df.columns:
            return self.knob.mass(F.col("p_lo"), F.col("p_hi"))
        return fm.support_probability(F.col("support"), self.knobs, self.pick_prob)

    def with_probability(self, name: str = "prob") -> DataFrame:
        return self.df.withColumn(name, self.probability())

    def alpha_certain(self, alpha: float) -> RepairTable:
        """Rows with a membership probability of ``alpha`` at least (up to rounding of sums)."""
        return self.restricted(self.df.where(self.probability() >= alpha - 1e-12))

    def at(self, **point: float) -> DataFrame:
        """The clean instance at knob values: attributes of the rows that live there (all merge outcomes, if merging is uncertain)."""
        if self.layout == "flat":
            return self.df.where(self.knob.contains(F.col("p_lo"), F.col("p_hi"), point[self.knob.name])).select(*self.attrs)
        return self.df.where(fm.support_contains(F.col("support"), self.knobs, point)).select(*self.attrs)

    # -- storage

    def save(self, path: str, buckets: int = 16) -> None:
        """Parquet, by length of life and sorted by its bounds, so that extraction skips files and row groups; knobs beside it."""
        df = self.df
        if self.layout == "flat":
            width = self.knob.hi - self.knob.lo
            life = F.least(F.floor((F.col("p_hi") - F.col("p_lo")) / width * buckets), F.lit(buckets - 1)).cast("int")
            df = df.withColumn("life", life).repartition("life", F.floor((F.col("p_lo") - self.knob.lo) / width * buckets)).sortWithinPartitions("p_lo", "p_hi")
            df.write.mode("overwrite").partitionBy("life").parquet(f"{path}/rows")
        else:
            df.write.mode("overwrite").parquet(f"{path}/rows")
        meta = {"knobs": [{"name": k.name, "lo": k.lo, "hi": k.hi, "closed": k.closed, "density": density_json(k.density)} for k in self.knobs], "attrs": self.attrs, "layout": self.layout, "name": self.name, "pick_prob": [[v, o, p] for (v, o), p in self.pick_prob.items()], "uncertain": self.uncertain, "leaves": self.leaves is not None}
        if self.leaves is not None:
            self.leaves.repartition("comp_id").sortWithinPartitions("comp_id", "pos").write.mode("overwrite").parquet(f"{path}/leaves")
        df.sparkSession.range(1).select(F.lit(json.dumps(meta)).alias("value")).coalesce(1).write.mode("overwrite").text(f"{path}/knobs")

    @staticmethod
    def load(spark: SparkSession, path: str) -> RepairTable:
        meta = json.loads(spark.read.text(f"{path}/knobs").first()[0])
        knobs = [Knob(k["name"], k["lo"], k["hi"], density_of(k["density"]), k["closed"]) for k in meta["knobs"]]
        df = spark.read.parquet(f"{path}/rows")
        return RepairTable(df.drop("life"), knobs, meta["attrs"], meta["layout"], meta["name"], {(v, o): p for v, o, p in meta["pick_prob"]}, meta["uncertain"], spark.read.parquet(f"{path}/leaves") if meta["leaves"] else None)

    @staticmethod
    def lookup(spark: SparkSession, path: str, x: float, buckets: int = 16) -> DataFrame:
        """Indexed extraction from a saved flat table.

        A row of life bucket b is at least b / buckets of the range long, so its bounds are narrow: the scan prunes folders and,
        by the order of ``p_lo``, row groups.
        """
        t = RepairTable.load(spark, path)
        width, parts = t.knob.hi - t.knob.lo, None
        df = spark.read.parquet(f"{path}/rows")
        for b in range(buckets):
            # a life of bucket b is shorter than (b + 1) / buckets of the range, which bounds p_lo from below
            near = F.col("life") == b
            if b < buckets - 1:
                near = near & (F.col("p_lo") > x - (b + 1) * width / buckets)
            parts = near if parts is None else parts | near
        return df.where(parts & t.knob.contains(F.col("p_lo"), F.col("p_hi"), x)).select(*t.attrs)


def apply_alpha_pushdown(left: RepairTable, right: RepairTable, on: Column | None, alpha: float, at_least: tuple[Column, Column, float] | None = None) -> RepairTable:
    """Join of the alpha-certain rows: a conjunction is no likelier than its parts, so both sides are cut before the join."""
    return left.alpha_certain(alpha).join(right.alpha_certain(alpha), on, at_least=at_least).alpha_certain(alpha)


def apply_point_pushdown(left: RepairTable, right: RepairTable, on: Column, **point: float) -> DataFrame:
    """A join's clean instance: extract both sides first, then join them plainly."""
    return left.at(**point).join(right.at(**point), on)

