"""The experiments: data size, share of duplicates and width of the knob; sizes, times and overheads against the baselines.

Persons are the customers with corrupted copies, in blocks of nation and segment. Counts are registered queries with SQL; times
and bytes come from ``measure`` and ``sweep``, which the bench runs: clustering with its repair table against one clustering at
the expected knob value, both with the same merged attributes; a stored table against the plain one for select, self-join
and project, with lineage and probability of each row in the result; extraction against clustering anew.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import metrics
from . import oracles as O
from .knob import Knob
from .operators import aggregate as A
from .operators import linkage as L
from .operators import repairs as R
from .plans.scratch import Scratch
from .relation import RepairTable
from .sources.datagen import make_dirty
from .workloads import query, read

BLOCK = ["nation", "segment"]
MERGE = {"cents": "avg", "name": "longest"}
SHARES, WIDTHS, FACTORS = (0, 10, 20, 30, 40, 50), (100, 200, 400, 800), (1, 2, 4)
CENTRE, WIDTH, SHARE = 400, 400, 10


def knob_of(width: float) -> Knob:
    return Knob("tau", CENTRE - width / 2, CENTRE + width / 2)


def persons(spark: SparkSession, sf: str, share: int = SHARE, factor: int = 1) -> DataFrame:
    """Customers with copies; ``factor`` lays as many such tables side by side, in nations of their own."""
    rows = make_dirty(read(spark, sf, "customer"), share)
    return rows.withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(factor - 1)))).select((F.col("key") + F.col("part") * 100_000_000).alias("key"), "name", (F.col("nation") + F.col("part") * 100).alias("nation"), "cents", "segment")


def uncertain(rows: DataFrame, width: float = WIDTH, members: bool = True) -> RepairTable:
    named = rows.withColumn("v", F.col("cents"))
    return L.build_line_linkage(named, id_col="key", value="v", knob=knob_of(width), block=BLOCK, merge=MERGE, name="r", members=members)


def one_shot(rows: DataFrame, x: float = CENTRE) -> DataFrame:
    """The clean table at one knob value, with the same merged attributes."""
    once = L.dedup_line_once(rows, id_col="key", value="cents", threshold=x, block=BLOCK).withColumnRenamed("key", "own")
    met = rows.join(once, F.col("key") == F.col("own"))
    longest = F.min(F.struct((-F.length("name")).alias("n"), F.col("name").alias("v")))["v"]
    return met.groupBy(*BLOCK, "cluster_id").agg(F.avg("cents").alias("cents"), longest.alias("name"), F.count("*").alias("size"))


# -- counts, which any engine gives


def _counted(spark, rows: DataFrame, width: float, axis: int) -> DataFrame:
    t = uncertain(rows, width, members=False)
    once = F.sum(F.when((F.col("p_lo") <= CENTRE) & (F.col("p_hi") > CENTRE), 1).otherwise(0))
    return t.df.agg(F.count("*").alias("rows"), once.alias("at_centre"), F.max("size").alias("largest")).select(F.lit(axis).alias("axis"), "*")


def _together(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def _sql(axis: int, share: int, width: float) -> str:
    spec = dict(p="d", table="dirty", id="key", v="cents", block=BLOCK, lo=CENTRE - width // 2, hi=CENTRE + width // 2)
    return f"SELECT * FROM (WITH {O.dirty(share)}, {O.line(spec, {})} SELECT CAST({axis} AS INTEGER) AS axis, count(*) AS rows, count(*) FILTER (WHERE p_lo <= {CENTRE} AND p_hi > {CENTRE}) AS at_centre, max(size_) AS largest FROM d_rt)"


@query(" UNION ALL ".join(_sql(p, p, WIDTH) for p in SHARES))
def w_sweep_share(spark, sf):
    """Sizes of the repair table and of the clean table over the share of duplicates."""
    return _together([_counted(spark, persons(spark, sf, p), WIDTH, p) for p in SHARES])


@query(" UNION ALL ".join(_sql(w, SHARE, w) for w in WIDTHS))
def w_sweep_width(spark, sf):
    """The same over the width of the knob around one centre."""
    return _together([_counted(spark, persons(spark, sf), w, w) for w in WIDTHS])


@query(f"SELECT CAST(f AS INTEGER) AS axis, CAST(rows * f AS BIGINT) AS rows, CAST(at_centre * f AS BIGINT) AS at_centre, largest FROM ({_sql(0, SHARE, WIDTH)}), (VALUES {', '.join(f'({f})' for f in FACTORS)}) g(f)")
def w_sweep_size(spark, sf):
    """The same over the size of the data: tables side by side."""
    return _together([_counted(spark, persons(spark, sf, factor=f), WIDTH, f) for f in FACTORS])


@query(f"SELECT rows <= 2 * n - 1 AS rows_bounded, repairs <= inner_nodes + 1 AS repairs_bounded FROM (WITH {O.dirty(SHARE)}, {O.line(dict(p='d', table='dirty', id='key', v='cents', block=BLOCK, lo=CENTRE - WIDTH // 2, hi=CENTRE + WIDTH // 2), {})}, {O.cells('d_rt', CENTRE - WIDTH // 2, CENTRE + WIDTH // 2)} SELECT (SELECT count(*) FROM d_rt) AS rows, (SELECT count(*) FROM dirty) AS n, (SELECT count(*) FROM cell) AS repairs, (SELECT count(*) FROM d_rt WHERE size_ > 1) AS inner_nodes)")
def w_bounds(spark, sf):
    """Rows against 2 n - 1, repairs against one more than the clusters of several records."""
    rows = persons(spark, sf)
    stats = R.space_stats(uncertain(rows, members=False)).crossJoin(rows.agg(F.count("*").alias("n")))
    return stats.select((F.col("rows") <= 2 * F.col("n") - 1).alias("rows_bounded"), (F.col("repairs") <= F.col("inner_nodes") + 1).alias("repairs_bounded"))


# -- times and bytes


def measure(spark: SparkSession, sf: str, share: int = SHARE, width: float = WIDTH, factor: int = 1, repeats: int = 3, queries: bool = True) -> dict:
    """One row of measures; times are the least of ``repeats`` runs into a sink that keeps nothing."""
    scratch = Scratch(spark, "experiment")
    rows = scratch.write(persons(spark, sf, share, factor), "persons")
    best = lambda make: metrics.timed(make, repeats)["seconds_min"]
    out: dict = {"records": rows.count(), "share": share, "width": width}
    out["cluster_s"], out["cluster_once_s"] = best(lambda: uncertain(rows, width).df), best(lambda: one_shot(rows))
    out["cluster_overhead"] = metrics.relative_overhead(out["cluster_once_s"], out["cluster_s"])
    out["rows_bytes"] = metrics.parquet_bytes(uncertain(rows, width).df.drop("ent_id", "comp_id"), f"{scratch.path}/table-bytes")
    out["once_bytes"] = metrics.parquet_bytes(one_shot(rows).drop("cluster_id"), f"{scratch.path}/once-bytes")
    if queries:
        path = f"{scratch.path}/stored"
        uncertain(rows, width).save(path)
        table = RepairTable.load(spark, path)
        stored = lambda: table
        plain = lambda: table.df.select("nation", "segment", "name", "cents", "ent_id")
        pairs: dict[str, tuple[Callable, Callable]] = {
            "select": (lambda: stored().select("name").df.select("name", "members", "p_lo", "p_hi"), lambda: plain().select("name")),
            "self_join": (lambda: _self_join(stored()), lambda: _plain_join(plain())),
            "project": (lambda: stored().select_distinct("name").df, lambda: plain().select("name").distinct()),
        }
        for name, (own, base) in pairs.items():
            out[f"{name}_s"], out[f"{name}_plain_s"] = best(own), best(base)
            out[f"{name}_overhead"] = metrics.relative_overhead(out[f"{name}_plain_s"], out[f"{name}_s"])
        out["count_s"] = best(lambda: A.aggregate_distribution(stored(), "count"))
        out["likeliest_s"] = best(lambda: R.most_probable_instance(stored()))
        out["certain_s"] = best(lambda: stored().alpha_certain(0.5).df)
        out["together_s"] = best(lambda: R.cluster_probability(stored(), [0, 10_000_000]))
        out["extract_s"] = best(lambda: stored().at(tau=float(CENTRE)))
        out["extract_index_s"] = best(lambda: RepairTable.lookup(spark, path, float(CENTRE)))
        lazy = R.LazySpace(rows, one_shot, knob_of(width))
        out["recluster_s"] = best(lambda: lazy.at(float(CENTRE)))
    scratch.drop()
    return {k: round(v, 4) if isinstance(v, float) else v for k, v in out.items()}


def _self_join(t: RepairTable) -> DataFrame:
    left = t.with_column("e1", F.col("ent_id")).select("name", "e1")
    right = t.with_column("e2", F.col("ent_id")).rename("name", "other").select("other", "e2")
    met = left.join(right, (F.col("name") == F.col("other")) & (F.col("e1") != F.col("e2")))
    return met.df.select("name", "e1", "e2", "lineage", met.probability().alias("prob"))


def _plain_join(rows: DataFrame) -> DataFrame:
    left, right = rows.select("name", F.col("ent_id").alias("e1")), rows.select(F.col("name").alias("other"), F.col("ent_id").alias("e2"))
    return left.join(right, (F.col("name") == F.col("other")) & (F.col("e1") != F.col("e2"))).select("name", "e1", "e2")


def sweep(spark: SparkSession, sf: str, axis: str, grid: tuple, **fixed) -> list[dict]:
    """Measures over one axis: share, width or factor."""
    return [measure(spark, sf, **({axis: x} | fixed)) for x in grid]
