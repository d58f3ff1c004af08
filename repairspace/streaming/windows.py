"""Windowed counts over an event stream, optionally through a repair table of its users."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..knob import Knob
from ..relation import RepairTable


def read_events(spark: SparkSession, path: str) -> DataFrame:
    """A file stream of events with a proper event time."""
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def window_counts(events: DataFrame, length: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.withWatermark("ts", late).groupBy(w.alias("w"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))


def entity_counts(events: DataFrame, users: RepairTable, length: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """Probability-weighted events per candidate entity and window: a stream-static join with the unfolded members."""
    members = users.with_probability().select("ent_id", "prob", F.explode("members").alias("user_id"))
    return events.withWatermark("ts", late).join(members, "user_id").groupBy(F.window("ts", length).alias("w"), "ent_id").agg(F.sum("prob").alias("expected"))


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def pairs_within(left: DataFrame, right: DataFrame, within: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """A stream-stream join: events of the right side up to ``within`` after one of the left, by user."""
    a = left.withWatermark("ts", late).select(F.col("user_id").alias("u1"), F.col("ts").alias("t1"), F.col("event_id").alias("e1"))
    b = right.withWatermark("ts", late).select(F.col("user_id").alias("u2"), F.col("ts").alias("t2"), F.col("event_id").alias("e2"))
    return a.join(b, F.expr(f"u1 = u2 AND t2 >= t1 AND t2 <= t1 + INTERVAL {within}"))


def incremental_linkage(records: DataFrame, path: str, knob: Knob, *, id_col: str, value: str, block: list[str]):
    """A batch function for foreachBatch: only blocks that get new records are clustered again; versions lie side by side.

    ``path`` holds the records seen (``records/batch=N``) and the newest rows of each touched block (``rows/batch=N``). A batch that
    is replayed overwrites its own folder, so results are the same after a failure.
    """
    from ..operators.linkage import build_line_linkage

    def step(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        batch.select(*records.columns).write.mode("overwrite").parquet(f"{path}/records/batch={number}")
        seen = spark.read.parquet(f"{path}/records").where(F.col("batch") <= number).drop("batch")
        touched = batch.select(*block).distinct()
        own = seen.join(touched, block, "left_semi").dropDuplicates([id_col])
        table = build_line_linkage(own, id_col=id_col, value=value, knob=knob, block=block)
        table.df.write.mode("overwrite").parquet(f"{path}/rows/batch={number}")

    return step


def current_rows(spark: SparkSession, path: str, block: list[str]) -> DataFrame:
    """The newest rows of each block."""
    rows = spark.read.parquet(f"{path}/rows")
    newest = rows.groupBy(*block).agg(F.max("batch").alias("batch"))
    return rows.join(newest, [*block, "batch"], "left_semi").drop("batch")
