"""Cost measures: times, sizes, overheads, and what a plan contains."""

from __future__ import annotations

import re
import time
from collections import Counter
from collections.abc import Callable

from pyspark.sql import DataFrame


def timed(make: Callable[[], DataFrame], repeats: int = 5) -> dict[str, float]:
    """Mean and least seconds of running a query into the noop sink."""
    seconds = []
    for _ in range(repeats):
        start = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        seconds.append(time.perf_counter() - start)
    return {"seconds_mean": sum(seconds) / len(seconds), "seconds_min": min(seconds)}


def relative_overhead(base: float, other: float) -> float:
    return (other - base) / base


def parquet_bytes(df: DataFrame, path: str) -> int:
    df.write.mode("overwrite").parquet(path)
    jvm = df.sparkSession._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).getContentSummary(at).getLength()


def plan_metrics(df: DataFrame) -> dict:
    """Exchanges, joins, Python nodes, pushed filters and windows without a partition in a plan's text."""
    text = df._jdf.queryExecution().executedPlan().toString()
    found = Counter(re.findall(r"\b(Exchange|BroadcastExchange|SortMergeJoin|BroadcastHashJoin|ShuffledHashJoin|BroadcastNestedLoopJoin|CartesianProduct|Window|MapInArrow|FlatMapGroupsInArrow|ArrowEvalPython)\b", text))
    return dict(found) | {"pushed": re.findall(r"PushedFilters: \[([^\]]*)\]", text), "single_partition": text.count("SinglePartition")}
