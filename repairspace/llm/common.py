"""Shared helpers of this subpackage."""

from __future__ import annotations

import ctypes
import functools
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from ..plans.scratch import Scratch, bound_batches, partitions, shared_root

__all__ = ["Scratch", "bound_batches", "partitions", "shared_root", "tidied", "unused", "read"]


def unused(name: str, columns: list[str]) -> str:
    """``name``, made longer until no column has it (names are compared without case, as Spark does)."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name += "_"
    return name


def tidied(function: Callable) -> Callable:
    """A map over Arrow batches that gives freed memory back to the system at its end, as workers live on after their task."""

    @functools.wraps(function)
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from function(batches)
        finally:
            pa.default_memory_pool().release_unused()
            try:
                ctypes.CDLL("libc.so.6").malloc_trim(0)
            except (OSError, AttributeError):  # another C library
                pass

    return run


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")
