"""Small helpers shared by the operators of this folder."""

from __future__ import annotations

import ctypes

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from graphkw.session import discard, materialise, remove, shared_dir, ship

try:
    _trim = ctypes.CDLL("libc.so.6").malloc_trim
except (OSError, AttributeError):  # not the GNU library
    _trim = None


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def release() -> None:
    """Give freed memory of this Python worker back to the system; workers outlive tasks and keep it otherwise."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def slices(sizes, limit: int):
    """Index ranges [a, b) whose sizes sum to at most ``limit`` (single larger entries alone)."""
    a, total = 0, 0
    for i, n in enumerate(sizes):
        if i > a and total + n > limit:
            yield a, i
            a, total = i, 0
        total += n
    if len(sizes) > a:
        yield a, len(sizes)


__all__ = ["discard", "materialise", "release", "remove", "shared_dir", "ship", "slices", "table"]
