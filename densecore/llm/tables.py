"""Readers and text expressions that the operators share."""

from __future__ import annotations

import contextlib
import ctypes
import functools
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# The white space that separates words, as a regular-expression class.
SPACE = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def word_count(text: str | Column) -> Column:
    """Number of words of a whole text, 0 for null."""
    found = F.size(F.regexp_extract_all(text, F.lit(WORD), F.lit(0)))
    return F.when(F.col(text).isNull() if isinstance(text, str) else text.isNull(), 0).otherwise(found).cast("bigint")


def id_remainder(column: str, modulus: int) -> Column:
    """crc32 of the id written as text, modulo ``modulus``; null ids count as the empty text."""
    return F.crc32(F.coalesce(F.col(column).cast("string"), F.lit(""))) % modulus


def lean(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """``run`` for mapInArrow or mapInPandas, after which the worker gives unused memory back: workers outlive their tasks."""

    @functools.wraps(run)
    def wrapped(batches: Iterator) -> Iterator:
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
            if trim is not None:
                trim(0)

    return wrapped


@contextlib.contextmanager
def small_batches(spark: SparkSession, rows: int, size: int) -> Iterator[None]:
    """Arrow batches of about ``rows`` rows and ``size`` bytes at most for what is written inside, a longer row alone.

    Both ends of a Python task hold a whole batch and its buffers, and rows in the order of their length make batches of
    long ones only.
    """
    most = {"spark.sql.execution.arrow.maxRecordsPerBatch": rows, "spark.sql.execution.arrow.maxBytesPerBatch": size}
    before = {key: spark.conf.get(key) for key in most}
    for key, n in most.items():
        now = int(before[key].rstrip("b"))
        spark.conf.set(key, str(n if now <= 0 else min(n, now)))
    try:
        yield
    finally:
        for key, value in before.items():
            spark.conf.set(key, value)
