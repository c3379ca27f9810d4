"""Session helpers."""

from __future__ import annotations

import os

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

_ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def share_code(spark: SparkSession) -> SparkSession:
    """Let Python workers of this machine import the package wherever the driver was started.

    On a cluster the package is installed or sent with --py-files; the extra path does no harm there.
    """
    known = spark.sparkContext.environment.get("PYTHONPATH", "")
    if _ROOT not in known.split(os.pathsep):
        spark.sparkContext.environment["PYTHONPATH"] = os.pathsep.join(p for p in (_ROOT, known) if p)
    return spark


def garbage_collected() -> Column:
    """Some text; wherever it is evaluated, the executor's JVM makes a full collection first."""
    return F.expr("java_method('java.lang.System', 'gc')")


def collect_garbage(spark: SparkSession) -> int:
    """Let every executor's JVM give memory back: a heap that an earlier step widened is kept otherwise. Number of tasks that asked for it.

    A full collection narrows the heap to what lives and frees the direct buffers that dead objects held. One task for each
    core, so that every executor gets some while nothing else runs.
    """
    tasks = spark.sparkContext.defaultParallelism
    asked = spark.range(0, tasks, 1, tasks).select(garbage_collected().alias("done"))
    return asked.where("done IS NOT NULL").count()
