"""Cost and size measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from densecore.graph import basic
from densecore.storage import shared_dir

_KEY = ["dir", "fixed", "side", "id"]


def timed(make: Callable[[], DataFrame]) -> float:
    """Seconds until a result is complete."""
    began = time.time()
    make().write.format("noop").mode("overwrite").save()
    return time.time() - began


def parquet_bytes(df: DataFrame) -> int:
    """Bytes of a table as Parquet; the copy is deleted again."""
    import uuid

    spark = df.sparkSession
    path = f"{shared_dir(spark)}/size-{uuid.uuid4().hex}"
    df.write.parquet(path)
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    fs = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    size = fs.getContentSummary(at).getLength()
    fs.delete(at, True)
    return size


def changed_layers(before: DataFrame, after: DataFrame) -> DataFrame:
    """One row: index rows and nodes whose reach or layer differs, and the same for reach alone (numbers)."""

    def diff(columns: list[str]) -> DataFrame:
        a, b = before.select(*_KEY, *columns), after.select(*_KEY, *columns)
        return a.exceptAll(b).union(b.exceptAll(a)).select(*_KEY).distinct()

    def size(name: str, columns: list[str]) -> DataFrame:
        return diff(columns).agg(F.count(F.lit(1)).alias(f"{name}_rows"), F.count_distinct("side", "id").alias(f"{name}_nodes"))

    return size("layer", ["reach", "layer"]).crossJoin(size("number", ["reach"])).withColumn("ratio", F.col("layer_rows") / F.greatest(F.lit(1), F.col("number_rows")))


def hop_size(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """One row: ``n_nodes``, and ``n_edges`` that touch them: the size of the one-hop surroundings."""
    touched = basic.adjacency(edges).join(nodes.select("side", "id").distinct(), ["side", "id"], "left_semi")
    return nodes.select("side", "id").distinct().agg(F.count(F.lit(1)).alias("n_nodes")).crossJoin(touched.agg(F.count(F.lit(1)).alias("n_edges")))


class JobCosts:
    """Jobs and stages that a block of code ran, by a job group: ``with JobCosts(spark) as c: ...; c.jobs``."""

    def __init__(self, spark: SparkSession, group: str = "measured"):
        self.context, self.group, self.jobs, self.stages, self.tasks = spark.sparkContext, group, 0, 0, 0

    def __enter__(self) -> JobCosts:
        self.context.setJobGroup(self.group, self.group)
        self._had = set(self.context.statusTracker().getJobIdsForGroup(self.group))
        return self

    def __exit__(self, *_) -> None:
        tracker = self.context.statusTracker()
        mine = [j for j in tracker.getJobIdsForGroup(self.group) if j not in self._had]
        self.jobs = len(mine)
        for info in filter(None, map(tracker.getJobInfo, mine)):
            self.stages += len(info.stageIds)
            self.tasks += sum(s.numTasks for s in filter(None, map(tracker.getStageInfo, info.stageIds)))
        self.context.setLocalProperty("spark.jobGroup.id", None)
