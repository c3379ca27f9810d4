"""Versioned storage of an index: one folder per version, committed by a marker that is written last."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from densecore.index.compact import CompactIndex


def _fs(spark: SparkSession, path: str):
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), jvm.org.apache.hadoop.fs.Path


def versions(spark: SparkSession, root: str) -> list[int]:
    """Committed versions, oldest first."""
    fs, path = _fs(spark, root)
    if not fs.exists(path(root)):
        return []
    found = [s.getPath().getName() for s in fs.listStatus(path(root))]
    return sorted(int(n[2:]) for n in found if n.startswith("v=") and fs.exists(path(f"{root}/{n}/_COMMITTED")))


def save(index: CompactIndex, root: str, version: int) -> None:
    """Index rows partitioned by lane and sorted by reach, so that a lookup reads a part of one folder; then the edges.

    A version that was cut off has no marker and is written anew; a committed one is left as it is.
    """
    spark = index.rows.sparkSession
    if version in versions(spark, root):
        return
    rows = index.rows.repartitionByRange("dir", "fixed", "reach").sortWithinPartitions("dir", "fixed", "reach")
    rows.write.mode("overwrite").partitionBy("dir", "fixed").parquet(f"{root}/v={version}/rows")
    index.edges.select("u", "v").write.mode("overwrite").parquet(f"{root}/v={version}/edges")
    fs, path = _fs(spark, root)
    fs.create(path(f"{root}/v={version}/_COMMITTED"), True).close()


def load(spark: SparkSession, root: str, version: int | None = None) -> CompactIndex:
    """The given or the latest committed version."""
    known = versions(spark, root)
    if not known or version is not None and version not in known:
        raise ValueError(f"no committed version {version if version is not None else ''} in {root}")
    at = f"{root}/v={known[-1] if version is None else version}"
    rows: DataFrame = spark.read.parquet(f"{at}/rows")
    typed = rows.select(F.col("dir").cast("string"), F.col("fixed").cast("int"), F.col("side").cast("tinyint"), "id", "reach", "layer")
    return CompactIndex(typed, spark.read.parquet(f"{at}/edges"))
