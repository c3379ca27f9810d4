"""Intermediate tables in the folder that all executors share.

Iterative plans cut their lineage here: a table is written once as Parquet and read back, so a lost
executor costs a re-read and not a recomputation.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_written: dict[str, SparkSession] = {}
#: Rows that Parquet's writer takes before it looks at sizes; 100 by its defaults.
_ROW_CHECKS = ("parquet.block.size.row.check.min", "parquet.page.size.row.check.min")


def shared_dir(spark: SparkSession) -> str:
    """The checkpoint folder of the session; a temporary one only on a local master without the setting."""
    context = spark.sparkContext
    found = context._jsc.sc().getCheckpointDir()
    if found.isDefined():
        return found.get()
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not context.master.startswith("local") or context.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="densecore-")
    context.setCheckpointDir(folder)
    return context._jsc.sc().getCheckpointDir().get()


def stage(df: DataFrame, label: str, block_bytes: int | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and read it back; the result has no lineage before the files.

    ``block_bytes`` bounds the written bytes of Parquet's row groups, which writers and readers hold at once, beyond 10 rows.
    Pages are a sixteenth of it, beyond 10 rows too: what is allocated for a page is not large for the collector then.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    bounds = {} if block_bytes is None else {"parquet.block.size": block_bytes, "parquet.page.size": block_bytes // 16} | dict.fromkeys(_ROW_CHECKS, 10)
    df.write.options(**bounds).parquet(path)
    _written[path] = spark
    back = spark.read.schema(df.schema).parquet(path)
    back._densecore_path = path
    return back


def staged(df: DataFrame, label: str) -> DataFrame:
    """``df`` itself if it is a staged table, else staged."""
    return df if getattr(df, "_densecore_path", None) in _written else stage(df, label)


def release(*tables: DataFrame | None) -> None:
    """Delete staged tables that nothing will read again. Tables that weren't staged are left alone."""
    for table in tables:
        path = getattr(table, "_densecore_path", None)
        if path and _written.pop(path, None) is not None:
            _delete(table.sparkSession, path)


def _delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


@atexit.register
def _sweep() -> None:
    for path, spark in list(_written.items()):
        try:
            if spark.sparkContext._jsc is not None:
                _delete(spark, path)
        except Exception:  # noqa: BLE001  the JVM may be gone at exit; its files then go with the cluster's folder
            return
