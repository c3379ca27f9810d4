"""Edge lists in text files: delimited readers with a schema, and a data source for the free form of public graph sets."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import StructType

EDGE = "u bigint, v bigint"
TIMED = "u bigint, v bigint, t timestamp"


def read_csv(spark: SparkSession, path: str, schema: str = EDGE, **options) -> DataFrame:
    """Delimited edges; rows that don't fit the schema fail the job rather than become nulls."""
    return spark.read.options(mode="FAILFAST", **options).schema(schema).csv(path)


def read_json(spark: SparkSession, path: str, schema: str = EDGE) -> DataFrame:
    return spark.read.option("mode", "FAILFAST").schema(schema).json(path)


def read_orc(spark: SparkSession, path: str, schema: str = EDGE) -> DataFrame:
    return spark.read.schema(schema).orc(path)


def read_text(spark: SparkSession, path: str) -> DataFrame:
    """``u v [weight] [time]`` by white space, comments behind % or #: the distributed form, by the text reader."""
    lines = spark.read.text(path).where(~F.col("value").rlike(r"^\s*([%#]|$)"))
    parts = F.split(F.trim("value"), r"\s+")
    picked = lines.select(*[F.try_element_at(parts, F.lit(k)).alias(f"p{k}") for k in range(1, 5)])
    return picked.select(F.col("p1").cast("bigint").alias("u"), F.col("p2").cast("bigint").alias("v"), F.col("p3").cast("double").alias("weight"), F.timestamp_seconds(F.col("p4").cast("bigint")).alias("t"))


class EdgeListSource(DataSource):
    """``spark.read.format("edgelist").option("partitions", 4).load(path)``: the same form for files that drivers and executors can open."""

    @classmethod
    def name(cls) -> str:
        return "edgelist"

    def schema(self) -> str:
        return "u bigint, v bigint, weight double, t bigint"

    def reader(self, schema: StructType) -> DataSourceReader:
        return _Reader(self.options)


class _Range(InputPartition):
    def __init__(self, path: str, start: int, end: int):
        self.path, self.start, self.end = path, start, end


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.path, self.parts = options["path"], max(1, int(options.get("partitions", 1)))

    def partitions(self) -> list[_Range]:
        import os

        size = os.path.getsize(self.path)
        step = -(-size // self.parts) or 1
        return [_Range(self.path, k, min(size, k + step)) for k in range(0, max(1, size), step)]

    def read(self, partition: _Range) -> Iterator[tuple]:
        with open(partition.path, "rb") as file:
            file.seek(max(0, partition.start - 1))
            if partition.start:
                file.readline()  # the line across the border belongs to the range before
            while file.tell() < partition.end:
                parts = file.readline().split(b"%")[0].split(b"#")[0].split()
                if len(parts) >= 2:
                    yield int(parts[0]), int(parts[1]), float(parts[2]) if len(parts) > 2 else None, int(parts[3]) if len(parts) > 3 else None


def write_bucketed(edges: DataFrame, name: str, buckets: int, key: str = "u") -> None:
    """A table whose joins on ``key`` need no exchange."""
    edges.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def dense_ids(df: DataFrame, column: str) -> DataFrame:
    """``column`` and ``id``: an injective dictionary from 0 in the order of the values, numbered without a single-task window."""
    from densecore.plans.ordering import with_row_number

    return with_row_number(df.where(F.col(column).isNotNull()).select(column).distinct(), [F.col(column)], "id", "dictionary")
