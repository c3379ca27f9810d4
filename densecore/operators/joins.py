"""Joins that Spark lacks: by a range of a second column, as of a moment, and with groups of which some are very large."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(left: DataFrame, right: DataFrame, key: str, at: str, seconds: int) -> DataFrame:
    """Rows of equal ``key`` with left.at < right.at <= left.at + seconds; other columns must have distinct names.

    Time is cut into bins of the range's length, so a left row meets two bins only and the join is by equality.
    """
    size = F.lit(seconds)

    def bin_of(c: Column) -> Column:
        return F.floor(F.unix_timestamp(c) / size)

    l = left.withColumnsRenamed({at: "_l_at", key: "_key"}).withColumn("_bin", F.explode(F.array(bin_of(F.col("_l_at")), bin_of(F.col("_l_at")) + 1)))
    r = right.withColumnsRenamed({at: "_r_at", key: "_key"}).withColumn("_bin", bin_of(F.col("_r_at")))
    joined = l.join(r, ["_key", "_bin"]).where((F.col("_r_at") > F.col("_l_at")) & (F.col("_r_at") <= F.col("_l_at") + F.make_dt_interval(secs=size)))
    return joined.drop("_bin", "_l_at", "_r_at").withColumnRenamed("_key", key)


def as_of_join(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """``left`` with ``value`` of the latest ``right`` row of the same key at or before ``at``; null without one."""
    columns = [c for c in left.columns if c not in (key, at)]
    a = left.select(key, at, F.struct(*columns).alias("_row"), F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(1).alias("_last"))
    b = right.select(key, at, F.lit(None).cast(a.schema["_row"].dataType).alias("_row"), F.col(value).alias("_v"), F.lit(0).alias("_last"))
    seen = F.last("_v", ignorenulls=True).over(Window.partitionBy(key).orderBy(at, "_last").rowsBetween(Window.unboundedPreceding, 0))
    return a.union(b).withColumn(value, seen).where("_last = 1").select(key, at, "_row.*", value)


#: Keys that are joined by broadcast have more than a HOT_KEYS-th of all rows each, so there are fewer of them than that.
HOT_KEYS = 20_000
HOT_LEAST = 1_000


def join_groups(rows: DataFrame, groups: DataFrame, keys: list[str], size: str, hot_keys: int = HOT_KEYS, hot_least: int = HOT_LEAST) -> DataFrame:
    """``rows`` joined with ``groups``, which has one row for each key and the number of its rows in ``size``.

    Rows of very large groups stay where they are: those groups are broadcast, fewer than ``hot_keys`` by their size.
    The others meet in a shuffle, where no key has more than a ``hot_keys``-th of all rows (or ``hot_least`` rows).
    ``groups`` is read several times, so it should be staged. Null keys join with nothing.
    """
    total, largest = groups.agg(F.sum(size), F.max(size)).first()
    least = max(hot_least, (total or 0) // hot_keys + 1)
    if not largest or largest < least:
        return rows.join(groups, keys)
    hot = groups.where(F.col(size) >= least)
    rest = rows.join(F.broadcast(hot.select(*keys)), keys, "left_anti").join(groups.where(F.col(size) < least), keys)
    return rows.join(F.broadcast(hot), keys).unionByName(rest)
