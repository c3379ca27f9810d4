"""Python functions for SQL and DataFrames. Each has a native equal that hot paths use."""

from __future__ import annotations

from math import comb

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType


@F.udf(LongType())
def binomial(n, k):
    """C(n, k); null for null or negative arguments."""
    return None if n is None or k is None or min(n, k) < 0 else comb(n, k)


def binomial_native(n: str | Column, k: str | Column) -> Column:
    n, k = (F.col(x) if isinstance(x, str) else x for x in (n, k))
    return F.when(k <= n, F.factorial(n) / (F.factorial(k) * F.factorial(n - k))).otherwise(0).cast("bigint")


@F.pandas_udf(StringType())
def edge_key(u: pd.Series, v: pd.Series) -> pd.Series:
    """``u-v`` as text."""
    return u.astype("Int64").astype("string") + "-" + v.astype("Int64").astype("string")


@F.pandas_udf(LongType())
def kth_largest(value: pd.Series, k: pd.Series) -> int:
    """Grouped aggregate: the k-th largest value, null if there are fewer; ``k`` is constant in a group."""
    values = value.dropna().to_numpy()
    rank = int(k.iloc[0]) if len(k) else 1
    return int(np.partition(values, -rank)[-rank]) if len(values) >= rank else None


def kth_largest_native(df: DataFrame, keys: list[str], value: str, k: int) -> DataFrame:
    """The same without Python: counts by value first, so a hot group has one row for each distinct value."""
    from pyspark.sql import Window

    counted = df.where(F.col(value).isNotNull()).groupBy(*keys, value).agg(F.count(F.lit(1)).alias("_n"))
    upto = F.sum("_n").over(Window.partitionBy(*keys).orderBy(F.desc(value)).rowsBetween(Window.unboundedPreceding, 0))
    return counted.withColumn("_c", upto).where((F.col("_c") >= k) & (F.col("_c") - F.col("_n") < k)).select(*keys, value)
