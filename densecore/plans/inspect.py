"""What a physical plan does: for tests and for tuning."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def formatted(df: DataFrame) -> str:
    return df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), "formatted")


def count(df: DataFrame, operator: str) -> int:
    """Nodes of the plan's tree whose name starts with ``operator``."""
    tree = formatted(df).split("\n\n")[0]
    return len(re.findall(rf"[-+* ]{operator}\w* \(\d+\)|^{operator}\w* \(\d+\)", tree, re.M))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"PushedFilters: \[(.*?)\]", formatted(df))


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<(.*?)>\n", formatted(df))


def has_cartesian(df: DataFrame) -> bool:
    return "CartesianProduct" in formatted(df)
