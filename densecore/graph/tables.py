"""Graphs derived from the tables of a scale-factor folder."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def bipartite_edges(df: DataFrame, u, v) -> DataFrame:
    """Distinct, non-null ``u, v`` of any DataFrame; ids must be integral."""
    picked = df.select(u.cast("bigint").alias("u"), v.cast("bigint").alias("v"))
    return picked.where("u IS NOT NULL AND v IS NOT NULL").distinct()


def general_edges(df: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Canonical ``a < b`` without loops and repeats."""
    picked = df.select(F.least(a, b).cast("bigint").alias("a"), F.greatest(a, b).cast("bigint").alias("b"))
    return picked.where("a < b").distinct()


def _sold(spark: SparkSession, d: str) -> DataFrame:
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    return lines.join(orders, lines.l_orderkey == orders.o_orderkey)


def _of_lines(u: str, v: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda s, d: bipartite_edges(table(s, d, "lineitem"), F.col(u), F.col(v))


def _of_sales(v: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda s, d: bipartite_edges(_sold(s, d), F.col("o_custkey"), F.col(v))


def _of_events(v) -> Callable[[SparkSession, str], DataFrame]:
    return lambda s, d: bipartite_edges(table(s, d, "events"), F.col("user_id"), v())


BIPARTITE: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "G1": _of_lines("l_orderkey", "l_partkey"),
    "G2": _of_sales("l_partkey"),
    "G3": _of_sales("l_suppkey"),
    "G4": _of_lines("l_partkey", "l_suppkey"),
    "G5": _of_lines("l_orderkey", "l_suppkey"),
    "G6": _of_events(lambda: F.get_json_object("props", "$.k")),
    "G7": _of_events(lambda: F.floor((F.unix_timestamp("ts") - F.unix_timestamp(F.lit("2024-01-01").cast("timestamp"))) / 3600)),
    "G8": _of_events(lambda: F.crc32(F.col("event_type").cast("binary"))),
}
#: The same edges in DuckDB SQL.
BIPARTITE_SQL = {
    "G1": "SELECT DISTINCT l_orderkey AS u, l_partkey AS v FROM lineitem",
    "G2": "SELECT DISTINCT o_custkey AS u, l_partkey AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "G3": "SELECT DISTINCT o_custkey AS u, l_suppkey AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "G4": "SELECT DISTINCT l_partkey AS u, l_suppkey AS v FROM lineitem",
    "G5": "SELECT DISTINCT l_orderkey AS u, l_suppkey AS v FROM lineitem",
    "G6": "SELECT DISTINCT user_id AS u, json_extract_string(props, '$.k')::BIGINT AS v FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL",
    "G7": "SELECT DISTINCT user_id AS u, floor((epoch(ts) - epoch(TIMESTAMP '2024-01-01')) / 3600)::BIGINT AS v FROM events",
}


def bipartite(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return BIPARTITE[name](spark, sf_dir)


#: General graph name -> (bipartite graph, the side whose nodes are paired).
GENERAL = {"H1": ("G1", "v"), "H2": ("G5", "v"), "H3": ("G2", "u")}


def general(spark: SparkSession, sf_dir: str, name: str, weight: int) -> DataFrame:
    """Pairs of nodes of one side with at least ``weight`` common neighbours."""
    source, side = GENERAL[name]
    other = "u" if side == "v" else "v"
    edges = bipartite(spark, sf_dir, source)
    left, right = edges.select(F.col(other).alias("_w"), F.col(side).alias("a")), edges.select(F.col(other).alias("_w"), F.col(side).alias("b"))
    return left.join(right, "_w").where("a < b").groupBy("a", "b").count().where(F.col("count") >= weight).select("a", "b")


def general_sql(name: str, weight: int) -> str:
    source, side = GENERAL[name]
    other = "u" if side == "v" else "v"
    return f"SELECT x.{side} AS a, y.{side} AS b FROM ({BIPARTITE_SQL[source]}) x JOIN ({BIPARTITE_SQL[source]}) y ON x.{other} = y.{other} AND x.{side} < y.{side} GROUP BY 1, 2 HAVING count(*) >= {weight}"


def least_by_md5(edges: DataFrame, n: int, x: str = "u", y: str = "v") -> DataFrame:
    """The ``n`` edges with the least md5 of their ids: a sample that any engine draws alike."""
    order = F.md5(F.concat(F.col(x).cast("string"), F.lit("-"), F.col(y).cast("string")).cast("binary"))
    return edges.select(x, y).orderBy(order, x, y).limit(n)


def least_by_md5_sql(edges: str, n: int, x: str = "u", y: str = "v") -> str:
    return f"SELECT {x}, {y} FROM ({edges}) ORDER BY md5({x} || '-' || {y}), {x}, {y} LIMIT {n}"
