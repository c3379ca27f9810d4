"""Degrees, bounds, induced subgraphs and neighbourhoods."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

LEFT, RIGHT = 0, 1


def adjacency(edges: DataFrame) -> DataFrame:
    """Both directions of bipartite edges: side, id, nbr."""
    left = edges.select(F.lit(LEFT).cast("tinyint").alias("side"), F.col("u").alias("id"), F.col("v").alias("nbr"))
    right = edges.select(F.lit(RIGHT).cast("tinyint").alias("side"), F.col("v").alias("id"), F.col("u").alias("nbr"))
    return left.union(right)


def degrees(edges: DataFrame) -> DataFrame:
    """side, id, deg. Counts are combined before the shuffle, so hubs are no hot spots."""
    return adjacency(edges).groupBy("side", "id").agg(F.count(F.lit(1)).alias("deg"))


def stats(edges: DataFrame) -> DataFrame:
    """One row: n_left, n_right, n_edges, max_left, max_right."""
    d = degrees(edges)
    left, right = F.col("side") == LEFT, F.col("side") == RIGHT
    return d.agg(
        F.count_if(left).alias("n_left"), F.count_if(right).alias("n_right"), F.coalesce(F.sum(F.when(left, F.col("deg"))), F.lit(0)).alias("n_edges"),
        F.coalesce(F.max(F.when(left, F.col("deg"))), F.lit(0)).alias("max_left"), F.coalesce(F.max(F.when(right, F.col("deg"))), F.lit(0)).alias("max_right"),
    )


def param_bounds(edges: DataFrame) -> DataFrame:
    """Largest non-empty parameters: a_max with b = 1 and b_max with a = 1 are the largest degrees of the sides."""
    return stats(edges).select(F.col("max_left").alias("a_max"), F.col("max_right").alias("b_max"))


def induced(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Edges with both ends in ``nodes`` (side, id)."""
    left = nodes.where(F.col("side") == LEFT).select(F.col("id").alias("u"))
    right = nodes.where(F.col("side") == RIGHT).select(F.col("id").alias("v"))
    return edges.join(left, "u", "left_semi").join(right, "v", "left_semi").select("u", "v")


def khop(edges: DataFrame, nodes: DataFrame, hops: int) -> DataFrame:
    """``nodes`` and all nodes within ``hops`` edges of them."""
    found = nodes.select(F.col("side").cast("tinyint").alias("side"), "id").distinct()
    around = adjacency(edges)
    for _ in range(hops):
        step = found.join(around, ["side", "id"]).select((1 - F.col("side")).cast("tinyint").alias("side"), F.col("nbr").alias("id"))
        found = found.union(step).distinct()
    return found


def unit_core(edges: DataFrame, a: int, b: int) -> DataFrame:
    """The (a, 1)- or (1, b)-core from degrees alone: the strong side's heavy nodes and their neighbours."""
    if min(a, b) != 1:
        raise ValueError("one of a and b must be 1")
    heavy, need = (LEFT, a) if b == 1 else (RIGHT, b)
    strong = degrees(edges).where((F.col("side") == heavy) & (F.col("deg") >= need)).select("side", "id")
    weak = strong.join(adjacency(edges), ["side", "id"]).select(F.lit(1 - heavy).cast("tinyint").alias("side"), F.col("nbr").alias("id")).distinct()
    return strong.union(weak)


def neighbour_bounds(edges: DataFrame) -> DataFrame:
    """side, id, deg and the largest degree of a neighbour: what the index keeps for parameters of 1."""
    d = degrees(edges)
    of_nbr = d.select((1 - F.col("side")).cast("tinyint").alias("side"), F.col("id").alias("nbr"), F.col("deg").alias("nbr_deg"))
    best = adjacency(edges).join(of_nbr, ["side", "nbr"]).groupBy("side", "id").agg(F.max("nbr_deg").alias("max_nbr_deg"))
    return d.join(best, ["side", "id"])
