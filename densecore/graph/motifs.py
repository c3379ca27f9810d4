"""Cliques of a general graph and butterflies of a bipartite one."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def oriented(edges: DataFrame) -> DataFrame:
    """Each edge from its end of lesser (degree, id) to the other: out-degrees stay below the root of twice the edges."""
    ends = edges.select(F.col("a").alias("x")).union(edges.select(F.col("b").alias("x")))
    d = ends.groupBy("x").agg(F.count(F.lit(1)).alias("d"))
    both = edges.join(d.select(F.col("x").alias("a"), F.col("d").alias("da")), "a").join(d.select(F.col("x").alias("b"), F.col("d").alias("db")), "b")
    forward = F.struct("da", "a") < F.struct("db", "b")
    return both.select(F.when(forward, F.col("a")).otherwise(F.col("b")).alias("p"), F.when(forward, F.col("b")).otherwise(F.col("a")).alias("q"))


def cliques(edges: DataFrame, size: int) -> DataFrame:
    """``members``: the sorted ids of every clique of ``size`` vertices.

    Grown vertex by vertex along the orientation: a clique's last-but-one expansions are closed by an edge join for each
    earlier vertex, so no non-clique survives a step.
    """
    if size < 1:
        raise ValueError("size must be positive")
    if size == 1:
        ends = edges.select(F.col("a").alias("x")).union(edges.select(F.col("b").alias("x"))).distinct()
        return ends.select(F.array("x").alias("members"))
    out = oriented(edges)
    grown = out.select(F.col("p").alias("m1"), F.col("q").alias("m2"))
    for k in range(3, size + 1):
        step = out.select(F.col("p").alias(f"m{k - 1}"), F.col("q").alias(f"m{k}"))
        grown = grown.join(step, f"m{k - 1}")
        for j in range(1, k - 1):
            grown = grown.join(out.select(F.col("p").alias(f"m{j}"), F.col("q").alias(f"m{k}")), [f"m{j}", f"m{k}"], "left_semi")
    return grown.select(F.array_sort(F.array(*[f"m{k}" for k in range(1, size + 1)])).alias("members"))


def wedge_estimate(edges: DataFrame) -> DataFrame:
    """One row: wedges centred on either side; listing butterflies costs about the lesser."""
    left = edges.groupBy("u").count().agg(F.sum(F.col("count") * (F.col("count") - 1) / 2).cast("bigint").alias("centred_left"))
    right = edges.groupBy("v").count().agg(F.sum(F.col("count") * (F.col("count") - 1) / 2).cast("bigint").alias("centred_right"))
    return left.crossJoin(right)


def _wedges(edges: DataFrame) -> DataFrame:
    """Pairs of left nodes with each common right node."""
    one, two = edges.select("v", F.col("u").alias("u1")), edges.select("v", F.col("u").alias("u2"))
    return one.join(two, "v").where("u1 < u2")


def butterflies(edges: DataFrame) -> DataFrame:
    """u1 < u2, v1 < v2 with all four edges."""
    w = _wedges(edges)
    return w.select("u1", "u2", F.col("v").alias("v1")).join(w.select("u1", "u2", F.col("v").alias("v2")), ["u1", "u2"]).where("v1 < v2").select("u1", "u2", "v1", "v2")


def butterfly_support(edges: DataFrame) -> DataFrame:
    """u, v, support: butterflies through each edge, counted without listing them."""
    w = _wedges(edges)
    common = w.groupBy("u1", "u2").agg(F.count(F.lit(1)).alias("c"))
    per = w.join(common, ["u1", "u2"]).where("c > 1").select("u1", "u2", "v", (F.col("c") - 1).alias("k"))
    of_edge = per.select(F.col("u1").alias("u"), "v", "k").union(per.select(F.col("u2").alias("u"), "v", "k")).groupBy("u", "v").agg(F.sum("k").alias("support"))
    return edges.select("u", "v").join(of_edge, ["u", "v"], "left").select("u", "v", F.coalesce("support", F.lit(0)).alias("support"))


def clique_support(edges: DataFrame, r: int, s: int) -> DataFrame:
    """``members`` of every r-clique with the number of s-cliques that contain it (0 included)."""
    small = cliques(edges, r)
    inside = cliques(edges, s).select(F.explode(subsets("members", s, r)).alias("members")).groupBy("members").agg(F.count(F.lit(1)).alias("support"))
    return small.join(inside, "members", "left").select("members", F.coalesce("support", F.lit(0)).alias("support"))


def subsets(column: str, s: int, r: int):
    """All r-element subsets of a sorted array of s elements, as an array of sorted arrays."""
    from itertools import combinations

    return F.array(*[F.array(*[F.col(column)[i] for i in chosen]) for chosen in combinations(range(s), r)])
