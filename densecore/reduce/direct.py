"""Dense subgraphs by their definitions, to check the reductions: repeated support counting on what is left."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from densecore.graph import motifs
from densecore.storage import release, stage


def _until_quiet(start: DataFrame, kept) -> DataFrame:
    """Apply ``kept`` (table -> table of rows that stay) until nothing leaves."""
    now = stage(start, "direct")
    size = now.count()
    while True:
        after = stage(kept(now), "direct")
        left = after.count()
        release(now)
        now = after
        if left == size:
            return now
        size = left


def kcore(edges: DataFrame, k: int) -> DataFrame:
    """``node`` of the k-core of a general graph ``a, b``."""

    def kept(e: DataFrame) -> DataFrame:
        ends = e.select(F.col("a").alias("x")).union(e.select(F.col("b").alias("x"))).groupBy("x").count().where(F.col("count") >= k)
        return e.join(ends.select(F.col("x").alias("a")), "a", "left_semi").join(ends.select(F.col("x").alias("b")), "b", "left_semi").select("a", "b")

    last = _until_quiet(edges.select("a", "b"), kept)
    return last.select(F.col("a").alias("node")).union(last.select("b")).distinct()


def core_numbers(edges: DataFrame) -> DataFrame:
    """``node, number`` of a general graph: the largest k whose k-core has the node."""
    from densecore.reduce.reductions import kcore as reduced

    return reduced(edges).numbers().select(F.col("members")[0].alias("node"), "number")


def truss(edges: DataFrame, k: int) -> DataFrame:
    """``a, b`` of the k-truss: every edge in at least k - 2 triangles of it."""

    def kept(e: DataFrame) -> DataFrame:
        return motifs.clique_support(e, 2, 3).where(F.col("support") >= k - 2).select(F.col("members")[0].alias("a"), F.col("members")[1].alias("b"))

    return _until_quiet(edges.select("a", "b"), kept)


def nucleus(edges: DataFrame, r: int, s: int, k: int) -> DataFrame:
    """``members`` of the r-cliques of the k-(r, s)-nucleus, by counting among the s-cliques whose r-cliques all stay."""
    per = motifs.cliques(edges, s).select(F.col("members").alias("whole"), F.explode(motifs.subsets("members", s, r)).alias("members"))
    small = stage(motifs.cliques(edges, r), "direct")

    def kept(left: DataFrame) -> DataFrame:
        whole = per.join(left, "members", "left_anti").select("whole").distinct()
        counts = per.join(whole, "whole", "left_anti").groupBy("members").count()
        return left.join(counts, "members", "left").where(F.coalesce("count", F.lit(0)) >= k).select("members")

    return _until_quiet(small, kept)


def bitruss(edges: DataFrame, k: int) -> DataFrame:
    """``u, v`` of the k-bitruss: every edge in at least k butterflies of it."""
    return _until_quiet(edges.select("u", "v"), lambda e: motifs.butterfly_support(e).where(F.col("support") >= k).select("u", "v"))
