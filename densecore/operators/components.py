"""Connected components by alternating star contractions.

Every round hangs the neighbours of each node under the least of them: first the larger neighbours,
then the smaller ones. Minima are combined before the shuffle and joined back, so a node with very
many neighbours is never gathered in one task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from densecore.storage import release, stage

MAX_ROUNDS = 60


def _digest(edges: DataFrame) -> tuple[int, int]:
    row = edges.agg(F.count(F.lit(1)).alias("n"), F.expr("bit_xor(xxhash64(u, v))").alias("h")).first()
    return row["n"], row["h"] or 0


def _larger(edges: DataFrame) -> DataFrame:
    both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    moved = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.where("u <> v").distinct()


def _smaller(edges: DataFrame) -> DataFrame:
    # here u > v for every edge
    least = edges.groupBy("u").agg(F.min("v").alias("m"))
    moved = edges.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.union(least.select("u", F.col("m").alias("v"))).where("u <> v").distinct()


def connected_components(edges: DataFrame, max_rounds: int = MAX_ROUNDS) -> DataFrame:
    """``node``, ``component`` (the least node reachable) for every node of the BIGINT edge table ``u, v``.

    Self loops, repeated edges and edges with a null end are ignored; nodes without edges do not appear.
    Raises if the contraction hasn't settled after ``max_rounds``.
    """
    clean = edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
    now = stage(clean, "components")
    seen = _digest(now)
    for _ in range(max_rounds):
        if not seen[0]:
            break
        after = stage(_smaller(_larger(now)), "components")
        then = _digest(after)
        release(now)
        now = after
        if then == seen:
            break
        seen = then
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).union(
        now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    )
