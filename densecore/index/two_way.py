"""The two-way onion index: A lanes for every b and B lanes for every a, paired at common points."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from densecore.graph import basic
from densecore.index import arrays
from densecore.index.compact import as_rows
from densecore.peel import frames, kernel
from densecore.storage import stage

#: Predicted rows up to which lanes are peeled as arrays; the index has one row for every node and parameter it reaches.
MOST_ROWS = 50_000_000


def lane_starts(edges: DataFrame) -> DataFrame:
    """Lane state of all lanes from parameter 1 on, at the upper bound: a node is in those that its own or a neighbour's degree allows."""
    bounds = basic.neighbour_bounds(edges)
    left = F.col("side") == basic.LEFT

    def lanes(direction: str, most) -> DataFrame:
        return bounds.select(F.lit(direction).alias("dir"), F.explode(F.sequence(F.lit(1), most.cast("int"))).alias("fixed"), F.col("side").cast("tinyint").alias("side"), "id", F.lit(1).alias("start"), F.lit(frames.NEVER).alias("value"))

    return lanes("A", F.when(left, F.col("max_nbr_deg")).otherwise(F.col("deg"))).union(lanes("B", F.when(left, F.col("deg")).otherwise(F.col("max_nbr_deg"))))


class TwoWayIndex:
    """``lanes``: index rows of all lanes from parameter 1 on; ``points()``: the paired form."""

    def __init__(self, lanes: DataFrame, edges: DataFrame):
        self.lanes, self.edges = lanes, edges

    @classmethod
    def build(cls, edges: DataFrame, most_rows: int = MOST_ROWS, limit: int = arrays.LIMIT) -> TwoWayIndex:
        """Lanes are peeled as arrays while edges and predicted rows are within the limits; beyond them they are relaxed as one table."""
        bound = basic.neighbour_bounds(edges).agg(F.coalesce(F.sum(F.col("deg") + F.col("max_nbr_deg")), F.lit(0))).first()[0]
        if bound > most_rows or not arrays.fits(edges, limit):
            around = stage(basic.adjacency(edges).repartition("side", "id"), "around")
            return cls(stage(as_rows(frames.relaxed(lane_starts(edges), around)[0]), "two-way"), edges)
        spark = edges.sparkSession
        top = basic.param_bounds(edges).first()
        lanes = [("A", b) for b in range(1, (top["b_max"] or 0) + 1)] + [("B", a) for a in range(1, (top["a_max"] or 0) + 1)]
        tasks = max(1, min(len(lanes), spark.sparkContext.defaultParallelism))

        def job(task: int, rows: dict) -> Iterator[pa.Table]:
            graph = arrays.coded_rows(rows)
            for d, k in lanes[task::tasks]:
                yield from arrays.lane_tables(graph, kernel.peel(graph, d, k, 1)[0], d, k)

        # every task has all edges and some of the lanes
        fed = arrays.fed_edges(edges.crossJoin(F.broadcast(spark.range(tasks).withColumnRenamed("id", "lane"))), F.col("lane"))
        return cls(stage(arrays.by_lane(fed, tasks, job, arrays.ROWS), "two-way"), edges)

    def points(self) -> DataFrame:
        """side, id, a, b, layer_a, layer_b: every point with a finite layer in some direction; null stands for never."""
        return pair_points(self.lanes)

    def core(self, a: int, b: int) -> DataFrame:
        return self.lanes.where((F.col("dir") == "A") & (F.col("fixed") == b) & (F.col("reach") >= a)).select("side", "id")


def pair_points(lanes: DataFrame) -> DataFrame:
    a = lanes.where("dir = 'A'").select("side", "id", F.col("reach").alias("a"), F.col("fixed").alias("b"), F.col("layer").alias("layer_a"))
    b = lanes.where("dir = 'B'").select("side", "id", F.col("fixed").alias("a"), F.col("reach").alias("b"), F.col("layer").alias("layer_b"))
    return a.join(b, ["side", "id", "a", "b"], "full").select("side", "id", "a", "b", "layer_a", "layer_b")


def agreement_faults(compact_rows: DataFrame, two_way: TwoWayIndex) -> DataFrame:
    """A and B rows of a compact index that differ from the two-way lanes: none for indexes of one graph."""
    key = ["dir", "fixed", "side", "id"]
    mine = compact_rows.where("dir <> 'K'").select(*key, "reach", "layer")
    return mine.exceptAll(two_way.lanes.select(*key, "reach", "layer").join(mine.select(*key), key, "left_semi"))


def gradient(edges: DataFrame, point: tuple[int, int]) -> DataFrame:
    """side, id, layer_a, layer_b of every node of the core at ``point``; null stands for never."""
    a = frames.layers(edges, point, "A").withColumnRenamed("layer", "layer_a")
    b = frames.layers(edges, point, "B").withColumnRenamed("layer", "layer_b")
    return a.join(b, ["side", "id"]).select("side", "id", "layer_a", "layer_b")


def peel_counts(edges: DataFrame, k_max: int) -> DataFrame:
    """One row: lanes that the two-way and the compact index peel."""
    return basic.param_bounds(edges).select((F.col("a_max") + F.col("b_max")).alias("two_way"), F.lit(max(0, 2 * k_max - 1)).cast("bigint").alias("compact"))
