"""Insertion and deletion in the two-way index; single edges are batches of one."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from densecore.graph import basic
from densecore.index import arrays
from densecore.index.compact import as_rows, as_state
from densecore.index.two_way import TwoWayIndex, lane_starts
from densecore.maintain.batch import Report, _effective, _strategy, coded_ends, relax_lanes, settle
from densecore.peel import frames, kernel
from densecore.storage import stage


def _apply(index: TwoWayIndex, batch: DataFrame, insert: bool, limit: int) -> TwoWayIndex:
    delta = _effective(index.edges, batch, insert)
    if delta.isEmpty():
        return index
    old = index.edges.select("u", "v")
    edges = stage(old.union(delta) if insert else old.join(delta, ["u", "v"], "left_anti"), "edges")
    if _strategy("auto", edges, delta, limit) == "relax":
        around = stage(basic.adjacency(edges).repartition("side", "id"), "around")
        state = as_state(index.lanes).withColumn("start", F.lit(1))
        starts = lane_starts(edges).select("dir", "fixed", "side", "id")
        return TwoWayIndex(stage(as_rows(relax_lanes(state, starts, F.lit(1), around, frames.all_nodes(delta), insert, Report())), "two-way"), edges)
    spark = edges.sparkSession
    graph = arrays.coded(edges, limit, frames.all_nodes(delta))
    ends = coded_ends(graph, delta)
    shared = spark.sparkContext.broadcast((graph, ends))
    top = basic.param_bounds(edges).first()
    marks = [("A", b) for b in range(1, top["b_max"] + 1)] + [("B", a) for a in range(1, top["a_max"] + 1)]
    blank = spark.createDataFrame(marks or [("A", 1)], "dir string, fixed int").select("dir", "fixed", F.lit(-1).cast("tinyint").alias("side"), F.lit(0).cast("bigint").alias("id"), F.lit(0).alias("reach"), F.lit(0).alias("layer"))

    def lane(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        own, at = shared.value
        direction, fixed = key
        before = arrays.lane_values(own, rows[rows["side"] >= 0])
        domain = kernel.core_mask(own, *((1, fixed) if direction == "A" else (fixed, 1)))
        return arrays.lane_rows(own, settle(own, before, domain, at, direction, int(fixed), 1, insert)[0], direction, fixed)

    lanes = index.lanes.union(blank).groupBy("dir", "fixed").applyInPandas(lane, arrays.ROWS)
    return TwoWayIndex(stage(lanes, "two-way"), edges)


def insert_batch(index: TwoWayIndex, batch: DataFrame, limit: int = arrays.LIMIT) -> TwoWayIndex:
    return _apply(index, batch, True, limit)


def delete_batch(index: TwoWayIndex, batch: DataFrame, limit: int = arrays.LIMIT) -> TwoWayIndex:
    return _apply(index, batch, False, limit)
