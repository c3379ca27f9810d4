"""The compact onion index: the diagonal lane, and A and B lanes that start on it.

One row per node and lane: ``dir`` (K, A, B), ``fixed`` (0 for K), ``side``, ``id``, ``reach`` (largest raised
parameter whose core has the node) and ``layer`` (round in which it leaves the core at that parameter).
Parameters of 1 need no lane: degrees answer them.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from densecore.graph import basic
from densecore.index import arrays
from densecore.peel import frames, kernel
from densecore.session import collect_garbage
from densecore.storage import release, stage, staged


def _peeled_diagonal(_: int, rows: dict) -> Iterator[pa.Table]:
    """Packed nodes (side, id, value) of the diagonal, and edges with the smaller core number of their ends, if lanes look at them."""
    graph = arrays.coded_rows(rows)
    value, _ = kernel.peel(graph, "K", 0, 1)
    side, ids = graph.side_id(np.arange(graph.n))
    yield from arrays.packed(0, arrays.ROW_A, side, ids, value)
    del side, ids
    yield from arrays.packed_edges(graph, (value >> 32).astype(np.int32))


def _peeled_lanes(lane: int, rows: dict) -> Iterator[pa.Table]:
    """The A and the B lane of one fixed parameter, from the edges of the core they start on."""
    fixed = lane + 2
    graph = arrays.coded_rows(rows)
    for d in "AB":
        yield from arrays.lane_tables(graph, kernel.peel(graph, d, fixed, fixed)[0], d, fixed)


def _grouped(edges: DataFrame, limit: int) -> DataFrame:
    """Lanes peeled as arrays in tasks: first the diagonal, then the two lanes of each parameter from its core's edges."""
    found = arrays.by_lane(arrays.fed_edges(arrays.check(edges, limit)), 1, _peeled_diagonal, arrays.PACKED)
    cored = stage(found, "diagonal", arrays.PACKED_BYTES)
    nodes = arrays.unpacked(cored, arrays.ROW_A).select(F.lit("K").alias("dir"), F.lit(0).alias("fixed"), F.col("x").cast("tinyint").alias("side"), F.col("y").alias("id"), F.lit(1).alias("start"), F.col("z").alias("value"))
    diagonal = stage(as_rows(nodes), "compact")
    top = diagonal.agg(F.max("reach")).first()[0] or 0
    if top < 2:
        return diagonal
    if not arrays.fits(edges):
        collect_garbage(edges.sparkSession)
    lanes = stage(arrays.by_lane(arrays.to_lanes(cored), top - 1, _peeled_lanes, arrays.ROWS), "compact")
    release(cored)
    return diagonal.union(lanes)


def as_rows(state: DataFrame) -> DataFrame:
    """Index rows of relaxed lanes."""
    return state.where("value > 0").select("dir", "fixed", "side", "id", F.shiftright("value", 32).cast("int").alias("reach"), F.col("value").bitwiseAND((1 << 32) - 1).cast("int").alias("layer"))


def fed_rows(rows: DataFrame, lane: Column) -> DataFrame:
    """Index rows as rows that tasks code."""
    kind = F.when(F.col("dir") == "B", arrays.ROW_B).otherwise(arrays.ROW_A).cast("tinyint")
    return rows.select(lane.cast("int").alias("lane"), kind.alias("kind"), F.col("side").cast("bigint").alias("x"), F.col("id").alias("y"), (F.shiftleft(F.col("reach").cast("bigint"), 32) + F.col("layer")).alias("z"))


# --- the certificate by arrays

FAULTS = "fault string, dir string, fixed int, side tinyint, id bigint, value bigint, new bigint"
_TO = pa.schema([("fault", pa.string()), ("dir", pa.string()), ("fixed", pa.int32()), ("side", pa.int8()), ("id", pa.int64()), ("value", pa.int64()), ("new", pa.int64())])
#: Kind of packed rows with the diagonal's faults: side, id, value, new; a value of -1 stands for a fault of the domain.
_FAULT = 4


def _lane_faults(graph: arrays.Arrays, rows: tuple | None, wanted: np.ndarray, direction: str, fixed: int, start: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Nodes, their values and what their neighbours' values give, where these differ; -1 as the value of nodes that the lane
    lacks, or has and should not, as often as it does."""
    have, value = np.zeros(graph.n, np.int32), np.zeros(graph.n, np.int64)
    for at, found in arrays.found_rows(graph, rows):
        np.add.at(have, at, 1)
        value[at] = found
    up = kernel.rising(graph, direction)
    for part in graph.parts(np.flatnonzero(have), kernel.PART // 4):
        new = kernel.evaluate(graph, part, value, up, fixed, start)
        bad = np.flatnonzero(new != value[part])
        yield part[bad], value[part[bad]], new[bad]
    wrong = np.abs(have - wanted.view(np.int8))
    nodes = np.repeat(np.arange(graph.n), wrong)
    yield nodes, np.full(len(nodes), -1, np.int64), np.zeros(len(nodes), np.int64)


def _checked_diagonal(_: int, rows: dict) -> Iterator[pa.Table]:
    """Packed faults of the diagonal, nodes with their core number, and edges, with the last parameter that both ends have rows of."""
    graph = arrays.coded_rows(rows)
    about = arrays.values_of(graph, rows.pop(arrays.NODE, None))
    for nodes, value, new in _lane_faults(graph, rows.pop(arrays.ROW_A, None), np.diff(graph.start) > 0, "K", 0, 1):
        yield from arrays.packed(0, _FAULT, *graph.side_id(nodes), value, new)
    last = (about >> 32).astype(np.int32)
    at = np.flatnonzero(last >= 2)
    yield from arrays.packed(0, arrays.NODE, *graph.side_id(at), about[at] & 0xFFFFFFFF, last[at])
    yield from arrays.packed_edges(graph, last)


def _checked_lanes(lane: int, rows: dict) -> Iterator[pa.Table]:
    """Faults of the A and the B lane of one fixed parameter."""
    fixed = lane + 2
    graph = arrays.coded_rows(rows)
    wanted = np.zeros(graph.n, bool)
    for at, theta in arrays.found_rows(graph, rows.pop(arrays.NODE, None)):
        wanted[at] = theta >= fixed
    for direction, kind in (("A", arrays.ROW_A), ("B", arrays.ROW_B)):
        for nodes, value, new in _lane_faults(graph, rows.pop(kind, None), wanted, direction, fixed, fixed):
            n, (side, ids) = len(nodes), graph.side_id(nodes)
            yield pa.table({"fault": pa.array(np.where(value < 0, "domain", "layer").tolist(), pa.string()), "dir": pa.repeat(direction, n), "fixed": np.full(n, fixed, np.int32), "side": side, "id": ids, "value": value, "new": new}, schema=_TO)


def _faults(rows: DataFrame, edges: DataFrame, limit: int) -> DataFrame:
    """All faults of index rows (FAULTS), lane by lane as arrays in tasks: layers that neighbours do not give, and domains."""
    misplaced = "dir = 'K' AND fixed <> 0 OR dir <> 'K' AND (dir NOT IN ('A', 'B') OR fixed < 2)"
    placed = rows.where(f"NOT ({misplaced})")
    diagonal = F.col("dir") == "K"
    about = placed.groupBy("side", "id").agg(F.max(F.when(diagonal, F.col("reach"))).alias("theta"), F.max("fixed").alias("fixed"))
    theta = F.coalesce("theta", F.lit(0)).cast("bigint")
    nodes = about.select(F.lit(0).alias("lane"), F.lit(arrays.NODE).cast("tinyint").alias("kind"), F.col("side").cast("bigint").alias("x"), F.col("id").alias("y"), (F.shiftleft(F.greatest("fixed", theta).cast("bigint"), 32) + theta).alias("z"))
    fed = arrays.fed_edges(arrays.check(edges, limit)).union(nodes).union(fed_rows(placed.where(diagonal), F.lit(0)))
    checked = stage(arrays.by_lane(fed, 1, _checked_diagonal, arrays.PACKED), "checked", arrays.PACKED_BYTES)
    fault = F.when(F.col("z") < 0, "domain").otherwise("layer").alias("fault")
    found = arrays.unpacked(checked, _FAULT).select(fault, F.lit("K").alias("dir"), F.lit(0).alias("fixed"), F.col("x").cast("tinyint").alias("side"), F.col("y").alias("id"), F.col("z").alias("value"), F.col("w").alias("new"))
    top = arrays.unpacked(checked, arrays.NODE).agg(F.max("w")).first()[0] or 0
    if top >= 2:
        fed = arrays.to_lanes(checked).union(arrays.pack(fed_rows(placed.where(~diagonal), F.col("fixed") - 2)))
        if not arrays.fits(edges):
            collect_garbage(edges.sparkSession)
        found = found.union(stage(arrays.by_lane(fed, top - 1, _checked_lanes, FAULTS), "faults"))
    none = F.lit(-1).cast("bigint")
    return found.union(rows.where(misplaced).select(F.lit("domain"), "dir", "fixed", "side", "id", none, none))


def as_state(rows: DataFrame) -> DataFrame:
    """Lane state of index rows; the start of an A or B lane is its fixed parameter."""
    value = F.shiftleft(F.col("reach").cast("bigint"), 32) + F.col("layer")
    return rows.select("dir", "fixed", "side", "id", F.when(F.col("dir") == "K", 1).otherwise(F.col("fixed")).alias("start"), value.alias("value"))


def lane_domains(diagonal: DataFrame) -> DataFrame:
    """A and B lane keys of every node with core number k or more, for k = 2 and up: no lane looks at any other node."""
    lanes = diagonal.where("reach >= 2").select("side", "id", F.explode(F.sequence(F.lit(2), "reach")).alias("fixed"))
    return lanes.select(F.explode(F.array(F.lit("A"), F.lit("B"))).alias("dir"), "fixed", "side", "id")


def _frames(edges: DataFrame) -> DataFrame:
    around = stage(basic.adjacency(edges).repartition("side", "id"), "around")
    nodes = around.select("side", "id").distinct()
    diagonal = as_rows(frames.relaxed(frames.start_lanes(nodes, [("K", 0, 1)]), around)[0])
    starts = lane_domains(diagonal).select("dir", "fixed", "side", "id", F.col("fixed").alias("start"), F.lit(frames.NEVER).alias("value"))
    return stage(diagonal.union(as_rows(frames.relaxed(starts, around)[0])), "compact")


_PROVED = arrays.TASK_LIMIT


class CompactIndex:
    """Index rows with the edges they belong to."""

    def __init__(self, rows: DataFrame, edges: DataFrame):
        self.rows, self.edges = rows, edges

    @classmethod
    def build(cls, edges: DataFrame, strategy: str = "auto", limit: int = arrays.TASK_LIMIT) -> CompactIndex:
        """``grouped`` peels lanes as arrays, many at once; ``relax`` stays distributed; ``auto`` asks for the size."""
        if strategy not in ("auto", "grouped", "relax"):
            raise ValueError(strategy)
        edges = staged(edges, "edges")
        if strategy == "auto":
            strategy = "grouped" if arrays.fits(edges, limit) else "relax"
        return cls(_grouped(edges, limit) if strategy == "grouped" else _frames(edges), edges)

    # --- lookups

    def core(self, a: int, b: int) -> DataFrame:
        """Nodes of the (a, b)-core: one lane's rows above one reach, or degrees where a parameter is 1."""
        if min(a, b) < 1:
            raise ValueError("parameters start at 1")
        if min(a, b) == 1 and a != b:
            return basic.unit_core(self.edges, a, b)
        lane, fixed = ("K", 0) if a == b else ("A", b) if a > b else ("B", a)
        found = self.rows.where((F.col("dir") == lane) & (F.col("fixed") == fixed) & (F.col("reach") >= max(a, b)))
        return found.select("side", "id")

    def contains(self, nodes: DataFrame, a: int, b: int) -> DataFrame:
        """``nodes`` (side, id) with ``inside``."""
        inside = self.core(a, b).withColumn("_in", F.lit(True))
        return nodes.join(inside, ["side", "id"], "left").select("side", "id", F.col("_in").isNotNull().alias("inside"))

    def diagonal(self) -> DataFrame:
        return self.rows.where("dir = 'K'").select("side", "id", F.col("reach").alias("theta"))

    def k_max(self) -> int:
        return self.rows.where("dir = 'K'").agg(F.max("reach")).first()[0] or 0

    def measures(self) -> DataFrame:
        """One row: n, k_max, K (sum of core numbers), rows, predicted rows 2 K - n, peels 2 k_max - 1."""
        diag = F.col("dir") == "K"
        got = self.rows.agg(F.count_if(diag).alias("n"), F.coalesce(F.max(F.when(diag, F.col("reach"))), F.lit(0)).alias("k_max"), F.coalesce(F.sum(F.when(diag, F.col("reach"))), F.lit(0)).alias("k_sum"), F.count(F.lit(1)).alias("n_rows"))
        return got.withColumn("predicted_rows", 2 * F.col("k_sum") - F.col("n")).withColumn("peels", F.greatest(F.lit(0), 2 * F.col("k_max") - 1))

    def points(self) -> DataFrame:
        """side, id, a, b: for each node and lane the farthest core, parameters of 1 by degrees included."""
        return self._all_points().distinct()

    def _all_points(self) -> DataFrame:
        """The points, some of them more than once."""
        lanes = self.rows.select("side", "id", F.when(F.col("dir") == "B", F.col("fixed")).otherwise(F.col("reach")).alias("a"), F.when(F.col("dir") == "A", F.col("fixed")).otherwise(F.col("reach")).alias("b"))
        bounds = basic.neighbour_bounds(self.edges)
        left = F.col("side") == basic.LEFT
        deg, far = F.col("deg").cast("int"), F.col("max_nbr_deg").cast("int")
        unit = bounds.select("side", "id", F.explode(F.array(
            F.struct(F.when(left, deg).otherwise(far).alias("a"), F.lit(1).alias("b")),
            F.struct(F.lit(1).alias("a"), F.when(left, far).otherwise(deg).alias("b")),
        )).alias("p")).select("side", "id", "p.a", "p.b")
        return lanes.union(unit)

    def exact_numbers(self) -> DataFrame:
        """side, id, a, b: the maximal pairs of each node; no other pair of the node is as large in both parameters."""
        # dealt out by node once, for both steps and what follows by node
        per_a = self._all_points().repartition("side", "id").groupBy("side", "id", "a").agg(F.max("b").alias("b"))
        above = F.max("b").over(Window.partitionBy("side", "id").orderBy(F.desc("a")).rowsBetween(Window.unboundedPreceding, -1))
        return per_a.withColumn("_above", above).where("_above IS NULL OR b > _above").select("side", "id", "a", "b")

    def arrays(self) -> DataFrame:
        """side, id, a_max, b_max, beta (largest b for a = 1..a_max) and alpha (largest a for b = 1..b_max).

        Both are at most as long as the node's or a neighbour's degree; a gap takes the value of the next parameter.
        """
        listed = self.exact_numbers().groupBy("side", "id").agg(F.collect_list(F.struct("a", "b")).alias("p"), F.max("a").alias("a_max"), F.max("b").alias("b_max"))

        def best(upto: str, by: str, value: str) -> Column:
            return F.transform(F.sequence(F.lit(1), upto), lambda k: F.array_max(F.transform(F.filter("p", lambda x: x[by] >= k), lambda x: x[value])))

        return listed.select("side", "id", "a_max", "b_max", best("a_max", "a", "b").alias("beta"), best("b_max", "b", "a").alias("alpha"))

    # --- layers

    def stage_layers(self, point: tuple[int, int], direction: str) -> DataFrame:
        """side, id, layer (null: stays) at a point that the lanes of the index have."""
        a, b = point
        fixed = {"K": 0, "A": b, "B": a}[direction]
        at = a if direction in "AK" else b
        if direction == "K" and a != b or direction == "A" and not a >= b >= 2 or direction == "B" and not b >= a >= 2:
            raise ValueError(f"the compact index has no lane {direction} at {point}")
        lane = self.rows.where((F.col("dir") == direction) & (F.col("fixed") == fixed) & (F.col("reach") >= at))
        return lane.select("side", "id", F.when(F.col("reach") == at, F.col("layer")).alias("layer"))

    def layer_subgraph(self, point: tuple[int, int], direction: str, least: int) -> DataFrame:
        """Edges between nodes of layer ``least`` or more at a stage."""
        return basic.induced(self.edges, self.stage_layers(point, direction).where(F.col("layer").isNull() | (F.col("layer") >= least)))

    def layer_degree(self, point: tuple[int, int], direction: str, least: int) -> DataFrame:
        """side, id, degree: neighbours of layer ``least`` or more, for every node of the stage."""
        known = self.stage_layers(point, direction)
        high = known.where(F.col("layer").isNull() | (F.col("layer") >= least)).select((1 - F.col("side")).cast("tinyint").alias("side"), F.col("id").alias("nbr"))
        seen = basic.adjacency(self.edges).join(high, ["side", "nbr"]).groupBy("side", "id").agg(F.count(F.lit(1)).alias("degree"))
        return known.select("side", "id").join(seen, ["side", "id"], "left").select("side", "id", F.coalesce("degree", F.lit(0)).alias("degree"))

    # --- proofs

    #: Edges up to which the proofs are made lane by lane as arrays in tasks; beyond them, or with 0, by joins.
    limit = _PROVED

    def _small(self) -> bool:
        return arrays.fits(self.edges, self.limit)

    def violators(self) -> DataFrame:
        """Rows whose value isn't what their neighbours' values give: empty exactly for a right index with right domains."""
        if self._small():
            return _faults(self.rows, self.edges, self.limit).where("fault = 'layer'").select("dir", "fixed", "side", "id", "value", "new")
        state = as_state(self.rows)
        fresh = frames.evaluated(state, basic.adjacency(self.edges), state.select("dir", "fixed", "side", "id", "start"))
        return state.join(fresh, ["dir", "fixed", "side", "id"]).where("value <> new").select("dir", "fixed", "side", "id", "value", "new")

    def domain_faults(self) -> DataFrame:
        """Lane keys that the diagonal asks for and the index lacks, or the other way round; all nodes have a K row."""
        if self._small():
            return _faults(self.rows, self.edges, self.limit).where("fault = 'domain'").select("dir", "fixed", "side", "id")
        have = self.rows.select("dir", "fixed", "side", "id")
        diagonal = self.rows.where("dir = 'K'")
        want = lane_domains(diagonal).union(frames.all_nodes(self.edges).select(F.lit("K"), F.lit(0), "side", "id"))
        return want.exceptAll(have).union(have.exceptAll(want))

    def certify(self) -> DataFrame:
        """All faults, as (fault, dir, fixed, side, id); an empty result proves the index right, at any size.

        The local equation has one solution on given domains, so it suffices that it holds everywhere.
        """
        key = ["dir", "fixed", "side", "id"]
        if self._small():
            return _faults(self.rows, self.edges, self.limit).select("fault", *key)
        return self.violators().select(F.lit("layer").alias("fault"), *key).union(self.domain_faults().select(F.lit("domain"), *key))

    def tight_bound_violations(self) -> DataFrame:
        """Points with both parameters above the node's core number: none in a right index."""
        theta = self.diagonal()
        return self.points().join(theta, ["side", "id"]).where(F.least("a", "b") > F.col("theta"))

    def hierarchy_violations(self, a: int, b: int) -> DataFrame:
        """Nodes of the (a, b)-core outside the cores of smaller parameters: none."""
        inner = self.core(a, b)
        out = [inner.exceptAll(self.core(c, d)) for c, d in ((a - 1, b), (a, b - 1), (a - 1, b - 1)) if min(c, d) >= 1]
        first, *rest = out
        for more in rest:
            first = first.union(more)
        return first


def order_count(a: str, b: str) -> Column:
    """Number of orders in which a steps of one parameter and b of the other can be taken: why lanes are chosen."""
    # exact: after i factors the product is a number of choices of i among b + i
    return F.expr(f"aggregate(sequence(1L, cast({a} AS bigint)), 1L, (s, i) -> s * ({b} + i) div i)")
