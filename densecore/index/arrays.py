"""The array-coded form of a graph that passes a size check.

Tasks that peel lanes receive the edges they need as rows and code them there (``by_lane``); the driver holds none of them.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from densecore.peel import kernel
from densecore.peel.kernel import Arrays

#: Edges up to which a graph is coded as arrays (about 16 bytes an edge) where the driver or every task holds all of it.
LIMIT = 5_000_000
#: Edges up to which single tasks are given a graph, or the core that a lane starts on; larger ones stay distributed.
TASK_LIMIT = 50_000_000


class TooLarge(ValueError):
    """The graph is beyond the limit for the array form."""


def fits(edges: DataFrame, limit: int = LIMIT) -> bool:
    return edges.count() <= limit


def check(table: DataFrame, limit: int = TASK_LIMIT) -> DataFrame:
    """``table``, unless it has more than ``limit`` rows."""
    if not fits(table, limit):
        raise TooLarge(f"more than {limit} rows")
    return table


def coded(edges: DataFrame, limit: int = LIMIT, nodes: DataFrame | None = None) -> Arrays:
    """``edges`` (u, v) as arrays, after a check of their number; ``nodes`` (side, id) adds nodes without edges."""
    found = edges.select("u", "v").limit(limit + 1).toPandas()
    if len(found) > limit:
        raise TooLarge(f"more than {limit} edges")
    extra = None if nodes is None else check(nodes, 2 * limit).select("side", "id").toPandas()
    left = None if extra is None else extra.loc[extra["side"] == 0, "id"].to_numpy(np.int64)
    right = None if extra is None else extra.loc[extra["side"] == 1, "id"].to_numpy(np.int64)
    return Arrays.of(found["u"].to_numpy(np.int64), found["v"].to_numpy(np.int64), left, right)


ROWS = "dir string, fixed int, side tinyint, id bigint, reach int, layer int"


def lane_rows(graph: Arrays, value: np.ndarray, direction: str, fixed: int) -> pd.DataFrame:
    """Index rows of one lane."""
    inside = np.flatnonzero(value)
    side, ids = graph.side_id(inside)
    return pd.DataFrame({"dir": direction, "fixed": np.int32(fixed), "side": side, "id": ids, "reach": (value[inside] >> 32).astype(np.int32), "layer": (value[inside] & 0xFFFFFFFF).astype(np.int32)})


def lane_values(graph: Arrays, rows: pd.DataFrame) -> np.ndarray:
    """Values by node number from index rows; rows of nodes that the graph doesn't have are left out."""
    value = np.zeros(graph.n, np.int64)
    at = graph.find(rows["side"].to_numpy(), rows["id"].to_numpy(np.int64))
    found = (rows["reach"].to_numpy(np.int64) << 32) | rows["layer"].to_numpy(np.int64)
    value[at[at >= 0]] = found[at >= 0]
    return value


# --- rows that tasks code as arrays

#: Kinds of rows: an edge u, v; a node side, id; rows of a lane, side, id, value.
EDGE, NODE, ROW_A, ROW_B = range(4)
FED = "lane int, kind tinyint, x bigint, y bigint, z bigint"
#: Many rows of one lane and kind in one: each column as the bytes of the narrowest integers that hold it, null if it isn't used.
PACKED = "lane int, kind tinyint, n int, x binary, y binary, z binary, w binary"
NO_ROWS = (np.zeros(0, np.int64),) * 3
_BATCH = 1 << 17
#: Rows that are packed into one, and packed rows in a table.
_CHUNK, _CHUNKS = 1 << 15, 32
#: Bytes of a row group of packed rows, so that tasks share what one task wrote.
PACKED_BYTES = 4 << 20
_INTEGERS = {1: np.int8, 2: np.int16, 4: np.int32, 8: np.int64}
_PACKED = pa.schema([("lane", pa.int32()), ("kind", pa.int8()), ("n", pa.int32()), *((c, pa.binary()) for c in "xyzw")])


def fed_edges(edges: DataFrame, lane=None) -> DataFrame:
    """Edges u, v as rows for ``by_lane``; all in lane 0 without ``lane``."""
    return edges.select((F.lit(0) if lane is None else lane).cast("int").alias("lane"), F.lit(EDGE).cast("tinyint").alias("kind"), F.col("u").alias("x"), F.col("v").alias("y"), F.lit(0).cast("bigint").alias("z"))


def _bytes(values: np.ndarray) -> bytes:
    least, most = int(values.min()), int(values.max())
    return values.astype(next(t for t in _INTEGERS.values() if np.iinfo(t).min <= least and most <= np.iinfo(t).max), copy=False).tobytes()


def packed(lane: int, kind: int, *columns: np.ndarray) -> Iterator[pa.Table]:
    """Rows of one lane and kind in the form PACKED."""
    n = len(columns[0])
    for first in range(0, n, _CHUNK * _CHUNKS):
        starts = range(first, min(n, first + _CHUNK * _CHUNKS), _CHUNK)
        data = [[_bytes(c[k : k + _CHUNK]) for k in starts] for c in columns] + [[None] * len(starts)] * (4 - len(columns))
        yield pa.Table.from_arrays([pa.array([lane] * len(starts), pa.int32()), pa.array([kind] * len(starts), pa.int8()), pa.array([min(_CHUNK, n - k) for k in starts], pa.int32()), *(pa.array(d, pa.binary()) for d in data)], schema=_PACKED)


def _numbers(cell: pa.BinaryScalar, n: int) -> np.ndarray:
    """What ``_bytes`` wrote; a view of the batch's memory."""
    data = cell.as_buffer()
    return np.frombuffer(data, _INTEGERS[data.size // n])


def _read(batch: pa.RecordBatch) -> Iterator[tuple[int, int, list[np.ndarray]]]:
    """Lane, kind and columns of packed rows."""
    lanes, kinds, counts = (c.to_pylist() for c in batch.columns[:3])
    for i, n in enumerate(counts):
        yield lanes[i], kinds[i], [_numbers(c[i], n) for c in batch.columns[3:] if c[i].is_valid]


def pack(rows: DataFrame) -> DataFrame:
    """Rows in the form FED as PACKED, by the tasks that have them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}

        def emptied(code: int) -> Iterator[pa.RecordBatch]:
            columns = [np.concatenate(c) for c in zip(*held.pop(code), strict=True)]
            for table in packed(code >> 8, code & 255, *(columns[:2] if code & 255 == EDGE else columns)):
                yield from table.to_batches()

        for batch in batches:
            lane, kind, *values = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            code = lane.astype(np.int64) << 8 | kind
            for one in map(int, np.unique(code)):
                at = code == one
                held.setdefault(one, []).append([v[at] for v in values])
                if sum(len(part[0]) for part in held[one]) >= _CHUNK:
                    yield from emptied(one)
        for one in sorted(held):
            yield from emptied(one)

    return rows.mapInArrow(run, PACKED)


def unpacked(rows: DataFrame, kind: int) -> DataFrame:
    """x, y, z, w of the packed rows of a kind; 0 for unused columns."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, _, columns in _read(batch):
                columns += [np.zeros(len(columns[0]), np.int64)] * (4 - len(columns))
                yield pa.RecordBatch.from_arrays([pa.array(c.astype(np.int64)) for c in columns], names=list("xyzw"))

    return rows.where(F.col("kind") == kind).select(*_PACKED.names).mapInArrow(run, "x bigint, y bigint, z bigint, w bigint")


def to_lanes(rows: DataFrame) -> DataFrame:
    """Packed nodes and edges for each of the lanes 0 .. w - 2 (of parameters up to w): no lane looks at any other."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, kind, (x, y, z, w) in _read(batch):
                for lane in range(int(w.max()) - 1):
                    at = w >= lane + 2
                    for table in packed(lane, kind, *(c[at] for c in ((x, y) if kind == EDGE else (x, y, z)))):
                        yield from table.to_batches()

    return rows.where(F.col("kind").isin(NODE, EDGE)).select(*_PACKED.names).mapInArrow(run, PACKED)


def packed_edges(graph: Arrays, known: np.ndarray) -> Iterator[pa.Table]:
    """Edges with the smaller of their ends' ``known`` parameters as w, if lanes look at them."""
    for k in range(0, graph.n_left, _BATCH):
        upto = min(graph.n_left, k + _BATCH)
        u, v = np.repeat(np.arange(k, upto), np.diff(graph.start[k : upto + 1])), graph.nbr[graph.start[k] : graph.start[upto]]
        least = np.minimum(known[u], known[v])
        at = np.flatnonzero(least >= 2)
        yield from packed(0, EDGE, graph.left_ids[u[at]], graph.right_ids[v[at] - graph.n_left], np.zeros(len(at), np.int8), least[at])


def by_lane(rows: DataFrame, lanes: int, job: Callable[[int, dict], Iterator[pa.Table]], schema: str) -> DataFrame:
    """``job(lane, rows by kind)`` for the lanes 0 .. ``lanes`` - 1 of rows in the form FED or PACKED, each in one task.

    ``job`` is given (x, y, z) for each kind that the lane has, (x, y) for edges; lanes without rows aren't called.
    """
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    to = to_arrow_schema(StructType.fromDDL(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, dict[int, list]] = {}
        for batch in batches:
            for lane, kind, columns in _read(batch):
                held.setdefault(lane, {}).setdefault(kind, []).append(columns)
        batch = columns = None
        for lane in sorted(held):
            parts = held.pop(lane)
            own = {}
            for kind in sorted(parts):
                own[kind] = tuple(np.concatenate(c) for c in zip(*parts.pop(kind), strict=True))
            for table in job(lane, own):
                yield from table.cast(to).to_batches(_BATCH)

    fed = rows if "n" in rows.columns else pack(rows)
    placed = fed.repartition(1) if lanes == 1 else fed.repartitionById(lanes, "lane")
    return placed.mapInArrow(run, schema)


def coded_rows(rows: dict) -> Arrays:
    """The graph of a lane's edges and nodes. The edges are taken out of ``rows``, as they aren't needed twice."""
    side, ids, _ = rows.get(NODE, NO_ROWS)
    return Arrays.of_ends(list(rows.pop(EDGE, NO_ROWS[:2])), ids[side == 0], ids[side == 1])


def found_rows(graph: Arrays, rows: tuple | None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Numbers of the nodes, -1 for unknown ones, and values of rows (side, id, value), a part at a time."""
    side, ids, found = rows or NO_ROWS
    for k in range(0, len(ids), kernel.PART):
        yield graph.find(side[k : k + kernel.PART], ids[k : k + kernel.PART]), found[k : k + kernel.PART]


def values_of(graph: Arrays, rows: tuple | None) -> np.ndarray:
    """Values by node number from (side, id, value); rows of nodes that the graph doesn't have are left out."""
    value = np.zeros(graph.n, np.int64)
    for at, found in found_rows(graph, rows):
        value[at[at >= 0]] = found[at >= 0]
    return value


def lane_tables(graph: Arrays, value: np.ndarray, direction: str, fixed: int) -> Iterator[pa.Table]:
    """Index rows of one lane, a batch at a time."""
    inside = np.flatnonzero(value)
    for k in range(0, max(1, len(inside)), _BATCH):
        at = inside[k : k + _BATCH]
        side, ids = graph.side_id(at)
        yield pa.table({"dir": pa.repeat(direction, len(at)), "fixed": np.full(len(at), fixed, np.int32), "side": side, "id": ids, "reach": (value[at] >> 32).astype(np.int32), "layer": (value[at] & 0xFFFFFFFF).astype(np.int32)})


def one_lane(edges: DataFrame, direction: str, fixed: int, start: int, limit: int = TASK_LIMIT) -> DataFrame:
    """Index rows of one lane from ``start`` on, peeled in one task."""

    def job(_: int, rows: dict) -> Iterator[pa.Table]:
        graph = coded_rows(rows)
        yield from lane_tables(graph, kernel.peel(graph, direction, fixed, start)[0], direction, fixed)

    return by_lane(fed_edges(check(edges, limit)), 1, job, ROWS)
