"""Insertion and deletion of edge batches in the compact index.

Layers obey one local equation with one solution, in which a node's value depends on smaller values only. So
array-coded lanes are maintained in the order of time. Insertion (``kernel.rise``) tests a node at the moment it
used to leave, if something that left before it now stays; those that stay on are pending until their own time,
which is drawn back as their neighbours are settled. Deletion has two phases: numbers fall along a frontier
(``kernel.fall``), then layers sink to what the new numbers give (``kernel.sink``). Only changed rows are written.
Graphs beyond the size of the array form are relaxed from an upper bound as tables of all lanes. The diagonal goes
first, as it gives the domains of the other lanes; these are independent of each other.
"""

from __future__ import annotations

import json
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from densecore.graph import basic
from densecore.index import arrays
from densecore.index.compact import CompactIndex, as_rows, as_state, fed_rows, lane_domains
from densecore.peel import frames, kernel
from densecore.session import collect_garbage
from densecore.storage import stage

_KEY = ["dir", "fixed", "side", "id"]


@dataclass
class Report:
    """What a batch cost: nodes examined, rounds of the longest lane, rows changed, and the moments of insertion.

    ``examined`` and ``changed`` are counted by array-coded lanes only.
    """

    examined: int = 0
    rounds: int = 0
    changed: int = 0
    waves: list[tuple[str, int, int, int, int, int, int]] = field(default_factory=list)  # dir, fixed, wave, tested, raised, drawn back, waiting


def net(delta: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(deletions, insertions) of ``u, v, op`` with op + or -: of one edge's operations the last by ``seq`` counts.

    Without a ``seq`` column each edge may have one operation only; opposite ones of the same edge are an error of the caller's.
    """
    if "seq" in delta.columns:
        delta = delta.groupBy("u", "v").agg(F.max_by("op", "seq").alias("op"))
    return delta.where("op = '-'").select("u", "v").distinct(), delta.where("op = '+'").select("u", "v").distinct()


def _effective(edges: DataFrame, batch: DataFrame, insert: bool) -> DataFrame:
    """Edges of the batch that change something: repeated, present (insertion) and absent (deletion) ones don't."""
    wanted = batch.select("u", "v").distinct()
    return stage(wanted.join(edges, ["u", "v"], "left_anti" if insert else "left_semi"), "delta")


def settle(graph: arrays.Arrays, old: np.ndarray, domain: np.ndarray, ends: np.ndarray, direction: str, fixed: int, start: int, insert: bool, numbers_only: bool = False):
    """New values of a lane, and (examined, rounds, waves). With ``numbers_only`` a deletion ends after its first phase; layers are 0 then."""
    up = kernel.rising(graph, direction)
    if insert:
        value, examined, waves = kernel.rise(graph, old, ends, domain, up, fixed, start)
        return value, (examined, len(waves), waves)
    left, _ = graph.rows(np.flatnonzero((old > 0) & ~domain))
    frontier = np.concatenate([ends, left])
    reach, rounds, examined = kernel.fall(graph, old, frontier, domain, up, fixed, start)
    if numbers_only:
        return reach << np.int64(32), (examined, rounds, [])
    value, more, seen = kernel.sink(graph, old, reach, frontier, up, fixed, start)
    return value, (examined + seen, rounds + more, [])


def coded_ends(graph: arrays.Arrays, delta: DataFrame) -> np.ndarray:
    """Numbers of the ends of a batch that passed the size check."""
    at = delta.select("u", "v").toPandas()
    if not len(at):
        return np.zeros(0, np.int64)
    return np.unique(np.concatenate([graph.find(np.zeros(len(at), int), at["u"].to_numpy(np.int64)), graph.find(np.ones(len(at), int), at["v"].to_numpy(np.int64))]))


CHANGES = "dir string, fixed int, side tinyint, id bigint, old_reach int, old_layer int, reach int, layer int"


def _changed(graph: arrays.Arrays, old: np.ndarray, new: np.ndarray, direction: str, fixed: int, numbers_only: bool = False) -> pd.DataFrame:
    """Rows of a lane that differ; a reach of 0 stands for a node outside of the lane."""
    at = np.flatnonzero(old >> 32 != new >> 32 if numbers_only else old != new)
    side, ids = graph.side_id(at)
    half = lambda v: ((v[at] >> 32).astype(np.int32), (v[at] & 0xFFFFFFFF).astype(np.int32))
    (r0, l0), (r1, l1) = half(old), half(new)
    return pd.DataFrame({"dir": direction, "fixed": np.int32(fixed), "side": side, "id": ids, "old_reach": r0, "old_layer": l0, "reach": r1, "layer": l1})


#: Kinds of packed rows of the settled diagonal beside nodes and edges: changed rows, the bytes of a lane's note.
_ROW, _NOTE = 4, 5


def _note(direction: str, fixed: int, work: tuple) -> str:
    examined, rounds, waves = work
    return json.dumps([direction, fixed, int(examined), int(rounds), [list(map(int, w)) for w in waves]])


def _ends_and(rows: DataFrame, nodes: DataFrame) -> DataFrame:
    """``rows`` in the form that tasks code, with ``nodes`` (side, id) in lane 0."""
    return rows.union(nodes.select(F.lit(0), F.lit(arrays.NODE).cast("tinyint"), F.col("side").cast("bigint"), "id", F.lit(0).cast("bigint")))


def _settled_diagonal(insert: bool, numbers_only: bool):
    def job(_: int, rows: dict) -> Iterator[pa.Table]:
        """Packed nodes with 2 * new core number + (1 if an end of the batch), edges, changed rows, and a note.

        Nodes and edges have the last parameter whose lanes look at them: lanes before or after the batch have both ends.
        """
        # nodes whose last edges leave must be known, so that their neighbours' lanes are looked at
        side, ids, _ = rows.get(arrays.NODE, arrays.NO_ROWS)
        graph = arrays.coded_rows(rows)
        ends = np.unique(graph.find(side, ids))
        old = arrays.values_of(graph, rows.pop(arrays.ROW_A, None))
        new, work = settle(graph, old, np.diff(graph.start) > 0, ends, "K", 0, 1, insert, numbers_only)
        side, ids = graph.side_id(np.arange(graph.n))
        known = (np.maximum(old, new) >> np.int64(32)).astype(np.int32)
        at = np.flatnonzero(known >= 2)
        is_end = np.zeros(graph.n, np.int64)
        is_end[ends] = 1
        yield from arrays.packed(0, arrays.NODE, side[at], ids[at], 2 * (new[at] >> np.int64(32)) + is_end[at], known[at])
        at = np.flatnonzero(old >> 32 != new >> 32 if numbers_only else old != new)
        yield from arrays.packed(0, _ROW, side[at], ids[at], old[at], new[at])
        del side, ids, is_end, old, new
        yield from arrays.packed_edges(graph, known)
        yield from arrays.packed(0, _NOTE, np.frombuffer(_note("K", 0, work).encode(), np.int8))

    return job


def _settled_lanes(insert: bool, numbers_only: bool):
    def job(lane: int, rows: dict) -> Iterator[pa.Table]:
        """Changed rows of the A and the B lane of one fixed parameter, and a note for each."""
        fixed = lane + 2
        graph = arrays.coded_rows(rows)
        side, ids, about = rows.pop(arrays.NODE, arrays.NO_ROWS)
        at = graph.find(side, ids)
        domain = np.zeros(graph.n, bool)
        domain[at] = about >> 1 >= fixed
        ends = np.unique(at[about & 1 == 1])
        for direction, kind in (("A", arrays.ROW_A), ("B", arrays.ROW_B)):
            before = arrays.values_of(graph, rows.pop(kind, None))
            value, work = settle(graph, before, domain, ends, direction, fixed, fixed, insert, numbers_only)
            yield pa.Table.from_pandas(_changed(graph, before, value, direction, fixed, numbers_only).assign(note=pd.Series(dtype="str")), preserve_index=False)
            yield pa.table({"dir": [direction], "fixed": [fixed], **{c: pa.nulls(1) for c in ("side", "id", "old_reach", "old_layer", "reach", "layer")}, "note": [_note(direction, fixed, work)]})

    return job


def _grouped(index: CompactIndex, edges: DataFrame, delta: DataFrame, insert: bool, limit: int, numbers_only: bool = False) -> tuple[DataFrame, Report]:
    """Changed rows by array-coded lanes, staged."""
    arrays.check(delta, limit)
    fed = _ends_and(arrays.fed_edges(arrays.check(edges, limit)), frames.all_nodes(delta)).union(fed_rows(index.rows.where("dir = 'K'"), F.lit(0)))
    settled = stage(arrays.by_lane(fed, 1, _settled_diagonal(insert, numbers_only), arrays.PACKED), "diagonal", arrays.PACKED_BYTES)
    top = arrays.unpacked(settled, arrays.NODE).agg(F.max("w")).first()[0] or 0
    lanes = arrays.to_lanes(settled).union(arrays.pack(fed_rows(index.rows.where("dir <> 'K'"), F.col("fixed") - 2)))
    if not arrays.fits(edges):
        collect_garbage(edges.sparkSession)
    done = stage(arrays.by_lane(lanes, top - 1, _settled_lanes(insert, numbers_only), CHANGES + ", note string"), "lane-changes") if top >= 2 else None
    # a long note is in more than one row
    notes = [b"".join(bytes(row["x"]) for row in settled.where(F.col("kind") == _NOTE).withColumn("_at", F.monotonically_increasing_id()).orderBy("_at").select("x").collect()).decode()]
    half = lambda c, name: (F.shiftright(c, 32).cast("int").alias(f"{name}reach"), F.col(c).bitwiseAND((1 << 32) - 1).cast("int").alias(f"{name}layer"))
    changed = arrays.unpacked(settled, _ROW).select(F.lit("K").alias("dir"), F.lit(0).alias("fixed"), F.col("x").cast("tinyint").alias("side"), F.col("y").alias("id"), *half("z", "old_"), *half("w", ""))
    if done is not None:
        notes += [row["note"] for row in done.where("note IS NOT NULL").select("note").collect()]
        changed = changed.union(done.where("note IS NULL").drop("note"))
    report = Report()
    for direction, fixed, examined, rounds, waves in sorted(map(json.loads, notes), key=lambda x: (x[0] != "K", x[1], x[0])):  # one per lane
        report.examined += examined
        report.rounds = max(report.rounds, rounds)
        report.waves += [(direction, fixed, i, *w) for i, w in enumerate(waves)]
    changes = stage(changed, "changes")
    report.changed = changes.count()
    return changes, report


#: Batches whose changed rows are kept beside the rows they change, before all are written as one table again.
LOOSE_BATCHES = 4


def _patched(index: CompactIndex, changes: DataFrame, edges: DataFrame) -> CompactIndex:
    """The index with changed rows in place of the old ones; nothing else is written, but for every LOOSE_BATCHES-th time."""
    kept = index.rows.join(changes.select(*_KEY), _KEY, "left_anti")
    rows = kept.unionByName(changes.where("reach > 0").select(*_KEY, "reach", "layer"))
    loose = getattr(index, "loose", 0) + 1
    after = CompactIndex(rows if loose < LOOSE_BATCHES else stage(rows, "compact"), edges)
    after.loose = loose % LOOSE_BATCHES
    return after


def _lanes_of(nodes: DataFrame, lanes: DataFrame) -> DataFrame:
    return lanes.join(nodes, ["side", "id"], "left_semi").select(*_KEY)


def relax_lanes(old: DataFrame, domain: DataFrame, start, around: DataFrame, ends: DataFrame, insert: bool, report: Report) -> DataFrame:
    """Values of lanes after a batch, from their ``old`` ones, for the lane keys in ``domain``: relaxed from an upper bound."""
    have = old.select(*_KEY, "value")
    now = stage(domain.join(have, _KEY, "left").select(*_KEY, start.cast("int").alias("start"), F.coalesce("value", F.lit(0)).alias("value")), "lanes")
    if insert:
        chosen, waves = frames.closed(now, around, _lanes_of(ends, now))
        report.waves += [("*", 0, i, 0, 0, 0, 0) for i in range(waves)]
        bound = now.join(chosen.withColumn("_c", F.lit(True)), _KEY, "left").select(*_KEY, "start", F.when(F.col("_c"), F.lit(frames.NEVER)).otherwise(F.col("value")).alias("value"))
        done, rounds = frames.relaxed(bound, around, chosen)
    else:
        left = old.select(*_KEY).join(domain, _KEY, "left_anti")
        done, rounds = frames.relaxed(now, around, _lanes_of(ends, now).union(frames.neighbours(left, around)).distinct())
    report.rounds = max(report.rounds, rounds)
    return done


def _relax_frames(index: CompactIndex, edges: DataFrame, delta: DataFrame, insert: bool) -> tuple[DataFrame, Report]:
    around = stage(basic.adjacency(edges).repartition("side", "id"), "around")
    ends = frames.all_nodes(delta)
    report = Report()
    state = as_state(index.rows)
    nodes = around.select("side", "id").distinct().select(F.lit("K").alias("dir"), F.lit(0).alias("fixed"), "side", "id")
    diagonal = as_rows(relax_lanes(state.where("dir = 'K'"), nodes, F.lit(1), around, ends, insert, report))
    rest = as_rows(relax_lanes(state.where("dir <> 'K'"), lane_domains(diagonal), F.col("fixed"), around, ends, insert, report))
    return stage(diagonal.union(rest), "compact"), report


def _strategy(strategy: str, edges: DataFrame, delta: DataFrame, limit: int) -> str:
    if strategy != "auto":
        return strategy
    return "grouped" if arrays.fits(edges, limit) and arrays.fits(delta, limit) else "relax"


def _changed_edges(index: CompactIndex, batch: DataFrame, insert: bool) -> tuple[DataFrame, DataFrame]:
    delta = _effective(index.edges, batch, insert)
    old = index.edges.select("u", "v")
    return delta, stage(old.union(delta) if insert else old.join(delta, ["u", "v"], "left_anti"), "edges")


def _apply(index: CompactIndex, batch: DataFrame, insert: bool, strategy: str, limit: int) -> tuple[CompactIndex, Report]:
    delta, edges = _changed_edges(index, batch, insert)
    if delta.isEmpty():
        return index, Report()
    if _strategy(strategy, edges, delta, limit) == "grouped":
        changes, report = _grouped(index, edges, delta, insert, limit)
        return _patched(index, changes, edges), report
    rows, report = _relax_frames(index, edges, delta, insert)
    return CompactIndex(rows, edges), report


def insert_batch(index: CompactIndex, batch: DataFrame, strategy: str = "auto", limit: int = arrays.TASK_LIMIT) -> tuple[CompactIndex, Report]:
    """The index after inserting edges ``u, v``; new nodes are welcome, present edges change nothing."""
    return _apply(index, batch, True, strategy, limit)


def delete_batch(index: CompactIndex, batch: DataFrame, strategy: str = "auto", limit: int = arrays.TASK_LIMIT) -> tuple[CompactIndex, Report]:
    """The index after deleting edges ``u, v``; absent edges change nothing, nodes without edges vanish."""
    return _apply(index, batch, False, strategy, limit)


def apply(index: CompactIndex, delta: DataFrame, policy: str = "maintain", rebuild_share: float = 0.01, strategy: str = "auto") -> tuple[CompactIndex, Report]:
    """A mixed batch ``u, v, op`` (+ or -): deletions, then insertions. ``auto`` rebuilds for a large share of the edges."""
    gone, come = net(delta)
    if policy not in ("maintain", "auto", "rebuild"):
        raise ValueError(policy)
    if policy == "rebuild" or policy == "auto" and should_rebuild(index.edges.count(), gone.count() + come.count(), rebuild_share):
        edges = index.edges.select("u", "v").join(gone, ["u", "v"], "left_anti").union(come).distinct()
        return CompactIndex.build(stage(edges, "edges"), strategy), Report()
    index, first = delete_batch(index, gone, strategy)
    index, second = insert_batch(index, come, strategy)
    return index, Report(first.examined + second.examined, max(first.rounds, second.rounds), first.changed + second.changed, first.waves + second.waves)


def should_rebuild(edges: int, changes: int, share: float = 0.01) -> bool:
    return changes > share * max(1, edges)


def drop_nodes(index: CompactIndex, nodes: DataFrame, strategy: str = "auto") -> tuple[CompactIndex, Report]:
    """The index without ``nodes`` (side, id): all their edges are one deletion batch."""
    left = nodes.where(F.col("side") == basic.LEFT).select(F.col("id").alias("u"))
    right = nodes.where(F.col("side") == basic.RIGHT).select(F.col("id").alias("v"))
    edges = index.edges.select("u", "v")
    return delete_batch(index, edges.join(left, "u", "left_semi").select("u", "v").union(edges.join(right, "v", "left_semi").select("u", "v")).distinct(), strategy)


def bundle(indexes: dict[str, CompactIndex], deltas: dict[str, DataFrame]) -> dict[str, tuple[CompactIndex, Report]]:
    """Several indexes under their own batches, side by side: independent jobs share the cluster."""
    from concurrent.futures import ThreadPoolExecutor

    with ThreadPoolExecutor(max(1, len(indexes))) as pool:
        jobs = {name: pool.submit(apply, index, deltas[name]) for name, index in indexes.items() if name in deltas}
        return {name: jobs[name].result() if name in jobs else (index, Report()) for name, index in indexes.items()}


# --- the two phases of deletion, apart


def drop_numbers(index: CompactIndex, batch: DataFrame, limit: int = arrays.TASK_LIMIT) -> DataFrame:
    """dir, fixed, side, id, old_reach, new_reach of rows whose number falls under a deletion: the first phase alone.

    A graph or batch beyond ``limit`` has no phases: its rows come from the whole relaxation.
    """
    delta, edges = _changed_edges(index, batch, False)
    if _strategy("auto", edges, delta, limit) == "grouped":
        return _grouped(index, edges, delta, False, limit, True)[0].select(*_KEY, "old_reach", F.col("reach").alias("new_reach"))
    after = _relax_frames(index, edges, delta, False)[0].select(*_KEY, F.col("reach").alias("new_reach"))
    old = index.rows.select(*_KEY, F.col("reach").alias("old_reach"))
    return old.join(after, _KEY, "left").where("new_reach IS NULL OR new_reach < old_reach").select(*_KEY, "old_reach", F.coalesce("new_reach", F.lit(0)).alias("new_reach"))


def lower_layers(index: CompactIndex, batch: DataFrame, limit: int = arrays.TASK_LIMIT) -> DataFrame:
    """dir, fixed, side, id, reach, old_layer, new_layer of rows that keep their number but leave earlier: what the second phase lowers."""
    delta, edges = _changed_edges(index, batch, False)
    if _strategy("auto", edges, delta, limit) == "grouped":
        return _grouped(index, edges, delta, False, limit)[0].where("old_reach = reach").select(*_KEY, "reach", "old_layer", F.col("layer").alias("new_layer"))
    after = _relax_frames(index, edges, delta, False)[0].select(*_KEY, "reach", F.col("layer").alias("new_layer"))
    return index.rows.select(*_KEY, "reach", F.col("layer").alias("old_layer")).join(after, [*_KEY, "reach"]).where("new_layer <> old_layer")


def trace(report: Report, spark) -> DataFrame:
    """dir, fixed, wave, tested, raised, drawn_back, waiting of the moments of an insertion.

    ``waiting`` nodes are due for a test or raised and not settled yet; ``drawn_back`` ones got an earlier time.
    """
    return spark.createDataFrame(report.waves, "dir string, fixed int, wave int, tested bigint, raised bigint, drawn_back bigint, waiting bigint")
