"""Graphs of tens of millions of edges: lanes are peeled as arrays in tasks, and what tasks receive is packed."""

import numpy as np
import pytest

import __spark_entry__ as entry
from densecore.index import arrays
from densecore.index.compact import CompactIndex
from densecore.peel import frames, kernel
from densecore.storage import stage

QUERIES = [
    "core_from_index",
    "insert_batch",
    "lane_B",
    "layer_degree",
    "layer_subgraph",
    "hierarchy_violations",
    "index_size_formula",
    "core_from_index_a",
    "compact_index",
    "diagonal_cores", "certify",
]


@pytest.mark.parametrize("name", QUERIES)
def test_sixty_times_sf01_is_not_relaxed_as_tables(spark, sf, monkeypatch, name):
    def relaxed(*_):
        raise AssertionError("relaxed as tables")

    monkeypatch.setattr(arrays, "fits", lambda table, limit=arrays.LIMIT: 36_000_000 <= limit)
    monkeypatch.setattr(frames, "relaxed", relaxed)
    assert entry.queries()[name](spark, sf).count() > 0


def test_packed_rows_come_back(spark):
    ids = np.array([0, 127, -129, 1 << 40, 5], np.int64)
    tables = list(arrays.packed(3, arrays.ROW_A, np.array([0, 1, 1, 0, 1]), ids, ids[::-1]))
    packed = spark.createDataFrame([tuple(r.values()) for t in tables for r in t.to_pylist()], arrays.PACKED)
    back = arrays.unpacked(packed, arrays.ROW_A).collect()
    assert [(r.x, r.y, r.z, r.w) for r in back] == [(a, b, c, 0) for a, b, c in zip([0, 1, 1, 0, 1], ids, ids[::-1], strict=True)]
    assert arrays.unpacked(packed, arrays.EDGE).isEmpty()


def test_fed_edges_are_packed_before_they_are_shuffled(spark):
    edges = spark.range(100_000).selectExpr("id % 1000 AS u", "id AS v")
    assert arrays.pack(arrays.fed_edges(edges)).count() < 100


@pytest.mark.parametrize("shift", [0, -7, 1 << 45])
@pytest.mark.parametrize("spread", [1, 1 << 30])
def test_ids_far_apart_and_close_together(shift, spread):
    rng = np.random.default_rng(1)
    u, v = rng.integers(0, 50, 400) * spread + shift, rng.integers(0, 9, 400) * spread + shift
    u, v = np.unique(np.stack([u, v]), axis=1)
    graph = kernel.Arrays.of(u, v, np.array([shift + spread * 99]))
    assert graph.left_ids.tolist() == sorted({*u.tolist(), shift + spread * 99})
    a, b = graph.pairs()
    assert sorted(zip(graph.left_ids[a].tolist(), graph.right_ids[b - graph.n_left].tolist(), strict=True)) == sorted(zip(u.tolist(), v.tolist(), strict=True))
    assert graph.counts(np.arange(graph.n) % 2 == 0).tolist() == [int((graph.nbr[graph.start[k] : graph.start[k + 1]] % 2 == 0).sum()) for k in range(graph.n)]


def test_faults_by_arrays_are_those_by_joins(spark):
    edges = spark.createDataFrame([(u, v) for u in range(6) for v in range(5) if (u * 7 + v * 5) % 3], "u bigint, v bigint").coalesce(1)
    index = CompactIndex.build(edges)
    rows = index.rows
    stray = rows.where("dir = 'K' AND id = 1").selectExpr("'A' AS dir", "7 AS fixed", "side", "id", "reach", "layer")
    broken = stage(rows.withColumn("layer", rows.layer + (rows.id == 3).cast("int")).where("dir <> 'B' OR id <> 2").where("dir <> 'K' OR id <> 4").union(stray), "broken")
    by_arrays, by_joins = CompactIndex(broken, index.edges), CompactIndex(broken, index.edges)
    by_joins.limit = 0
    found = sorted(by_arrays.certify().collect())
    assert found == sorted(by_joins.certify().collect())
    assert {row.fault for row in found} == {"layer", "domain"}
    assert index.certify().isEmpty()
