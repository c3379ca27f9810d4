"""Indexes, maintenance and strategies on small graphs."""

import random

import pytest

from densecore.graph import basic
from densecore.index import store
from densecore.index.compact import CompactIndex
from densecore.index.two_way import TwoWayIndex, agreement_faults, pair_points
from densecore.maintain import batch as maintain
from densecore.maintain import two_way as maintain_two_way
from densecore.peel import frames

PATH = [(1, 1), (1, 2), (2, 2), (2, 3), (3, 3), (3, 4), (4, 4), (4, 5), (5, 5)]


def frame(spark, edges):
    return spark.createDataFrame(edges, "u bigint, v bigint")


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


@pytest.fixture(scope="module")
def random_graph():
    rng = random.Random(4)
    edges = [(u, v) for u in range(11) for v in range(10) if rng.random() < 0.45]
    rng.shuffle(edges)
    return edges


def test_worked_layers(spark):
    got = {(r.side, r.id): r.layer for r in frames.layers(frame(spark, PATH), (1, 2), "A").collect()}
    assert [got[0, k] for k in (1, 5, 2, 4, 3)] == [1, 1, 3, 3, 5]
    assert [got[1, k] for k in (2, 5, 3, 4)] == [2, 2, 4, 4]
    second = {(r.side, r.id): r.layer for r in frames.layers(frame(spark, [*PATH, (2, 1)]), (2, 2), "A").collect()}
    assert second[0, 2] == 1
    assert {(r.side, r.id): r.layer for r in frames.layers(frame(spark, [*PATH, (2, 1)]), (2, 2), "B").collect()}[0, 2] == 2


def test_two_way_point_of_the_worked_example(spark):
    points = TwoWayIndex.build(frame(spark, [*PATH, (2, 1)])).points().where("side = 1 AND id = 3 AND b = 1 OR side = 1 AND id = 3 AND a = 1")
    got = {(r.a, r.b): (r.layer_a, r.layer_b) for r in points.collect()}
    assert got[1, 2] == (6, 1)
    assert got[2, 1] == (None, 5)
    assert got[3, 1] == (2, 1)


def test_strategies_agree_and_certify(spark, random_graph):
    edges = frame(spark, random_graph)
    grouped, relaxed = CompactIndex.build(edges, "grouped"), CompactIndex.build(edges, "relax")
    assert rows(grouped.rows) == rows(relaxed.rows)
    assert grouped.certify().isEmpty()
    got = grouped.measures().first()
    assert got.n_rows == got.predicted_rows
    assert agreement_faults(grouped.rows, TwoWayIndex.build(edges)).isEmpty()
    broken = CompactIndex(grouped.rows.withColumn("layer", grouped.rows.layer + (grouped.rows.id == 3).cast("int")), edges)
    assert not broken.certify().isEmpty()


def test_core_lookups(spark, random_graph):
    edges = frame(spark, random_graph)
    index = CompactIndex.build(edges)
    for a, b in ((2, 2), (3, 2), (2, 4), (1, 3), (4, 1), (1, 1)):
        assert rows(index.core(a, b)) == rows(frames.bicore(edges, a, b))


def test_exact_numbers_are_maximal_pairs(spark, random_graph):
    edges = frame(spark, random_graph)
    index = CompactIndex.build(edges)
    numbers = {}
    for r in index.exact_numbers().collect():
        numbers.setdefault((r.side, r.id), set()).add((r.a, r.b))
    inside = {(a, b): {(r.side, r.id) for r in index.core(a, b).collect()} for a in range(1, 7) for b in range(1, 7)}
    for node, pairs in numbers.items():
        for (a, b), nodes in inside.items():
            assert (node in nodes) == any(a <= x and b <= y for x, y in pairs)
    for r in index.arrays().limit(6).collect():
        pairs = numbers[r.side, r.id]
        assert list(r.beta) == [max(y for x, y in pairs if x >= k) for k in range(1, r.a_max + 1)]


def test_batches_in_both_strategies(spark, random_graph):
    change, base = random_graph[:6], random_graph[6:]
    full, less = CompactIndex.build(frame(spark, random_graph)), CompactIndex.build(frame(spark, base))
    for strategy in ("grouped", "relax"):
        assert rows(maintain.insert_batch(less, frame(spark, change), strategy)[0].rows) == rows(full.rows)
        assert rows(maintain.delete_batch(full, frame(spark, change), strategy)[0].rows) == rows(less.rows)


def test_no_ops_new_nodes_and_emptying(spark):
    index = CompactIndex.build(frame(spark, PATH))
    same, report = maintain.insert_batch(index, frame(spark, PATH[:3]))
    assert same is index and report.examined == 0
    grown, _ = maintain.insert_batch(index, frame(spark, [(9, 9), (9, 1)]))
    assert rows(grown.rows) == rows(CompactIndex.build(frame(spark, [*PATH, (9, 9), (9, 1)])).rows)
    gone, _ = maintain.delete_batch(index, frame(spark, PATH))
    assert gone.rows.isEmpty()
    back, _ = maintain.insert_batch(gone, frame(spark, PATH))
    assert rows(back.rows) == rows(index.rows)


def test_mixed_batch_takes_last_operation(spark, random_graph):
    index = CompactIndex.build(frame(spark, random_graph[4:]))
    (u, v), (x, y) = random_graph[0], random_graph[9]
    delta = spark.createDataFrame([(u, v, "-", 1), (u, v, "+", 2), (x, y, "-", 3)], "u bigint, v bigint, op string, seq bigint")
    got, _ = maintain.apply(index, delta)
    want = [e for e in random_graph[4:] if e != (x, y)] + [(u, v)]
    assert rows(got.rows) == rows(CompactIndex.build(frame(spark, want)).rows)
    assert rows(maintain.apply(index, delta, "rebuild")[0].rows) == rows(got.rows)


def test_two_way_maintenance(spark, random_graph):
    change, base = random_graph[:3], random_graph[3:]
    full, less = TwoWayIndex.build(frame(spark, random_graph)), TwoWayIndex.build(frame(spark, base))
    assert rows(maintain_two_way.insert_batch(less, frame(spark, change)).lanes) == rows(full.lanes)
    assert rows(maintain_two_way.delete_batch(full, frame(spark, change)).lanes) == rows(less.lanes)
    assert pair_points(full.lanes).where("layer_a IS NULL AND layer_b IS NULL").isEmpty()


def test_empty_graph(spark):
    empty = frame(spark, [])
    index = CompactIndex.build(empty)
    assert index.rows.isEmpty() and index.k_max() == 0
    assert basic.stats(empty).first().n_edges == 0
    assert index.certify().isEmpty()


def test_versions(spark, tmp_path, random_graph):
    root = str(tmp_path / "index")
    index = CompactIndex.build(frame(spark, random_graph))
    store.save(index, root, 0)
    assert store.versions(spark, root) == [0]
    loaded = store.load(spark, root)
    assert rows(loaded.rows.select(*index.rows.columns)) == rows(index.rows)
    from densecore.plans import inspect

    assert "PartitionFilters: [isnotnull" in inspect.formatted(loaded.core(3, 2))


def test_complete_bipartite_and_star(spark):
    whole = CompactIndex.build(frame(spark, [(u, v) for u in range(4) for v in range(3)]))
    assert {(r.a, r.b) for r in whole.exact_numbers().collect()} == {(3, 4)}
    star = CompactIndex.build(frame(spark, [(0, v) for v in range(6)]))
    assert {(r.a, r.b) for r in star.exact_numbers().collect()} == {(6, 1)}


def test_batches_beyond_the_array_form(spark, random_graph):
    """Neither a large batch on a small rest nor a large graph is cut short."""
    cut = len(random_graph) * 4 // 5
    most, rest = frame(spark, random_graph[:cut]), frame(spark, random_graph[cut:])
    limit = len(random_graph) // 3  # the rest fits, the batch doesn't
    index, want = CompactIndex.build(frame(spark, random_graph)), CompactIndex.build(rest)
    assert rows(maintain.delete_batch(index, most, limit=limit)[0].rows) == rows(want.rows)
    assert rows(maintain.insert_batch(want, most, limit=limit)[0].rows) == rows(index.rows)
    near = TwoWayIndex.build(index.edges)
    assert rows(TwoWayIndex.build(index.edges, limit=limit).lanes) == rows(near.lanes)
    assert rows(maintain_two_way.delete_batch(near, most, limit=limit).lanes) == rows(TwoWayIndex.build(rest).lanes)


def test_phases_and_trace(spark, random_graph):
    change = frame(spark, random_graph[:8])
    full, less = CompactIndex.build(frame(spark, random_graph)), CompactIndex.build(frame(spark, random_graph[8:]))
    key = ["dir", "fixed", "side", "id"]
    keyed = lambda r: tuple(r[k] for k in key)
    values = lambda df: {keyed(r): (r["reach"], r["layer"]) for r in df.collect()}
    before, after = values(full.rows), values(less.rows)
    numbers = {keyed(r): (r["old_reach"], r["new_reach"]) for r in maintain.drop_numbers(full, change).collect()}
    assert numbers == {k: (v[0], after.get(k, (0, 0))[0]) for k, v in before.items() if after.get(k, (0, 0))[0] < v[0]}
    lowered = {keyed(r): (r["reach"], r["old_layer"], r["new_layer"]) for r in maintain.lower_layers(full, change).collect()}
    assert lowered == {k: (*v, after[k][1]) for k, v in before.items() if k in after and after[k][0] == v[0] and after[k][1] != v[1]}
    index, report = maintain.insert_batch(less, change, "grouped")
    assert values(index.rows) == before and report.changed == len([k for k in before if after.get(k) != before[k]])
    steps = maintain.trace(report, spark).collect()
    last = {(r["dir"], r["fixed"]): r["waiting"] for r in sorted(steps, key=lambda r: r["wave"])}
    assert steps and set(last.values()) == {0} and all(r["raised"] <= r["tested"] for r in steps)
    for _ in range(maintain.LOOSE_BATCHES - 2):  # loose changes are gathered again
        index = maintain.insert_batch(maintain.delete_batch(index, change)[0], change)[0]
    assert values(index.rows) == before


def test_order_counts_are_those_of_the_given_lines(spark, sf, same):
    import math

    from densecore import queries

    same(queries.QUERIES["order_count"], queries.ORACLES["order_count"])
    got = queries.QUERIES["order_count"](spark, sf).collect()
    assert all(r.orders == math.comb(r.a + r.b, r.a) for r in got)
    assert sum(r.nodes for r in got) == spark.read.parquet(f"{sf}/lineitem.parquet").select("l_orderkey").distinct().count()
