"""Relational operators against DuckDB, streams against batches, sources, plans and the entry point."""

import pytest

from densecore.operators import relational
from densecore.plans import inspect


@pytest.mark.parametrize("name", sorted(relational.ORACLES))
def test_relational(same, name):
    same(relational.QUERIES[name], relational.ORACLES[name])


ENGINE = ["degrees", "graph_stats", "khop_2", "triangles", "four_cliques", "butterfly_support", "bicore_2_5", "layers_B", "diagonal_cores", "core_from_index", "layer_degree", "index_size_formula", "insert_batch", "delete_one_compact", "mixed_batch", "drop_nodes", "red_nucleus_3_4", "truss_numbers", "delta_truss_insert"]


@pytest.mark.parametrize("name", ENGINE)
def test_engine(same, name):
    from densecore import queries

    same(queries.QUERIES[name], queries.ORACLES[name])


def test_scan_is_pruned_and_pushed(spark, sf):
    df = relational.QUERIES["scan_pruned"](spark, sf)
    assert "l_shipdate" in inspect.pushed_filters(df)[0]
    assert "l_comment" not in inspect.read_columns(df)[0] and "l_tax" not in inspect.read_columns(df)[0]
    assert not inspect.has_cartesian(df)


def test_edge_list_source_splits_lines_once(spark, tmp_path):
    from densecore.sources.edges import EdgeListSource, read_text

    path = tmp_path / "edges.txt"
    path.write_text("% a comment\n" + "".join(f"{k} {k * 7 % 13} 1.5 {1000 + k}\n" for k in range(200)))
    spark.dataSource.register(EdgeListSource)
    for parts in (1, 3, 7):
        got = spark.read.format("edgelist").option("partitions", parts).load(str(path))
        assert sorted((r.u, r.v) for r in got.collect()) == sorted((k, k * 7 % 13) for k in range(200))
    assert read_text(spark, str(path)).count() == 200


def test_stream_equals_batch(spark, tmp_path):
    from densecore.index import store
    from densecore.index.compact import CompactIndex
    from densecore.streaming import updates

    base = [(u, v) for u in range(6) for v in range(6) if (u + v) % 3]
    edges = spark.createDataFrame(base, "u bigint, v bigint")
    root, source = str(tmp_path / "index"), str(tmp_path / "in")
    store.save(CompactIndex.build(edges), root, 0)
    moves = [[(0, 0, "+"), (1, 2, "-")], [(1, 2, "+"), (3, 3, "+"), (3, 3, "-")], [(5, 5, "+")]]
    for k, rows in enumerate(moves):
        made = spark.createDataFrame([(u, v, op, k * 10 + i) for i, (u, v, op) in enumerate(rows)], "u bigint, v bigint, op string, seq bigint")
        made.selectExpr("u", "v", "op", "timestamp_seconds(seq) AS t", "seq").coalesce(1).write.mode("append").parquet(source)
    query = updates.maintain_stream(updates.read_updates(spark, source), root, str(tmp_path / "checkpoint"))
    query.awaitTermination(180)
    assert query.exception() is None
    now = set(base) | {(0, 0), (1, 2)}
    want = CompactIndex.build(spark.createDataFrame(sorted(now), "u bigint, v bigint"))
    got = store.load(spark, root)
    assert sorted(map(tuple, got.edges.select("u", "v").collect())) == sorted(now)
    assert got.rows.select(*want.rows.columns).exceptAll(want.rows).isEmpty()
    last = store.versions(spark, root)[-1]
    updates.commit_batch(spark.createDataFrame([(0, 0, "-", None, 1)], updates.UPDATE), last - 1, root)
    assert store.versions(spark, root)[-1] == last and got.edges.count() == len(now)


def test_entry_is_stable(spark):
    import __spark_entry__ as entry

    found = entry.queries()
    assert set(entry.oracle_sql()) <= set(found)
    assert len(found) > 100


def test_works_without_the_optional_subpackage(tmp_path):
    """A copy without the subpackage and the pipeline imports and has the engine's queries."""
    import os
    import shutil
    import subprocess
    import sys

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    copy = tmp_path / "copy"
    shutil.copytree(root, copy, ignore=shutil.ignore_patterns(".git", "llm", "corpus_pipeline.py", "__pycache__", "tests"))
    done = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; q = e.queries(); print('pipeline' in q, len(q) > 90)"], cwd=copy, capture_output=True, text=True, timeout=120)
    assert done.stdout.strip() == "False True", done.stderr[-800:]
