"""Queries whose graphs go to tasks: the driver receives counts and reports, not edges, nodes or index rows."""

import pyspark.sql.classic.dataframe as classic
import pytest

import __spark_entry__ as entry

QUERIES = [
    "core_from_index", "insert_batch", "delete_batch", "compact_index", "core_from_index_a", "bicore_numbers",
    "bicore_arrays", "certify", "diagonal_cores", "hierarchy_violations", "index_size_formula", "layer_subgraph",
    "layer_degree",
    "core_hierarchy",
    "delete_one_compact",
    "index_agreement",
    "insert_batch_equals_rebuild",
    "insert_one_compact",
    "delete_batch_equals_rebuild",
    "drop_nodes",
    "drop_numbers",
    "lower_layers",
]


@pytest.mark.parametrize("name", QUERIES)
def test_the_driver_holds_no_graph(spark, sf, monkeypatch, name):
    received = [0]

    def counting(method):
        def run(self, *args, **kwargs):
            found = method(self, *args, **kwargs)
            received.append(len(found))
            return found

        return run

    for method in ("toPandas", "collect"):
        monkeypatch.setattr(classic.DataFrame, method, counting(getattr(classic.DataFrame, method)))
    assert entry.queries()[name](spark, sf).count() > 0
    assert max(received) <= 100
