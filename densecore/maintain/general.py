"""Dense subgraphs of a changing graph, end to end: translate the update, maintain the index, decode the core."""

from __future__ import annotations

from math import comb

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from densecore.graph.motifs import cliques
from densecore.index.compact import CompactIndex
from densecore.maintain.batch import Report, delete_batch, insert_batch
from densecore.reduce import reductions
from densecore.storage import stage

#: (r, s) and what is added to k, for patterns of general graphs.
PATTERNS = {"kcore": (1, 2, 0), "truss": (2, 3, -2), "nucleus": (3, 4, 0)}


class DenseSubgraphs:
    """A pattern's graph, its containment index, and both kept up to date."""

    def __init__(self, pattern: str, graph: DataFrame, index: CompactIndex):
        self.pattern, self.graph, self.index = pattern, graph, index

    @classmethod
    def of(cls, pattern: str, graph: DataFrame) -> DenseSubgraphs:
        """``graph`` is ``u, v`` for bicore and bitruss and ``a, b`` for the patterns of general graphs."""
        if pattern == "bicore":
            edges = graph.select("u", "v")
        elif pattern == "bitruss":
            edges = reductions.bitruss(graph).edges
        else:
            r, s, _ = PATTERNS[pattern]
            edges = reductions.nucleus(graph, r, s).edges
        return cls(pattern, stage(graph, "graph"), CompactIndex.build(stage(edges, "containment")))

    def _translated(self, delta: DataFrame, insert: bool) -> DataFrame:
        if self.pattern == "bicore":
            return delta.select("u", "v")
        if self.pattern == "bitruss":
            return (reductions.delta_bitruss_insert if insert else reductions.delta_bitruss_delete)(self.graph, delta)
        r, s, _ = PATTERNS[self.pattern]
        return (reductions.delta_insert if insert else reductions.delta_delete)(self.graph, delta, r, s)

    def change(self, delta: DataFrame, insert: bool) -> tuple[DenseSubgraphs, Report]:
        """After inserting or deleting ``delta``; edges that are already there, or not there, are ignored."""
        keys = ["u", "v"] if self.pattern in ("bicore", "bitruss") else ["a", "b"]
        real = stage(delta.select(*keys).distinct().join(self.graph, keys, "left_anti" if insert else "left_semi"), "delta")
        moved = stage(self._translated(real, insert), "containment-delta")
        index, report = (insert_batch if insert else delete_batch)(self.index, moved)
        graph = self.graph.select(*keys).union(real) if insert else self.graph.select(*keys).join(real, keys, "left_anti")
        return DenseSubgraphs(self.pattern, stage(graph, "graph"), index), report

    def at(self, k: int) -> DataFrame:
        """``members`` of the pattern's subgraph of level k (for bicore: side and id of the (k, k)-core)."""
        if self.pattern == "bicore":
            return self.index.core(k, k)
        r, s, shift = (2, 2, 0) if self.pattern == "bitruss" else PATTERNS[self.pattern]
        per = 4 if self.pattern == "bitruss" else comb(s, r)
        parts = self.graph.select(F.array("u", "v").alias("members")) if self.pattern == "bitruss" else cliques(self.graph, r)
        if k + shift < 1:  # nothing is asked of the parts
            return parts
        inside = self.index.core(k + shift, per).where("side = 0").select("id")
        return parts.withColumn("id", reductions.number_of(reductions.key_of("members"))).join(inside, "id", "left_semi").select("members")
