"""Dense subgraphs as cores of a containment graph.

Left nodes are the parts (vertices, edges, r-cliques), right nodes the motifs that contain them (edges,
triangles, s-cliques, butterflies). A part is in the wanted subgraph exactly when its left node is in the
(support, parts per motif)-core. Parts and motifs keep their members in a dictionary, so results decode.
"""

from __future__ import annotations

from dataclasses import dataclass
from math import comb

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from densecore.graph import motifs
from densecore.index import arrays
from densecore.index.compact import as_rows
from densecore.peel import frames, kernel


def key_of(members: str | Column) -> Column:
    """Members as text, the id of a part or motif."""
    return F.concat_ws("-", F.transform(F.col(members) if isinstance(members, str) else members, lambda m: m.cast("string")))


def number_of(key: Column) -> Column:
    """A BIGINT id; two keys that share one are found by ``Reduction.clashes``."""
    return F.xxhash64(key)


@dataclass
class Reduction:
    """Containment edges ``u, v``; ``parts`` (id, members); members per motif; what turns k into the left threshold."""

    edges: DataFrame
    parts: DataFrame
    per_motif: int
    shift: int = 0

    def clashes(self) -> DataFrame:
        """Ids that stand for several parts: none, or the reduction must not be used."""
        return self.parts.groupBy("id").agg(F.count_distinct("members").alias("n")).where("n > 1")

    def core(self, k: int) -> DataFrame:
        """``members`` of the parts in the subgraph of level k; a threshold of 0 keeps parts without any motif."""
        nodes = self.parts.select(F.lit(0).cast("tinyint").alias("side"), "id").union(self.edges.select(F.lit(1).cast("tinyint"), "v").distinct())
        inside = frames.bicore(self.edges, k + self.shift, self.per_motif, nodes).where("side = 0")
        return self.parts.join(inside.select("id"), "id", "left_semi").select("members")

    def numbers(self, strategy: str = "grouped") -> DataFrame:
        """``members`` and ``number``: the largest k whose subgraph has the part, for all k at once by one lane."""
        if strategy == "grouped":
            graph = arrays.coded(self.edges)
            value, _ = kernel.peel(graph, "A", self.per_motif, 1) if graph.n else (None, 0)
            rows = arrays.lane_rows(graph, value, "A", self.per_motif) if graph.n else None
            spark = self.edges.sparkSession
            lane = spark.createDataFrame(rows, arrays.ROWS) if rows is not None and len(rows) else spark.createDataFrame([], arrays.ROWS)
        else:
            around = frames.adjacency(self.edges)
            inside = frames.bicore(self.edges, 1, self.per_motif)
            lane = as_rows(frames.relaxed(frames.start_lanes(inside, [("A", self.per_motif, 1)]), around)[0])
        reach = lane.where("side = 0").select("id", "reach")
        return self.parts.join(reach, "id", "left").select("members", (F.coalesce("reach", F.lit(0)) - self.shift).alias("number"))


def _contained(parts: DataFrame, motif_rows: DataFrame, inside: Column, per_motif: int, shift: int) -> Reduction:
    """``motif_rows`` has ``members``; ``inside`` is the array of its parts' member arrays."""
    edges = motif_rows.select(number_of(key_of("members")).alias("v"), F.explode(inside).alias("part")).select(number_of(key_of("part")).alias("u"), "v")
    return Reduction(edges.distinct(), parts.select(number_of(key_of("members")).alias("id"), "members"), per_motif, shift)


def nucleus(edges: DataFrame, r: int, s: int, shift: int = 0) -> Reduction:
    """k-(r, s)-nucleus of a general graph ``a, b``: r-cliques in s-cliques."""
    if not 1 <= r < s:
        raise ValueError("1 <= r < s is needed")
    return _contained(motifs.cliques(edges, r), motifs.cliques(edges, s), motifs.subsets("members", s, r), comb(s, r), shift)


def kcore(edges: DataFrame) -> Reduction:
    """k-core: vertices in edges."""
    return nucleus(edges, 1, 2)


def truss(edges: DataFrame) -> Reduction:
    """k-truss: edges in triangles, at least k - 2 of them; the 2-truss is the graph itself."""
    return nucleus(edges, 2, 3, -2)


def butterfly_edges(members: str = "members") -> Column:
    """The four edges (u, v) of a butterfly u1, u2, v1, v2."""
    m = F.col(members)
    return F.array(F.array(m[0], m[2]), F.array(m[0], m[3]), F.array(m[1], m[2]), F.array(m[1], m[3]))


def bitruss(edges: DataFrame) -> Reduction:
    """k-bitruss of a bipartite graph ``u, v``: edges in butterflies."""
    found = motifs.butterflies(edges).select(F.array("u1", "u2", "v1", "v2").alias("members"))
    return _contained(edges.select(F.array("u", "v").alias("members")), found, butterfly_edges(), 4, 0)


def generic(containment: DataFrame, per_motif: int) -> Reduction:
    """Any pattern: distinct pairs of ``member`` and ``container`` (text or integers), ``per_motif`` members to keep a container."""
    pairs = containment.select(F.col("member").cast("string"), F.col("container").cast("string")).distinct()
    edges = pairs.select(number_of(F.col("member")).alias("u"), number_of(F.col("container")).alias("v")).distinct()
    return Reduction(edges, pairs.select(number_of(F.col("member")).alias("id"), F.array("member").alias("members")).distinct(), per_motif)


def support(reduction: Reduction) -> DataFrame:
    """``members`` and ``support``: motifs that contain each part, 0 included."""
    degree = reduction.edges.groupBy(F.col("u").alias("id")).agg(F.count(F.lit(1)).alias("support"))
    return reduction.parts.join(degree, "id", "left").select("members", F.coalesce("support", F.lit(0)).alias("support"))


def blow_up(reduction: Reduction) -> DataFrame:
    """One row: left, right and containment edges."""
    right = reduction.edges.agg(F.count_distinct("v").alias("n_right"), F.count(F.lit(1)).alias("n_edges"))
    return reduction.parts.agg(F.count(F.lit(1)).alias("n_left")).crossJoin(right)


# --- translation of updates


def new_cliques(before: DataFrame, delta: DataFrame, size: int) -> DataFrame:
    """Cliques of ``size`` that the insertion of ``delta`` creates, each once.

    Every one contains a new edge, so all of its vertices are ends of new edges or their neighbours: cliques are listed
    in the subgraph on those only.
    """
    after = before.select("a", "b").union(delta.select("a", "b")).distinct()
    ends = delta.select(F.col("a").alias("x")).union(delta.select(F.col("b").alias("x"))).distinct()
    both = after.select("a", "b").union(after.select(F.col("b").alias("a"), F.col("a").alias("b")))
    near = both.join(ends.withColumnRenamed("x", "a"), "a", "left_semi").select(F.col("b").alias("x")).union(ends).distinct()
    local = after.join(near.withColumnRenamed("x", "a"), "a", "left_semi").join(near.withColumnRenamed("x", "b"), "b", "left_semi").select("a", "b")
    fresh = delta.select(F.least("a", "b").alias("p"), F.greatest("a", "b").alias("q")).distinct()
    found = motifs.cliques(local, size)
    pairs = found.select("members", F.explode(motifs.subsets("members", size, 2)).alias("e")).select("members", F.col("e")[0].alias("p"), F.col("e")[1].alias("q"))
    return pairs.join(fresh, ["p", "q"], "left_semi").select("members").distinct()


def delta_insert(before: DataFrame, delta: DataFrame, r: int, s: int) -> DataFrame:
    """Containment edges ``u, v`` that inserting ``delta`` (a, b; not yet present) adds to the (r, s) reduction."""
    made = new_cliques(before, delta, s)
    return made.select(number_of(key_of("members")).alias("v"), F.explode(motifs.subsets("members", s, r)).alias("part")).select(number_of(key_of("part")).alias("u"), "v").distinct()


def delta_delete(before: DataFrame, delta: DataFrame, r: int, s: int) -> DataFrame:
    """Containment edges that deleting ``delta`` (present edges) removes: those of the cliques that contain a deleted edge."""
    present = delta.join(before, ["a", "b"], "left_semi")
    return delta_insert(before.join(present, ["a", "b"], "left_anti"), present, r, s)


def delta_bitruss_insert(before: DataFrame, delta: DataFrame) -> DataFrame:
    """Containment edges that new bipartite edges ``u, v`` add: four for each butterfly with a new edge.

    A new butterfly's left nodes are at most two steps from a new edge, so only their edges are looked at.
    """
    after = before.select("u", "v").union(delta.select("u", "v")).distinct()
    right = delta.select("v").distinct()
    near = after.join(right, "v", "left_semi").select("u").union(delta.select("u")).distinct()
    local = after.join(near, "u", "left_semi").select("u", "v")
    found = motifs.butterflies(local).select(F.array("u1", "u2", "v1", "v2").alias("members"))
    edges = found.select("members", F.explode(butterfly_edges()).alias("e"))
    fresh = delta.select(F.array("u", "v").alias("e")).distinct()
    made = edges.join(fresh, "e", "left_semi").select("members").distinct()
    return made.select(number_of(key_of("members")).alias("v"), F.explode(butterfly_edges()).alias("part")).select(number_of(key_of("part")).alias("u"), "v").distinct()


def delta_bitruss_delete(before: DataFrame, delta: DataFrame) -> DataFrame:
    present = delta.join(before, ["u", "v"], "left_semi")
    return delta_bitruss_insert(before.join(present, ["u", "v"], "left_anti"), present)
