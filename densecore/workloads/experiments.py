"""The experiment workloads on the derived graphs, as tables (workload, graph, metric, value).

Times are wall seconds of complete results on the session at hand; they are measured when the function is
called. Sizes and counts are exact.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from densecore.baseline import numbers as number_baseline
from densecore.graph import basic, tables
from densecore.index.compact import CompactIndex
from densecore.index.two_way import TwoWayIndex
from densecore.maintain import batch as maintain
from densecore.maintain.general import DenseSubgraphs
from densecore.metrics import measures
from densecore.reduce import reductions

RESULT = "workload string, graph string, metric string, value double"


class _Log:
    def __init__(self, spark: SparkSession, workload: str):
        self.spark, self.workload, self.rows = spark, workload, []

    def add(self, graph: str, metric: str, value: float) -> None:
        self.rows.append((self.workload, graph, metric, float(value)))

    def clock(self, graph: str, metric: str, f):
        began = time.time()
        out = f()
        self.add(graph, metric, time.time() - began)
        return out

    def frame(self) -> DataFrame:
        return self.spark.createDataFrame(self.rows, RESULT)


def _split(edges: DataFrame, n: int) -> tuple[DataFrame, DataFrame]:
    change = tables.least_by_md5(edges, n)
    return edges.join(F.broadcast(change), ["u", "v"], "left_anti"), change


def deletion_and_insertion(spark: SparkSession, sf_dir: str, graphs: tuple[str, ...] = ("G1", "G2", "G6"), n: int = 100, number_edges: int = 3) -> DataFrame:
    """W1: index; delete the n md5-least edges and put them back, by layers and by the number baseline.

    The number baseline inserts ``number_edges`` edges one by one; its time is given per edge, the others per batch.
    """
    log = _Log(spark, "W1")
    for g in graphs:
        edges = tables.bipartite(spark, sf_dir, g).cache()
        change = tables.least_by_md5(edges, n).cache()
        index = log.clock(g, "index_s", lambda e=edges: CompactIndex.build(e))
        less, gone = log.clock(g, "delete_s", lambda i=index, c=change: maintain.delete_batch(i, c))
        back, come = log.clock(g, "insert_s", lambda i=less, c=change: maintain.insert_batch(i, c))
        log.add(g, "delete_examined", gone.examined)
        log.add(g, "insert_examined", come.examined)
        log.add(g, "restored", float(back.rows.exceptAll(index.rows).isEmpty() and index.rows.exceptAll(back.rows).isEmpty()))
        base = log.clock(g, "number_index_s", lambda e=edges: number_baseline.NumberIndex.build(e))
        few = [tuple(r) for r in change.limit(number_edges).collect()]
        base.visited = 0
        log.clock(g, "number_delete_s", lambda b=base, f=few: b.delete(f))
        base.visited = 0
        began = time.time()
        for u, v in few:
            base.insert(u, v)
        log.add(g, "number_insert_s_per_edge", (time.time() - began) / max(1, len(few)))
        log.add(g, "number_insert_visited_per_edge", base.visited / max(1, len(few)))
        edges.unpersist()
        change.unpersist()
    return log.frame()


def index_sizes(spark: SparkSession, sf_dir: str, graphs: tuple[str, ...] = ("G1", "G2", "G6")) -> DataFrame:
    """W2: bytes and rows of the compact, two-way and number index against the edges."""
    log = _Log(spark, "W2")
    for g in graphs:
        edges = tables.bipartite(spark, sf_dir, g)
        compact, two_way = CompactIndex.build(edges), TwoWayIndex.build(edges)
        sizes = {"edges": edges, "compact": compact.rows, "two_way": two_way.points(), "numbers": number_baseline.number_rows(compact)}
        for name, df in sizes.items():
            log.add(g, f"{name}_bytes", measures.parquet_bytes(df))
            log.add(g, f"{name}_rows", df.count())
        log.add(g, "predicted_rows", compact.measures().first()["predicted_rows"])
    return log.frame()


def changes(spark: SparkSession, sf_dir: str, graphs: tuple[str, ...] = ("G1", "G2", "G6"), n: int = 100) -> DataFrame:
    """W3: changed layers and numbers under deletion of the n md5-least edges, and their surroundings."""
    log = _Log(spark, "W3")
    for g in graphs:
        edges = tables.bipartite(spark, sf_dir, g)
        index = CompactIndex.build(edges)
        after, report = maintain.delete_batch(index, tables.least_by_md5(edges, n))
        row = measures.changed_layers(index.rows, after.rows).first()
        for name in row.asDict():
            log.add(g, name, row[name])
        log.add(g, "examined", report.examined)
    return log.frame()


def batch_sizes(spark: SparkSession, sf_dir: str, graphs: tuple[str, ...] = ("G1",), sizes: tuple[int, ...] = (1, 10, 100, 1000)) -> DataFrame:
    """W4: insertion and deletion of growing batches against rebuilding."""
    log = _Log(spark, "W4")
    for g in graphs:
        edges = tables.bipartite(spark, sf_dir, g)
        index = log.clock(g, "rebuild_s", lambda e=edges: CompactIndex.build(e))
        for n in sizes:
            change = tables.least_by_md5(edges, n)
            less, gone = log.clock(g, f"delete_{n}_s", lambda i=index, c=change: maintain.delete_batch(i, c))
            _, come = log.clock(g, f"insert_{n}_s", lambda i=less, c=change: maintain.insert_batch(i, c))
            log.add(g, f"delete_{n}_examined", gone.examined)
            log.add(g, f"insert_{n}_examined", come.examined)
    return log.frame()


def edge_shares(spark: SparkSession, sf_dir: str, graphs: tuple[str, ...] = ("G1",), shares: tuple[int, ...] = (1, 10, 100), n: int = 10) -> DataFrame:
    """W5: index and maintenance on hash samples of the edges, in percent."""
    log = _Log(spark, "W5")
    for g in graphs:
        whole = tables.bipartite(spark, sf_dir, g)
        for p in shares:
            edges = whole.where(F.pmod(F.xxhash64("u", "v"), F.lit(100)) < p)
            index = log.clock(g, f"index_{p}_s", lambda e=edges: CompactIndex.build(e))
            log.add(g, f"edges_{p}", edges.count())
            less, _ = log.clock(g, f"delete_{p}_s", lambda i=index, e=edges: maintain.delete_batch(i, tables.least_by_md5(e, n)))
            log.clock(g, f"insert_{p}_s", lambda i=less, e=edges: maintain.insert_batch(i, tables.least_by_md5(e, n)))
    return log.frame()


def dated_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """G1 with the first date of each edge, and its two-week step from 2000-01-01 on (-1 before)."""
    lines = tables.table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    orders = tables.table(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate")
    dated = lines.join(orders, lines.l_orderkey == orders.o_orderkey).groupBy(F.col("l_orderkey").alias("u"), F.col("l_partkey").alias("v")).agg(F.min("o_orderdate").alias("t"))
    days = F.datediff("t", F.lit("2000-01-01").cast("date"))
    return dated.withColumn("step", F.when(days < 0, -1).otherwise(F.floor(days / 14)).cast("int"))


def case_study(spark: SparkSession, sf_dir: str, steps: int = 4) -> DataFrame:
    """W6: index the edges before a date, then maintain it in two-week steps, against rebuilding in every step."""
    log = _Log(spark, "W6")
    dated = dated_edges(spark, sf_dir).cache()
    index = CompactIndex.build(dated.where("step < 0").select("u", "v"))
    log.add("G1", "initial_edges", dated.where("step < 0").count())
    log.add("G1", "steps", dated.agg(F.max("step")).first()[0] + 1)
    for k in range(steps):
        new = dated.where(F.col("step") == k).select("u", "v")
        index, report = log.clock("G1", f"maintain_{k}_s", lambda i=index, c=new: maintain.insert_batch(i, c))
        log.clock("G1", f"rebuild_{k}_s", lambda i=index: CompactIndex.build(i.edges))
        log.add("G1", f"edges_{k}", new.count())
        log.add("G1", f"examined_{k}", report.examined)
    dated.unpersist()
    return log.frame()


def patterns(spark: SparkSession, sf_dir: str, heavy: tuple[str, int] = ("H2", 25), n: int = 100) -> DataFrame:
    """W7: for five patterns the size of the containment graph, index time, and the maintenance of n edges."""
    log = _Log(spark, "W7")
    h, g = tables.general(spark, sf_dir, *heavy).cache(), tables.bipartite(spark, sf_dir, "G1").cache()
    for pattern in ("kcore", "truss", "nucleus", "bicore", "bitruss"):
        graph, keys = (g, ("u", "v")) if pattern in ("bicore", "bitruss") else (h, ("a", "b"))
        change = tables.least_by_md5(graph, n, *keys)
        engine = log.clock(pattern, "index_s", lambda p=pattern, x=graph: DenseSubgraphs.of(p, x))
        size = basic.stats(engine.index.edges).first()
        for name in ("n_left", "n_right", "n_edges"):
            log.add(pattern, name, size[name])
        less, gone = log.clock(pattern, "delete_s", lambda e=engine, c=change: e.change(c, False))
        log.add(pattern, "containment_changes", size["n_edges"] - less.index.edges.count())
        _, come = log.clock(pattern, "insert_s", lambda e=less, c=change: e.change(c, True))
        log.add(pattern, "examined", gone.examined + come.examined)
    h.unpersist()
    g.unpersist()
    return log.frame()


def three_in_one(spark: SparkSession, sf_dir: str, heavy: tuple[str, int] = ("H2", 25), n: int = 100) -> DataFrame:
    """W8: k-core, k-truss and bicore under one stream of n insertions and n removals, against direct recomputation."""
    log = _Log(spark, "W8")
    h, g = tables.general(spark, sf_dir, *heavy), tables.bipartite(spark, sf_dir, "G1")
    total = 0.0
    for pattern, graph, keys in (("kcore", h, ("a", "b")), ("truss", h, ("a", "b")), ("bicore", g, ("u", "v"))):
        change = tables.least_by_md5(graph, n, *keys)
        engine = DenseSubgraphs.of(pattern, graph)
        began = time.time()
        less, _ = engine.change(change, False)
        less.change(change, True)
        log.add(pattern, "remove_and_insert_s", time.time() - began)
        total += time.time() - began
    log.add("all", "remove_and_insert_s", total)
    changed = tables.least_by_md5(h, n, "a", "b")
    log.clock("kcore", "direct_s", lambda: number_baseline.direct_kcore(h, changed, False, 12).count())
    log.clock("truss", "direct_s", lambda: number_baseline.direct_truss(h, changed, False, 8).count())
    return log.frame()


def graph_table(spark: SparkSession, sf_dir: str, graphs: tuple[str, ...] = ("G1", "G2", "G3", "G4", "G5", "G6", "G7", "G8")) -> DataFrame:
    """W9: nodes, edges, largest degrees, k_max and K of each graph."""
    log = _Log(spark, "W9")
    for g in graphs:
        edges = tables.bipartite(spark, sf_dir, g)
        row, index = basic.stats(edges).first(), CompactIndex.build(edges).measures().first()
        for name, value in {**row.asDict(), "k_max": index["k_max"], "k_sum": index["k_sum"]}.items():
            log.add(g, name, value)
    return log.frame()


def worked_examples(spark: SparkSession) -> DataFrame:
    """W10: layers of the small fixtures: graph, point, direction, side, id, layer (null: stays)."""
    from densecore.peel import frames

    base = [(1, 1), (1, 2), (2, 2), (2, 3), (3, 3), (3, 4), (4, 4), (4, 5), (5, 5)]
    out = None
    for name, edges in (("B1", base), ("B2", [*base, (2, 1)]), ("B3", [*base, (2, 1), (5, 4)])):
        frame = spark.createDataFrame(edges, "u bigint, v bigint")
        for point in ((1, 1), (1, 2), (2, 1), (2, 2)):
            for direction in "ABK":
                rows = frames.layers(frame, point, direction).select(F.lit(name).alias("graph"), F.lit(point[0]).alias("a"), F.lit(point[1]).alias("b"), F.lit(direction).alias("dir"), "side", "id", "layer")
                out = rows if out is None else out.union(rows)
    return out


def path_family(spark: SparkSession, n: int) -> tuple[DataFrame, DataFrame]:
    """The path on which one edge changes many layers and few cores, and the two edges to add."""
    path = [(1, 1)] + [e for i in range(2, n + 1) for e in ((i - 1, i), (i, i))]
    return spark.createDataFrame(path, "u bigint, v bigint"), spark.createDataFrame([(2, 1), (n, n - 1)], "u bigint, v bigint")


def communities(spark: SparkSession, blocks: int, size: int, degree: int, seed: int = 1) -> DataFrame:
    """A locality-rich graph: blocks of ``size`` x ``size`` nodes with about ``degree`` edges a node, bridged by one edge each."""
    block = F.floor(F.col("i") / size)
    inside = spark.range(blocks * size).withColumnRenamed("id", "i").select(F.col("i").alias("u"), F.explode(F.transform(F.sequence(F.lit(1), F.lit(degree)), lambda k: (block * size + F.pmod(F.xxhash64("i", k, F.lit(seed)), F.lit(size))).cast("bigint"))).alias("v"))
    bridges = spark.range(max(0, blocks - 1)).select((F.col("id") * size).alias("u"), ((F.col("id") + 1) * size).alias("v"))
    return inside.union(bridges).distinct()


def reduction_sizes(spark: SparkSession, sf_dir: str, heavy: tuple[str, int] = ("H2", 25)) -> DataFrame:
    """Left, right and containment edges of every reduction."""
    h, g = tables.general(spark, sf_dir, *heavy), tables.bipartite(spark, sf_dir, "G1")
    made = {"kcore": reductions.kcore(h), "truss": reductions.truss(h), "nucleus": reductions.nucleus(h, 3, 4), "bitruss": reductions.bitruss(g)}
    out = None
    for name, r in made.items():
        rows = reductions.blow_up(r).select(F.lit(name).alias("pattern"), "n_left", "n_right", "n_edges")
        out = rows if out is None else out.union(rows)
    return out
