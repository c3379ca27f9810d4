"""Queries of the dense-subgraph engine: one for each method, variant, baseline and measure, with SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from densecore import oracles
from densecore.baseline import numbers as number_baseline
from densecore.graph import basic, motifs, tables
from densecore.index import arrays
from densecore.index import two_way as two_way_index
from densecore.index.compact import CompactIndex, order_count
from densecore.index.two_way import TwoWayIndex
from densecore.maintain import batch as maintain
from densecore.maintain import two_way as maintain_two_way
from densecore.maintain.general import DenseSubgraphs
from densecore.peel import frames
from densecore.reduce import direct, reductions
from densecore.storage import stage
from densecore.workloads import experiments

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

G1, G2 = tables.BIPARTITE_SQL["G1"], tables.BIPARTITE_SQL["G2"]
G6 = tables.BIPARTITE_SQL["G6"]
#: General graph of the reductions: suppliers that share so many orders.
HEAVY = ("H2", 25)
H = tables.general_sql(*HEAVY)
CHANGES = 100
D1 = tables.least_by_md5_sql(G1, CHANGES)
DH = tables.least_by_md5_sql(H, 20, "a", "b")


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def _g(s: SparkSession, d: str, name: str = "G1") -> DataFrame:
    return tables.bipartite(s, d, name)


def _h(s: SparkSession, d: str) -> DataFrame:
    return tables.general(s, d, *HEAVY)


def _delta(s: SparkSession, d: str, n: int = CHANGES, name: str = "G1") -> DataFrame:
    return tables.least_by_md5(_g(s, d, name), n)


def _with_delta(s: SparkSession, d: str, n: int = CHANGES) -> tuple[DataFrame, DataFrame]:
    """G1 and its md5-least edges, made once."""
    edges = stage(_g(s, d), "edges")
    return edges, stage(tables.least_by_md5(edges, n), "change")


def _without(edges: DataFrame, change: DataFrame) -> DataFrame:
    return edges.join(F.broadcast(change), ["u", "v"], "left_anti")


def _split(s: SparkSession, d: str, n: int = CHANGES) -> tuple[DataFrame, DataFrame]:
    """G1 without the md5-least edges, and those edges."""
    edges, change = _with_delta(s, d, n)
    return _without(edges, change), change


def _theta(index: CompactIndex) -> DataFrame:
    return index.diagonal().select("side", "id", F.col("theta").alias("reach"))


# --- graph

_SIDES = f"WITH e AS ({G1}) SELECT 0::TINYINT AS side, u AS id, count(*) AS deg FROM e GROUP BY u UNION ALL SELECT 1::TINYINT, v, count(*) FROM e GROUP BY v"
query("degrees", _SIDES)(lambda s, d: basic.degrees(_g(s, d)))
query("graph_stats", f"SELECT count_if(side = 0) AS n_left, count_if(side = 1) AS n_right, sum(deg) FILTER (WHERE side = 0)::BIGINT AS n_edges, max(deg) FILTER (WHERE side = 0) AS max_left, max(deg) FILTER (WHERE side = 1) AS max_right FROM ({_SIDES})")(lambda s, d: basic.stats(_g(s, d)))
query("param_bounds", f"SELECT max(deg) FILTER (WHERE side = 0) AS a_max, max(deg) FILTER (WHERE side = 1) AS b_max FROM ({_SIDES})")(lambda s, d: basic.param_bounds(_g(s, d)))
query("induced", f"SELECT u, v FROM ({G1}) WHERE u % 3 = 0 AND v % 2 = 0")(lambda s, d: basic.induced(_g(s, d), frames.all_nodes(_g(s, d)).where("(side = 0 AND id % 3 = 0) OR (side = 1 AND id % 2 = 0)")))
query("unit_core", f"WITH e AS ({G1}), h AS (SELECT u FROM e GROUP BY u HAVING count(*) >= 5) SELECT 0::TINYINT AS side, u AS id FROM h UNION ALL SELECT DISTINCT 1::TINYINT, v FROM e WHERE u IN (SELECT u FROM h)")(lambda s, d: basic.unit_core(_g(s, d), 5, 1))
query("unit_core_right", f"WITH e AS ({G1}), h AS (SELECT v FROM e GROUP BY v HAVING count(*) >= 30) SELECT 1::TINYINT AS side, v AS id FROM h UNION ALL SELECT DISTINCT 0::TINYINT, u FROM e WHERE v IN (SELECT v FROM h)")(lambda s, d: basic.unit_core(_g(s, d), 1, 30))
_HOP = f"WITH e AS ({G1}), s AS (SELECT DISTINCT u FROM e WHERE u <= 5), r AS (SELECT DISTINCT v FROM e WHERE u IN (SELECT u FROM s))"
query("khop_1", _HOP + " SELECT 0::TINYINT AS side, u AS id FROM s UNION ALL SELECT 1::TINYINT, v FROM r")(lambda s, d: basic.khop(_g(s, d), _g(s, d).where("u <= 5").select(F.lit(0).alias("side"), F.col("u").alias("id")).distinct(), 1))
query("khop_2", _HOP + " SELECT DISTINCT 0::TINYINT AS side, u AS id FROM e WHERE u IN (SELECT u FROM s) OR v IN (SELECT v FROM r) UNION ALL SELECT 1::TINYINT, v FROM r")(lambda s, d: basic.khop(_g(s, d), _g(s, d).where("u <= 5").select(F.lit(0).alias("side"), F.col("u").alias("id")).distinct(), 2))
query("triangles", f"SELECT m1, m2, m3 FROM ({oracles.cliques(H, 3)})")(lambda s, d: motifs.cliques(_h(s, d), 3).select(*[F.col("members")[k].alias(f"m{k + 1}") for k in range(3)]))
query("four_cliques", f"SELECT m1, m2, m3, m4 FROM ({oracles.cliques(H, 4)})")(lambda s, d: motifs.cliques(_h(s, d), 4).select(*[F.col("members")[k].alias(f"m{k + 1}") for k in range(4)]))
query("butterflies", oracles.butterflies(G1))(lambda s, d: motifs.butterflies(_g(s, d)))
_QUADS = f"SELECT u1 AS u, v1 AS v FROM q UNION ALL SELECT u1, v2 FROM q UNION ALL SELECT u2, v1 FROM q UNION ALL SELECT u2, v2 FROM q"
query("butterfly_support", f"WITH q AS ({oracles.butterflies(G1)}), c AS (SELECT u, v, count(*) AS n FROM ({_QUADS}) GROUP BY u, v) SELECT g.u, g.v, coalesce(c.n, 0) AS support FROM ({G1}) g LEFT JOIN c ON g.u = c.u AND g.v = c.v")(lambda s, d: motifs.butterfly_support(_g(s, d)))
_TRI_PARTS = oracles.containment(oracles.cliques(H, 3), 3, 2)
query("triangle_support", f"WITH c AS (SELECT u, count(*) AS n FROM ({_TRI_PARTS}) GROUP BY u) SELECT h.a, h.b, coalesce(c.n, 0) AS support FROM ({H}) h LEFT JOIN c ON c.u = h.a || '-' || h.b")(lambda s, d: motifs.clique_support(_h(s, d), 2, 3).select(F.col("members")[0].alias("a"), F.col("members")[1].alias("b"), "support"))
query("wedge_estimate", f"WITH e AS ({G1}) SELECT (SELECT sum(n * (n - 1) / 2)::BIGINT FROM (SELECT count(*) AS n FROM e GROUP BY u)) AS centred_left, (SELECT sum(n * (n - 1) / 2)::BIGINT FROM (SELECT count(*) AS n FROM e GROUP BY v)) AS centred_right")(lambda s, d: motifs.wedge_estimate(_g(s, d)))

# --- peeling

for _a, _b in ((3, 3), (2, 5), (5, 3)):
    query(f"bicore_{_a}_{_b}", oracles.core_nodes(G1, _a, _b))(lambda s, d, a=_a, b=_b: frames.bicore(_g(s, d), a, b))
query("bicore_edges_3_3", oracles.core_edges(G1, 3, 3))(lambda s, d: basic.induced(_g(s, d), frames.bicore(_g(s, d), 3, 3)))
for _dir, _point in (("A", (2, 3)), ("B", (2, 3)), ("K", (2, 2))):
    query(f"layers_{_dir}", oracles.layers(G1, _point, _dir))(lambda s, d, x=_dir, p=_point: frames.layers(_g(s, d), p, x).withColumn("layer", F.coalesce("layer", F.lit(-1))))
_GRAD = [oracles.layers(G1, (2, 3), x) for x in "AB"]
query("gradient", f"SELECT a.side, a.id, a.layer AS layer_a, b.layer AS layer_b FROM ({_GRAD[0]}) a JOIN ({_GRAD[1]}) b ON a.side = b.side AND a.id = b.id")(lambda s, d: two_way_index.gradient(_g(s, d), (2, 3)).select("side", "id", F.coalesce("layer_a", F.lit(-1)).alias("layer_a"), F.coalesce("layer_b", F.lit(-1)).alias("layer_b")))
query("diagonal_cores", oracles.raised(G1, "K", 0, 1, 7))(lambda s, d: _theta(CompactIndex.build(_g(s, d))))


def _lane(s: SparkSession, d: str, direction: str, fixed: int, start: int, limit: int = arrays.TASK_LIMIT) -> DataFrame:
    """One lane: as arrays in one task up to ``limit`` edges, relaxed as tables beyond."""
    edges = stage(_g(s, d), "edges")
    if arrays.fits(edges, limit):
        return arrays.one_lane(edges, direction, fixed, start, limit).select("side", "id", "reach", "layer")
    around = basic.adjacency(edges)
    point = (start, start) if direction == "K" else (start, fixed) if direction == "A" else (fixed, start)
    lanes = frames.start_lanes(frames.bicore(edges, *point), [(direction, fixed, start)])
    return frames.relaxed(lanes, around)[0].where("value > 0").select("side", "id", F.shiftright("value", 32).cast("int").alias("reach"), F.col("value").bitwiseAND((1 << 32) - 1).cast("int").alias("layer"))


for _dir, _fixed, _top in (("A", 3, 9), ("B", 3, 26), ("K", 0, 7)):
    query(f"lane_{_dir}", oracles.raised(G1, _dir, _fixed, 2, _top))(lambda s, d, x=_dir, k=_fixed: _lane(s, d, x, k, 2).select("side", "id", "reach"))
    query(f"lane_{_dir}_layers", oracles.lane_layers(G1, _dir, _fixed, 2, _top))(lambda s, d, x=_dir, k=_fixed: _lane(s, d, x, k, 2))

# --- indexes

query("compact_index")(lambda s, d: CompactIndex.build(_g(s, d)).rows)
query("core_from_index", oracles.core_nodes(G1, 3, 6))(lambda s, d: CompactIndex.build(_g(s, d)).core(3, 6))
query("core_from_index_a", oracles.core_nodes(G1, 5, 4))(lambda s, d: CompactIndex.build(_g(s, d)).core(5, 4))
query("membership", f"WITH c AS ({oracles.core_nodes(G1, 4, 4)}) SELECT n.side, n.id, c.id IS NOT NULL AS inside FROM (SELECT side, id FROM ({_SIDES})) n LEFT JOIN c ON n.side = c.side AND n.id = c.id")(lambda s, d: CompactIndex.build(_g(s, d)).contains(frames.all_nodes(_g(s, d)), 4, 4))
query("bicore_numbers")(lambda s, d: CompactIndex.build(_g(s, d)).exact_numbers())
query("bicore_arrays")(lambda s, d: CompactIndex.build(_g(s, d)).arrays())
query("layer_subgraph", f"WITH l AS ({oracles.layers(G1, (3, 3), 'K')}) SELECT u, v FROM ({G1}) WHERE u IN (SELECT id FROM l WHERE side = 0 AND (layer < 0 OR layer >= 2)) AND v IN (SELECT id FROM l WHERE side = 1 AND (layer < 0 OR layer >= 2))")(lambda s, d: CompactIndex.build(_g(s, d)).layer_subgraph((3, 3), "K", 2))
query("layer_degree", f"WITH e AS ({G1}), l AS ({oracles.layers(G1, (3, 3), 'K')}), h AS (SELECT side, id FROM l WHERE layer < 0 OR layer >= 2), c AS (SELECT 0::TINYINT AS side, u AS id, count(*) AS n FROM e WHERE v IN (SELECT id FROM h WHERE side = 1) GROUP BY u UNION ALL SELECT 1::TINYINT, v, count(*) FROM e WHERE u IN (SELECT id FROM h WHERE side = 0) GROUP BY v) SELECT l.side, l.id, coalesce(c.n, 0) AS degree FROM l LEFT JOIN c ON l.side = c.side AND l.id = c.id")(lambda s, d: CompactIndex.build(_g(s, d)).layer_degree((3, 3), "K", 2))


def _counted(examined: DataFrame, faults: DataFrame) -> DataFrame:
    """One row: how many rows were examined, and how many of them are wrong."""
    n = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    return n(examined, "examined").crossJoin(n(faults, "faults"))


_ROWS = f"SELECT sum(2 * reach - 1)::BIGINT AS examined, 0::BIGINT AS faults FROM ({oracles.raised(G1, 'K', 0, 1, 7)})"


def _of_index(check: Callable[[CompactIndex], DataFrame]) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        index = CompactIndex.build(_g(s, d))
        return _counted(index.rows, check(index))

    return run


query("hierarchy_violations", f"SELECT count(*) AS examined, 0::BIGINT AS faults FROM ({oracles.core_nodes(G1, 4, 3)})")(lambda s, d: (lambda index: _counted(index.core(4, 3), index.hierarchy_violations(4, 3)))(CompactIndex.build(_g(s, d))))
query("tight_bound_violations", f"WITH e AS ({G6}) SELECT ((SELECT count(DISTINCT u) FROM e) + (SELECT count(DISTINCT v) FROM e))::BIGINT AS examined, 0::BIGINT AS faults")(lambda s, d: (lambda index: _counted(index.points().select("side", "id").distinct(), index.tight_bound_violations()))(CompactIndex.build(_g(s, d, "G6"))))
query("violators", _ROWS)(_of_index(CompactIndex.violators))
query("certify", _ROWS)(_of_index(CompactIndex.certify))
query("index_size_formula", f"WITH t AS ({oracles.raised(G1, 'K', 0, 1, 7)}) SELECT count(*) AS n, max(reach)::INT AS k_max, sum(reach)::BIGINT AS k_sum, sum(2 * reach - 1)::BIGINT AS n_rows, (2 * sum(reach) - count(*))::BIGINT AS predicted_rows, (2 * max(reach) - 1)::BIGINT AS peels FROM t")(lambda s, d: CompactIndex.build(_g(s, d)).measures().select("n", "k_max", "k_sum", "n_rows", "predicted_rows", F.col("peels").cast("bigint").alias("peels")))
query("two_way_index")(lambda s, d: TwoWayIndex.build(_g(s, d)).points())
query("two_way_core", oracles.core_nodes(G1, 2, 9))(lambda s, d: TwoWayIndex.build(_g(s, d)).core(2, 9))
query("index_agreement", f"SELECT sum(2 * reach - 2)::BIGINT AS examined, 0::BIGINT AS faults FROM ({oracles.raised(G1, 'K', 0, 1, 7)})")(lambda s, d: (lambda rows: _counted(rows.where("dir <> 'K'"), two_way_index.agreement_faults(rows, TwoWayIndex.build(_g(s, d)))))(CompactIndex.build(_g(s, d)).rows))
query("peel_counts", f"WITH t AS ({oracles.raised(G1, 'K', 0, 1, 7)}) SELECT (max(deg) FILTER (WHERE side = 0) + max(deg) FILTER (WHERE side = 1))::BIGINT AS two_way, (SELECT 2 * max(reach) - 1 FROM t)::BIGINT AS compact FROM ({_SIDES})")(lambda s, d: two_way_index.peel_counts(_g(s, d), CompactIndex.build(_g(s, d)).k_max()))
_STEPS = "WITH n AS (SELECT l_orderkey, count(DISTINCT l_partkey) AS a, count(DISTINCT l_suppkey) AS b FROM lineitem WHERE l_orderkey IS NOT NULL AND l_partkey IS NOT NULL AND l_suppkey IS NOT NULL GROUP BY l_orderkey)"


@query("order_count", _STEPS + " SELECT a, b, (factorial((a + b)::INT) / (factorial(a::INT) * factorial(b::INT)))::BIGINT AS orders, count(*) AS nodes FROM n GROUP BY a, b")
def _order_count(s: SparkSession, d: str) -> DataFrame:
    """For each pair of degrees that an order has among parts and suppliers: orders of taking so many steps, and nodes with the pair."""
    lines = tables.table(s, d, "lineitem").where("l_orderkey IS NOT NULL AND l_partkey IS NOT NULL AND l_suppkey IS NOT NULL")
    nodes = lines.groupBy("l_orderkey").agg(F.countDistinct("l_partkey").alias("a"), F.countDistinct("l_suppkey").alias("b"))
    return nodes.groupBy("a", "b").agg(F.count(F.lit(1)).alias("nodes")).select("a", "b", order_count("a", "b").alias("orders"), "nodes")

# --- maintenance: the diagonal after the change, against peeling the changed edges

_LESS = oracles.without(G1, D1)
_ONE = tables.least_by_md5_sql(G1, 1)


@query("insert_batch", oracles.raised(G1, "K", 0, 1, 7))
def _insert(s: SparkSession, d: str) -> DataFrame:
    before, change = _split(s, d)
    return _theta(maintain.insert_batch(CompactIndex.build(before), change)[0])


@query("delete_batch", oracles.raised(_LESS, "K", 0, 1, 7))
def _delete(s: SparkSession, d: str) -> DataFrame:
    edges, change = _with_delta(s, d)
    return _theta(maintain.delete_batch(CompactIndex.build(edges), change)[0])


@query("insert_one_compact", oracles.raised(G1, "K", 0, 1, 7))
def _insert_one(s: SparkSession, d: str) -> DataFrame:
    before, change = _split(s, d, 1)
    return _theta(maintain.insert_batch(CompactIndex.build(before), change)[0])


@query("delete_one_compact", oracles.raised(oracles.without(G1, _ONE), "K", 0, 1, 7))
def _delete_one(s: SparkSession, d: str) -> DataFrame:
    edges, change = _with_delta(s, d, 1)
    return _theta(maintain.delete_batch(CompactIndex.build(edges), change)[0])


def _maintained_rows(s: SparkSession, d: str, insert: bool, strategy: str) -> DataFrame:
    """Rows of the maintained index, and rows in which it and a rebuilt one differ."""
    edges, change = _with_delta(s, d)
    less, full = CompactIndex.build(_without(edges, change)), CompactIndex.build(edges)
    got = maintain.insert_batch(less, change, strategy)[0] if insert else maintain.delete_batch(full, change, strategy)[0]
    want = full if insert else less
    have = got.rows.select(*want.rows.columns)
    return _counted(have, _differing(have, want.rows))


def _differing(have: DataFrame, want: DataFrame) -> DataFrame:
    """Rows that one of two tables has more often than the other, as often as that, by one aggregation."""
    both = have.withColumn("_n", F.lit(1)).union(want.withColumn("_n", F.lit(-1)))
    return both.groupBy(*have.columns).agg(F.sum("_n").alias("_n")).where("_n <> 0").select(*have.columns, F.explode(F.sequence(F.lit(1).cast("bigint"), F.abs("_n")))).drop("col")


query("insert_batch_equals_rebuild", _ROWS)(lambda s, d: _maintained_rows(s, d, True, "auto"))
query("delete_batch_equals_rebuild", f"SELECT sum(2 * reach - 1)::BIGINT AS examined, 0::BIGINT AS faults FROM ({oracles.raised(_LESS, 'K', 0, 1, 7)})")(lambda s, d: _maintained_rows(s, d, False, "auto"))
_EXTRA = "SELECT u + 1000000 AS u, v FROM (" + D1 + ")"


def _mixed(s: SparkSession, d: str) -> DataFrame:
    change = _delta(s, d)
    return change.withColumn("op", F.lit("-")).union(change.select(F.col("u") + 1000000, "v", F.lit("+")))


query("mixed_batch", oracles.raised(oracles.union(_LESS, _EXTRA), "K", 0, 1, 7))(lambda s, d: _theta(maintain.apply(CompactIndex.build(_g(s, d)), _mixed(s, d))[0]))
query("mixed_batch_auto", oracles.raised(oracles.union(_LESS, _EXTRA), "K", 0, 1, 7))(lambda s, d: _theta(maintain.apply(CompactIndex.build(_g(s, d)), _mixed(s, d), "auto", 1e-4)[0]))
query("rebuild_baseline", oracles.raised(oracles.union(_LESS, _EXTRA), "K", 0, 1, 7))(lambda s, d: _theta(number_baseline.rebuild(CompactIndex.build(_g(s, d)), _mixed(s, d))))
query("drop_nodes", oracles.raised(f"SELECT u, v FROM ({G1}) WHERE v > 20", "K", 0, 1, 7))(lambda s, d: _theta(maintain.drop_nodes(CompactIndex.build(_g(s, d)), s.range(21).select(F.lit(1).cast("tinyint").alias("side"), "id"))[0]))
query("one_by_one_baseline", oracles.raised(oracles.without(G1, tables.least_by_md5_sql(G1, 3)), "K", 0, 1, 7))(lambda s, d: _theta(number_baseline.one_by_one(CompactIndex.build(_g(s, d)), _delta(s, d, 3), False)))
query("drop_numbers")(lambda s, d: (lambda edges, change: maintain.drop_numbers(CompactIndex.build(edges), change))(*_with_delta(s, d)))
query("lower_layers")(lambda s, d: (lambda edges, change: maintain.lower_layers(CompactIndex.build(edges), change))(*_with_delta(s, d)))


@query("status_trace")
def _trace(s: SparkSession, d: str) -> DataFrame:
    before, change = _split(s, d)
    return maintain.trace(maintain.insert_batch(CompactIndex.build(before), change, "grouped")[1], s)


def _two_way(s: SparkSession, d: str, insert: bool, n: int) -> DataFrame:
    before, change = _split(s, d, n)
    less, full = TwoWayIndex.build(before), TwoWayIndex.build(_g(s, d))
    got, want = (maintain_two_way.insert_batch(less, change), full) if insert else (maintain_two_way.delete_batch(full, change), less)
    # of every lane A, whose points with b = 1 are all nodes
    nodes = got.lanes.where("dir = 'A' AND fixed = 1")
    return _counted(nodes, got.points().exceptAll(want.points()).union(want.points().exceptAll(got.points())))


def _nodes_of(edges: str) -> str:
    return f"WITH e AS ({edges}) SELECT ((SELECT count(DISTINCT u) FROM e) + (SELECT count(DISTINCT v) FROM e))::BIGINT AS examined, 0::BIGINT AS faults"


query("two_way_insert", _nodes_of(G1))(lambda s, d: _two_way(s, d, True, 1))
query("two_way_delete", _nodes_of(oracles.without(G1, _ONE)))(lambda s, d: _two_way(s, d, False, 1))
query("two_way_insert_batch", _nodes_of(G1))(lambda s, d: _two_way(s, d, True, CHANGES))

# --- number baseline

query("number_index", oracles.raised(G1, "K", 0, 1, 7))(lambda s, d: number_baseline.NumberIndex.build(_g(s, d)).frame(s).where("dir = 'K'").select("side", "id", "reach"))


@query("number_insert", oracles.raised(G1, "K", 0, 1, 7))
def _number_insert(s: SparkSession, d: str) -> DataFrame:
    before, change = _split(s, d, 5)
    index = number_baseline.NumberIndex.build(before)
    for row in change.collect():  # the baseline takes one edge at a time
        index.insert(row["u"], row["v"])
    return index.frame(s).where("dir = 'K'").select("side", "id", "reach")


@query("number_delete", oracles.raised(_LESS, "K", 0, 1, 7))
def _number_delete(s: SparkSession, d: str) -> DataFrame:
    index = number_baseline.NumberIndex.build(_g(s, d))
    index.delete([tuple(r) for r in _delta(s, d).collect()])
    return index.frame(s).where("dir = 'K'").select("side", "id", "reach")


# --- reductions

_EDGE_PARTS = oracles.containment(oracles.cliques(H, 2), 2, 1)
_CLIQUE_PARTS = oracles.containment(oracles.cliques(H, 4), 4, 3)
_BUTTERFLY_PARTS = f"WITH q AS ({oracles.butterflies(G1)}) SELECT u || '-' || v AS u, w AS v FROM (SELECT u1 AS u, v1 AS v, u1 || '-' || u2 || '-' || v1 || '-' || v2 AS w FROM q UNION ALL SELECT u1, v2, u1 || '-' || u2 || '-' || v1 || '-' || v2 FROM q UNION ALL SELECT u2, v1, u1 || '-' || u2 || '-' || v1 || '-' || v2 FROM q UNION ALL SELECT u2, v2, u1 || '-' || u2 || '-' || v1 || '-' || v2 FROM q)"


def _decoded(sql: str) -> str:
    return f"SELECT u AS part FROM ({sql})"


def _part(df: DataFrame) -> DataFrame:
    return df.select(reductions.key_of("members").alias("part"))


def _all_parts(df: DataFrame, *columns: str) -> DataFrame:
    return df.select(F.concat_ws("-", *[F.col(c).cast("string") for c in columns]).alias("part"))


query("red_kcore", _decoded(oracles.core_left(_EDGE_PARTS, 12, 2)))(lambda s, d: _part(reductions.kcore(_h(s, d)).core(12)))
query("kcore_direct", _decoded(oracles.core_left(_EDGE_PARTS, 12, 2)))(lambda s, d: _all_parts(direct.kcore(_h(s, d), 12), "node"))
query("red_truss", _decoded(oracles.core_left(_TRI_PARTS, 6, 3)))(lambda s, d: _part(reductions.truss(_h(s, d)).core(8)))
query("truss_direct", _decoded(oracles.core_left(_TRI_PARTS, 6, 3)))(lambda s, d: _all_parts(direct.truss(_h(s, d), 8), "a", "b"))
query("red_nucleus_1_2", _decoded(oracles.core_left(_EDGE_PARTS, 12, 2)))(lambda s, d: _part(reductions.nucleus(_h(s, d), 1, 2).core(12)))
query("red_nucleus_2_3", _decoded(oracles.core_left(_TRI_PARTS, 6, 3)))(lambda s, d: _part(reductions.nucleus(_h(s, d), 2, 3).core(6)))
query("red_nucleus_3_4", _decoded(oracles.core_left(_CLIQUE_PARTS, 2, 4)))(lambda s, d: _part(reductions.nucleus(_h(s, d), 3, 4).core(2)))
query("nucleus_direct", _decoded(oracles.core_left(_CLIQUE_PARTS, 2, 4)))(lambda s, d: _part(direct.nucleus(_h(s, d), 3, 4, 2)))
query("red_bitruss", _decoded(oracles.core_left(_BUTTERFLY_PARTS, 2, 4)))(lambda s, d: _part(reductions.bitruss(_g(s, d)).core(2)))
query("bitruss_direct", _decoded(oracles.core_left(_BUTTERFLY_PARTS, 2, 4)))(lambda s, d: _all_parts(direct.bitruss(_g(s, d), 2), "u", "v"))
query("red_generic", _decoded(oracles.core_left("SELECT DISTINCT l_suppkey || '' AS u, l_orderkey || '' AS v FROM lineitem", 20, 3)))(lambda s, d: _part(reductions.generic(tables.table(s, d, "lineitem").select(F.col("l_suppkey").alias("member"), F.col("l_orderkey").alias("container")), 3).core(20)))
_LANE = oracles.raised(_TRI_PARTS, "A", 3, 1, 40)
query("truss_numbers", f"WITH n AS ({_LANE}) SELECT h.a || '-' || h.b AS part, (coalesce(n.reach, 0) + 2)::INT AS number FROM ({H}) h LEFT JOIN n ON n.side = 0 AND n.id = h.a || '-' || h.b")(lambda s, d: reductions.truss(_h(s, d)).numbers().select(reductions.key_of("members").alias("part"), "number"))
_CORES = oracles.raised(_EDGE_PARTS, "A", 2, 1, 60)
query("core_numbers", f"SELECT id::BIGINT AS node, reach AS number FROM ({_CORES}) WHERE side = 0")(lambda s, d: direct.core_numbers(_h(s, d)))
query("motif_blow_up", f"SELECT (SELECT count(*) FROM ({H})) AS n_left, count(DISTINCT v) AS n_right, count(*) AS n_edges FROM ({_TRI_PARTS})")(lambda s, d: reductions.blow_up(reductions.truss(_h(s, d))))
_H_LESS = f"SELECT a, b FROM ({H}) EXCEPT SELECT a, b FROM ({DH})"
_TRI_DELTA = f"SELECT u, v FROM ({_TRI_PARTS}) EXCEPT SELECT u, v FROM ({oracles.containment(oracles.cliques(_H_LESS, 3), 3, 2)})"


def _h_split(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    whole = _h(s, d)
    change = tables.least_by_md5(whole, 20, "a", "b")
    return whole.join(F.broadcast(change), ["a", "b"], "left_anti"), change


query("delta_truss_insert", f"SELECT count(*) AS n FROM ({_TRI_DELTA})")(lambda s, d: reductions.delta_insert(*_h_split(s, d), 2, 3).agg(F.count(F.lit(1)).alias("n")))
query("delta_truss_delete", f"SELECT count(*) AS n FROM ({_TRI_DELTA})")(lambda s, d: reductions.delta_delete(_h(s, d), _h_split(s, d)[1], 2, 3).agg(F.count(F.lit(1)).alias("n")))


def _maintained(s: SparkSession, d: str, pattern: str, k: int) -> DataFrame:
    """Insert 20 edges, and decode level k."""
    if pattern == "bitruss":
        before, change = _split(s, d)
    else:
        before, change = _h_split(s, d)
    return _part(DenseSubgraphs.of(pattern, before).change(change, True)[0].at(k))


query("maint_kcore", _decoded(oracles.core_left(_EDGE_PARTS, 12, 2)))(lambda s, d: _maintained(s, d, "kcore", 12))
query("maint_truss", _decoded(oracles.core_left(_TRI_PARTS, 6, 3)))(lambda s, d: _maintained(s, d, "truss", 8))
query("maint_nucleus", _decoded(oracles.core_left(_CLIQUE_PARTS, 2, 4)))(lambda s, d: _maintained(s, d, "nucleus", 2))
query("maint_bitruss", _decoded(oracles.core_left(_BUTTERFLY_PARTS, 2, 4)))(lambda s, d: _maintained(s, d, "bitruss", 2))


@query("three_in_one", f"SELECT 'kcore' AS pattern, u AS part FROM ({oracles.core_left(_EDGE_PARTS, 12, 2)}) UNION ALL SELECT 'truss', u FROM ({oracles.core_left(_TRI_PARTS, 6, 3)}) UNION ALL SELECT 'bicore', side || '-' || id FROM ({oracles.core_nodes(G1, 3, 3)})")
def _three(s: SparkSession, d: str) -> DataFrame:
    """k-core, k-truss and bicore under one update each, maintained side by side."""
    from concurrent.futures import ThreadPoolExecutor

    (g_less, g_new), (h_less, h_new) = _split(s, d), _h_split(s, d)
    jobs = {"kcore": (h_less, h_new), "truss": (h_less, h_new), "bicore": (g_less, g_new)}
    with ThreadPoolExecutor(3) as pool:
        done = dict(zip(jobs, pool.map(lambda p: DenseSubgraphs.of(p, jobs[p][0]).change(jobs[p][1], True)[0], jobs), strict=True))
    parts = [_part(done["kcore"].at(12)), _part(done["truss"].at(8)), _all_parts(done["bicore"].at(3), "side", "id")]
    named = [p.select(F.lit(n).alias("pattern"), "part") for n, p in zip(("kcore", "truss", "bicore"), parts, strict=True)]
    return named[0].union(named[1]).union(named[2])


# --- experiments whose results are counts, not times

query("workload_index_sizes")(lambda s, d: experiments.index_sizes(s, d))
query("workload_changes")(lambda s, d: experiments.changes(s, d))
