"""Relational operators around the engine, each a query with its SQL. Names are the keys of ``queries()``.

Thin by design: a user of the engine meets scans, joins, aggregates and windows in these forms.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from densecore import oracles
from densecore.functions import udfs
from densecore.graph import basic
from densecore.graph.tables import BIPARTITE_SQL, bipartite, table
from densecore.operators.components import connected_components
from densecore.operators.joins import as_of_join, range_join
from densecore.peel import frames
from densecore.sources import edges as edge_sources
from densecore.storage import shared_dir
from densecore.streaming import updates as streams

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
G1 = BIPARTITE_SQL["G1"]


def _q(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def _t(s: SparkSession, d: str, name: str) -> DataFrame:
    return table(s, d, name)


def _trip(s: SparkSession, d: str, write: Callable[[DataFrame, str], None], read: Callable[[str], DataFrame]) -> DataFrame:
    """G1 written and read back."""
    import uuid

    path = f"{shared_dir(s)}/trip-{uuid.uuid4().hex}"
    write(bipartite(s, d, "G1"), path)
    return read(path)


# --- scans and sinks

_q("scan_pruned", "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01' AND l_quantity < 10")(lambda s, d: _t(s, d, "lineitem").where("l_shipdate >= TIMESTAMP '1998-01-01' AND l_quantity < 10").select("l_orderkey", "l_partkey"))
_q("scan_csv_edges", G1)(lambda s, d: _trip(s, d, lambda e, p: e.write.csv(p), lambda p: edge_sources.read_csv(s, p)))
_q("scan_json_edges", G1)(lambda s, d: _trip(s, d, lambda e, p: e.write.json(p), lambda p: edge_sources.read_json(s, p)))
_q("scan_orc_edges", G1)(lambda s, d: _trip(s, d, lambda e, p: e.write.orc(p), lambda p: edge_sources.read_orc(s, p)))
_q("scan_text_edges", G1)(lambda s, d: _trip(s, d, lambda e, p: e.select(F.concat_ws(" ", "u", "v").alias("value")).write.text(p), lambda p: edge_sources.read_text(s, p).select("u", "v")))
_q("sink_index", G1)(lambda s, d: _trip(s, d, lambda e, p: e.withColumn("part", F.col("u") % 4).write.partitionBy("part").parquet(p), lambda p: s.read.parquet(p).select("u", "v")))
_q("edges_order_part", G1)(lambda s, d: _t(s, d, "lineitem").select(F.col("l_orderkey").alias("u"), F.col("l_partkey").alias("v")).dropDuplicates())
_q("filter_orders_cut", "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderdate < TIMESTAMP '2000-01-01' AND o_orderstatus IN ('F', 'O') AND o_totalprice BETWEEN 1000 AND 200000 AND o_orderpriority LIKE '%-%'")(lambda s, d: _t(s, d, "orders").where((F.col("o_orderdate") < F.lit("2000-01-01").cast("timestamp")) & F.col("o_orderstatus").isin("F", "O") & F.col("o_totalprice").between(1000, 200000) & F.col("o_orderpriority").like("%-%")).select("o_orderkey", "o_custkey"))
_q("dense_ids", "SELECT p_brand, dense_rank() OVER (ORDER BY p_brand) - 1 AS id FROM (SELECT DISTINCT p_brand FROM part WHERE p_brand IS NOT NULL)")(lambda s, d: edge_sources.dense_ids(_t(s, d, "part"), "p_brand"))
_q("edge_sample_100", f"SELECT u, v FROM ({G1}) ORDER BY md5(u || '-' || v), u, v LIMIT 100")(lambda s, d: bipartite(s, d, "G1").orderBy(F.md5(F.concat_ws("-", "u", "v").cast("binary")), "u", "v").limit(100))

# --- joins

_NC = "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey"
_q("join_broadcast", _NC)(lambda s, d: _t(s, d, "customer").join(F.broadcast(_t(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name"))
_OC = "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey"
for _hint, _name in (("merge", "join_smj"), ("shuffle_hash", "join_shj")):
    _q(_name, _OC)(lambda s, d, h=_hint: _t(s, d, "orders").join(_t(s, d, "customer").hint(h), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_mktsegment"))
_q("join_theta_dominance", "SELECT a.s_suppkey AS lo, b.s_suppkey AS hi FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_acctbal < b.s_acctbal AND a.s_suppkey < b.s_suppkey")(lambda s, d: _t(s, d, "supplier").alias("a").join(_t(s, d, "supplier").alias("b"), F.expr("a.s_nationkey = b.s_nationkey AND a.s_acctbal < b.s_acctbal AND a.s_suppkey < b.s_suppkey")).select(F.col("a.s_suppkey").alias("lo"), F.col("b.s_suppkey").alias("hi")))
_q("join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")(lambda s, d: _t(s, d, "customer").join(_t(s, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey"))
_q("join_anti", "SELECT p_partkey FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 45)")(lambda s, d: _t(s, d, "part").join(_t(s, d, "lineitem").where("l_quantity > 45"), F.col("l_partkey") == F.col("p_partkey"), "left_anti").select("p_partkey"))
_q("join_full", "SELECT a.k, a.n AS n_customers, b.n AS n_suppliers FROM (SELECT c_nationkey AS k, count(*) AS n FROM customer WHERE c_acctbal > 5000 GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k2, count(*) AS n FROM supplier WHERE s_acctbal > 5000 GROUP BY 1) b ON a.k = b.k2")(lambda s, d: _t(s, d, "customer").where("c_acctbal > 5000").groupBy(F.col("c_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("n_customers")).join(_t(s, d, "supplier").where("s_acctbal > 5000").groupBy(F.col("s_nationkey").alias("k2")).agg(F.count(F.lit(1)).alias("n_suppliers")), F.col("k") == F.col("k2"), "full").select("k", "n_customers", "n_suppliers"))
_q("join_lateral", "SELECT c_custkey, o.o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 1) o")(lambda s, d: _t(s, d, "customer").lateralJoin(_t(s, d, "orders").where(F.col("o_custkey") == F.col("c_custkey").outer()).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(1)).select("c_custkey", "o_orderkey"))
_q("join_range", "SELECT a.event_id AS id, b.event_id AS near_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 2 HOUR")(lambda s, d: range_join(_t(s, d, "events").select("user_id", "ts", F.col("event_id").alias("id")), _t(s, d, "events").select("user_id", "ts", F.col("event_id").alias("near_id")), "user_id", "ts", 7200).select("id", "near_id"))
_q("join_interval", "SELECT event_id, o_orderkey FROM events JOIN orders ON user_id = o_custkey AND o_totalprice BETWEEN value * 100 AND value * 150")(lambda s, d: _t(s, d, "events").join(_t(s, d, "orders"), F.expr("user_id = o_custkey AND o_totalprice BETWEEN value * 100 AND value * 150")).select("event_id", "o_orderkey"))
_q("join_asof", "SELECT a.event_id, (SELECT max(b.ts) FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'login' AND b.ts <= a.ts) AS last_login FROM events a WHERE a.event_type = 'purchase'")(lambda s, d: as_of_join(_t(s, d, "events").where("event_type = 'purchase'").select("user_id", "ts", "event_id"), _t(s, d, "events").where("event_type = 'login'").select("user_id", "ts", F.col("ts").alias("last_login")), "user_id", "ts", "last_login").select("event_id", "last_login"))

# --- aggregates

_q("agg_degree", f"SELECT u, count(*) AS deg FROM ({G1}) GROUP BY u")(lambda s, d: bipartite(s, d, "G1").groupBy("u").agg(F.count(F.lit(1)).alias("deg")))
_q("agg_collect_sorted", f"SELECT v, array_to_string(list_sort(list(u)), ',') AS us FROM ({G1}) GROUP BY v")(lambda s, d: bipartite(s, d, "G1").groupBy("v").agg(F.array_join(F.sort_array(F.collect_list("u")).cast("array<string>"), ",").alias("us")))
_q("agg_distinct", "SELECT count(DISTINCT l_orderkey) AS n_left, count(DISTINCT l_partkey) AS n_right, count(*) AS n FROM lineitem")(lambda s, d: _t(s, d, "lineitem").agg(F.count_distinct("l_orderkey").alias("n_left"), F.count_distinct("l_partkey").alias("n_right"), F.count(F.lit(1)).alias("n")))
_q("agg_approx")(lambda s, d: _t(s, d, "lineitem").agg(F.approx_count_distinct("l_orderkey").alias("n_left"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("n_right"), F.percentile_approx("l_quantity", 0.5).alias("median")))
_CUBE = "SELECT c_mktsegment, c_nationkey, count(*) AS n FROM customer GROUP BY {}"
_q("agg_cube", _CUBE.format("CUBE (c_mktsegment, c_nationkey)"))(lambda s, d: _t(s, d, "customer").cube("c_mktsegment", "c_nationkey").agg(F.count(F.lit(1)).alias("n")))
_q("agg_rollup", _CUBE.format("ROLLUP (c_mktsegment, c_nationkey)"))(lambda s, d: _t(s, d, "customer").rollup("c_mktsegment", "c_nationkey").agg(F.count(F.lit(1)).alias("n")))


@_q("agg_gsets", _CUBE.format("GROUPING SETS ((c_mktsegment), (c_nationkey), ())"))
def _gsets(s: SparkSession, d: str) -> DataFrame:
    return s.sql("SELECT c_mktsegment, c_nationkey, count(*) AS n FROM {c} GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())", c=_t(s, d, "customer"))


_q("agg_pivot", "SELECT l_linestatus, count(*) FILTER (WHERE l_returnflag = 'A') AS a, count(*) FILTER (WHERE l_returnflag = 'N') AS n, count(*) FILTER (WHERE l_returnflag = 'R') AS r FROM lineitem GROUP BY 1")(lambda s, d: _t(s, d, "lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).count().select("l_linestatus", *[F.coalesce(k, F.lit(0)).alias(k.lower()) for k in "ANR"]))
_q("agg_having", f"SELECT v, count(*) AS deg, count(*) FILTER (WHERE u % 2 = 0) AS even FROM ({G1}) GROUP BY v HAVING count(*) >= 30")(lambda s, d: bipartite(s, d, "G1").groupBy("v").agg(F.count(F.lit(1)).alias("deg"), F.count_if(F.col("u") % 2 == 0).alias("even")).where("deg >= 30"))
_q("agg_stats", "SELECT l_returnflag, round(stddev(l_quantity), 6) AS sd, round(corr(l_quantity, l_extendedprice), 6) AS r, max(l_quantity) AS top FROM lineitem GROUP BY 1")(lambda s, d: _t(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.stddev("l_quantity"), 6).alias("sd"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"), F.max("l_quantity").alias("top")))

# --- windows, order, sets



def _by():
    return Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")


_q("win_rank", "SELECT o_orderkey, row_number() OVER w AS rn, ntile(4) OVER w AS q FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)")(lambda s, d: _t(s, d, "orders").select("o_orderkey", F.row_number().over(_by()).cast("bigint").alias("rn"), F.ntile(4).over(_by()).cast("bigint").alias("q")))
_q("win_lag", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")(lambda s, d: _t(s, d, "events").select("event_id", *[f("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias(n) for f, n in ((F.lag, "before"), (F.lead, "after"))]))
_q("win_rows", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS n FROM orders")(lambda s, d: _t(s, d, "orders").select("o_orderkey", F.count(F.lit(1)).over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-2, 0)).alias("n")))
_q("win_range", "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND CURRENT ROW) AS n FROM part")(lambda s, d: _t(s, d, "part").select("p_partkey", F.count(F.lit(1)).over(Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-5, 0)).alias("n")))
_q("win_cumhist", f"WITH g AS (SELECT u, count(*) AS deg FROM ({G1}) GROUP BY u), h AS (SELECT deg, count(*) AS n FROM g GROUP BY deg) SELECT deg, sum(n) OVER (ORDER BY deg DESC)::BIGINT AS at_least FROM h")(lambda s, d: bipartite(s, d, "G1").groupBy("u").agg(F.count(F.lit(1)).alias("deg")).groupBy("deg").agg(F.count(F.lit(1)).alias("n")).select("deg", F.sum("n").over(Window.orderBy(F.desc("deg"))).alias("at_least")))
_q("topk_global", f"SELECT v, count(*) AS deg FROM ({G1}) GROUP BY v ORDER BY deg DESC, v LIMIT 20")(lambda s, d: bipartite(s, d, "G1").groupBy("v").agg(F.count(F.lit(1)).alias("deg")).orderBy(F.desc("deg"), "v").limit(20))
_q("topk_group", "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) WHERE rn <= 3")(lambda s, d: _t(s, d, "orders").withColumn("rn", F.row_number().over(_by())).where("rn <= 3").select("o_custkey", "o_orderkey"))
_SETS = "SELECT o_custkey AS k FROM orders {} SELECT user_id FROM events"
_q("set_union", _SETS.format("UNION"))(lambda s, d: _t(s, d, "orders").select(F.col("o_custkey").alias("k")).union(_t(s, d, "events").select("user_id")).distinct())
_q("set_intersect", _SETS.format("INTERSECT"))(lambda s, d: _t(s, d, "orders").select(F.col("o_custkey").alias("k")).intersect(_t(s, d, "events").select("user_id")))
_q("set_except", _SETS.format("EXCEPT"))(lambda s, d: _t(s, d, "orders").select(F.col("o_custkey").alias("k")).subtract(_t(s, d, "events").select("user_id")))

# --- functions

_q("fn_string", "SELECT doc_id, md5(text) AS digest, length(text) AS n, lower(substr(text, 1, 12)) AS head, len(string_split(text, chr(10))) AS lines FROM documents")(lambda s, d: _t(s, d, "documents").select("doc_id", F.md5(F.col("text").cast("binary")).alias("digest"), F.length("text").cast("bigint").alias("n"), F.lower(F.substring("text", 1, 12)).alias("head"), F.size(F.split("text", "\n", -1)).cast("bigint").alias("lines")))
_q("fn_date", "SELECT o_orderkey, date_diff('day', TIMESTAMP '1995-01-01', o_orderdate) // 14 AS step, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month FROM orders")(lambda s, d: _t(s, d, "orders").select("o_orderkey", F.floor(F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")) / 14).alias("step"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("month")))
_q("fn_math", "SELECT p_partkey, greatest(p_size, 10) AS big, least(p_size, 10) AS small, (p_size * (p_size - 1) // 2)::BIGINT AS pairs FROM part")(lambda s, d: _t(s, d, "part").select("p_partkey", F.greatest("p_size", F.lit(10)).alias("big"), F.least("p_size", F.lit(10)).alias("small"), (F.col("p_size") * (F.col("p_size") - 1) / 2).cast("bigint").alias("pairs")))
_q("fn_array", "SELECT vec_id, len(embedding) AS width, len([x for x in embedding if x > 0]) AS positive FROM embeddings")(lambda s, d: _t(s, d, "embeddings").select("vec_id", F.size("embedding").cast("bigint").alias("width"), F.size(F.filter("embedding", lambda x: x > 0)).cast("bigint").alias("positive")))
_q("fn_map", "SELECT p_partkey, p_brand AS b, p_size AS z FROM part")(lambda s, d: _t(s, d, "part").withColumn("m", F.create_map(F.lit("b"), F.col("p_brand"), F.lit("z"), F.col("p_size").cast("string"))).select("p_partkey", F.element_at("m", "b").alias("b"), F.element_at("m", "z").cast("int").alias("z")))
_q("fn_json", "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events")(lambda s, d: _t(s, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k")))
_q("fn_null", "SELECT doc_id, coalesce(toxic, -1) AS toxic, nullif(lang, 'en') AS other FROM documents LEFT JOIN labels USING (doc_id)")(lambda s, d: _t(s, d, "documents").join(_t(s, d, "labels"), "doc_id", "left").select("doc_id", F.coalesce("toxic", F.lit(-1)).alias("toxic"), F.nullif("lang", F.lit("en")).alias("other")))
_q("fn_cosine", "SELECT a.vec_id AS a, b.vec_id AS b, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 4) AS cosine FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id <> b.vec_id AND a.vec_id % 50 = 0")(lambda s, d: _cosines(s, d))


def _cosines(s: SparkSession, d: str) -> DataFrame:
    """A stated query set, the vectors whose id 50 divides, against all vectors of their label."""
    v = _t(s, d, "embeddings").select("vec_id", "label", F.transform("embedding", lambda x: x.cast("double")).alias("x"))
    dot = lambda p, q: F.aggregate(F.zip_with(p, q, lambda m, n: m * n), F.lit(0.0), lambda t, m: t + m)
    a, b = v.where("vec_id % 50 = 0").alias("a"), v.alias("b")
    pairs = a.join(b, F.expr("a.label = b.label AND a.vec_id <> b.vec_id"))
    return pairs.select(F.col("a.vec_id").alias("a"), F.col("b.vec_id").alias("b"), F.round(dot("a.x", "b.x") / F.sqrt(dot("a.x", "a.x") * dot("b.x", "b.x")), 4).alias("cosine"))


_q("udf_binomial", "SELECT p_partkey, (p_size * (p_size - 1) // 2)::BIGINT AS pairs FROM part")(lambda s, d: _t(s, d, "part").select("p_partkey", udfs.binomial("p_size", F.lit(2)).alias("pairs")))
_q("udf_edge_key", f"SELECT u || '-' || v AS k FROM ({G1})")(lambda s, d: bipartite(s, d, "G1").select(udfs.edge_key("u", "v").alias("k")))
_KTH = f"SELECT u, v FROM (SELECT u, v, row_number() OVER (PARTITION BY u ORDER BY v DESC) AS rn FROM ({G1})) WHERE rn = 2"
_q("udaf_kth_largest", _KTH)(lambda s, d: bipartite(s, d, "G1").groupBy("u").agg(udfs.kth_largest("v", F.lit(2).cast("bigint")).alias("v")).where("v IS NOT NULL"))
_q("kth_largest_native", _KTH)(lambda s, d: udfs.kth_largest_native(bipartite(s, d, "G1"), ["u"], "v", 2))


# --- engine-specific surroundings


def _component_sql(edges: str, rounds: int) -> str:
    """Least labels after ``rounds`` steps: components of graphs with no longer shortest path, like these random ones."""
    parts = [f"e AS ({edges})", "n AS (SELECT u * 2 AS x, v * 2 + 1 AS y FROM e UNION ALL SELECT v * 2 + 1, u * 2 FROM e)", "l0 AS (SELECT DISTINCT x, x AS c FROM n)"]
    for k in range(rounds):
        parts.append(f"l{k + 1} AS MATERIALIZED (SELECT l.x, least(l.c, m.c) AS c FROM l{k} l JOIN (SELECT n.x, min(o.c) AS c FROM n JOIN l{k} o ON n.y = o.x GROUP BY n.x) m ON l.x = m.x)")
    return f"WITH {', '.join(parts)} SELECT x AS node, c AS component FROM l{rounds}"


@_q("core_components", _component_sql(oracles.core_edges(G1, 3, 3), 14))
def _components(s: SparkSession, d: str) -> DataFrame:
    """Components of the (3, 3)-core of G1, sides told apart by parity."""
    edges = bipartite(s, d, "G1")
    core = basic.induced(edges, frames.bicore(edges, 3, 3))
    return connected_components(core.select((F.col("u") * 2).alias("u"), (F.col("v") * 2 + 1).alias("v")))


@_q("core_hierarchy")
def _hierarchy(s: SparkSession, d: str) -> DataFrame:
    """Each non-empty core of small parameters with its size and the cores one step below."""
    from densecore.index.compact import CompactIndex

    index = CompactIndex.build(bipartite(s, d, "G1"))
    out = None
    for a in range(1, 5):
        for b in range(1, 5):
            row = index.core(a, b).agg(F.lit(a).alias("a"), F.lit(b).alias("b"), F.count(F.lit(1)).alias("n"), F.array(*[F.array(F.lit(x), F.lit(y)) for x, y in ((a - 1, b), (a, b - 1)) if min(x, y) >= 1]).cast("array<array<int>>").alias("below"))
            out = row if out is None else out.union(row)
    return out.where("n > 0")


@_q("sql_membership", oracles.core_nodes(G1, 3, 5))
def _sql(s: SparkSession, d: str) -> DataFrame:
    from densecore.index.compact import CompactIndex
    from densecore.sql import surface

    surface.register(CompactIndex.build(bipartite(s, d, "G1")))
    surface.register_functions(s)
    return surface.membership(s, 3, 5)


@_q("udtf_layers", oracles.layers(G1, (2, 2), "K"))
def _udtf(s: SparkSession, d: str) -> DataFrame:
    from densecore.sql import surface

    surface.register_functions(s)
    bipartite(s, d, "G1").createOrReplaceTempView("udtf_edges")
    return s.sql("SELECT side, id, coalesce(layer, -1) AS layer FROM bicore_layers(TABLE(udtf_edges) WITH SINGLE PARTITION, 2, 2, 'K')")


_q("stream_tumbling", "SELECT time_bucket(INTERVAL 6 HOUR, ts) AS from_ts, event_type, count(*) AS n FROM events GROUP BY 1, 2")(lambda s, d: streams.windowed_activity(_t(s, d, "events"), "6 hours"))
_q("stream_sliding", "SELECT time_bucket(INTERVAL 6 HOUR, ts) - k * INTERVAL 6 HOUR AS from_ts, event_type, count(*) AS n FROM events, range(2) r(k) GROUP BY 1, 2")(lambda s, d: streams.windowed_activity(_t(s, d, "events"), "12 hours", "6 hours"))
_q("stream_session", "WITH g AS (SELECT *, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 8 HOUR THEN 1 WHEN lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), k AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS no FROM g) SELECT user_id, min(ts) AS from_ts, max(ts) + INTERVAL 8 HOUR AS to_ts, count(*) AS n FROM k GROUP BY user_id, no")(lambda s, d: streams.sessions(_t(s, d, "events"), "8 hours"))


@_q("stream_pairs", "SELECT user_id AS u, a.event_id AS v, a.ts AS t_plus FROM events a WHERE EXISTS (SELECT 1 FROM events b WHERE b.event_id = a.event_id AND b.ts = a.ts) AND event_type = 'login'")
def _pairs(s: SparkSession, d: str) -> DataFrame:
    """The interval join of the streams as a table: every login is taken back one hour later."""
    logins = _t(s, d, "events").where("event_type = 'login'").select(F.col("user_id").alias("u"), F.col("event_id").alias("v"), F.lit("+").alias("op"), F.col("ts").alias("t"))
    back = logins.select("u", "v", F.lit("-").alias("op"), F.expr("t + INTERVAL 1 HOUR").alias("t"))
    return streams.paired_updates(logins.union(back)).select("u", "v", "t_plus")


@_q("sliding_window_graph", "SELECT DISTINCT user_id AS u, json_extract_string(props, '$.k')::BIGINT AS v FROM events WHERE ts > TIMESTAMP '2024-01-20' - INTERVAL 7 DAY AND ts <= TIMESTAMP '2024-01-20' AND json_extract_string(props, '$.k') IS NOT NULL")
def _sliding(s: SparkSession, d: str) -> DataFrame:
    """The graph of the last seven days at one moment, from arrivals and expiries."""
    dated = _t(s, d, "events").select(F.col("user_id").alias("u"), F.get_json_object("props", "$.k").cast("bigint").alias("v"), F.col("ts").alias("t")).where("v IS NOT NULL")
    moves = streams.sliding_updates(dated, 7).where("t <= TIMESTAMP '2024-01-20'")
    return moves.groupBy("u", "v").agg(F.sum(F.when(F.col("op") == "+", 1).otherwise(-1)).alias("n")).where("n > 0").select("u", "v")


_q("all_nodes", f"SELECT DISTINCT 0::TINYINT AS side, u AS id FROM ({G1}) UNION ALL SELECT DISTINCT 1::TINYINT, v FROM ({G1})")(lambda s, d: frames.all_nodes(bipartite(s, d, "G1")))
