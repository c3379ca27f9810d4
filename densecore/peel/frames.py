"""Distributed peeling: literal rounds, and relaxation of whole lanes, as DataFrame loops.

One round is one staged table. State is keyed by lane, so any number of lanes shares a loop and the number
of rounds is the largest of the lanes, not their sum. Hubs never gather their neighbours: messages are
counted by value first, so a node receives one row per distinct value.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from densecore.graph.basic import LEFT, adjacency
from densecore.storage import release, stage

NEVER = ((1 << 31) - 1) << 32
_KEY = ["dir", "fixed", "side", "id"]


def _need(a: int, b: int) -> Column:
    return F.when(F.col("side") == LEFT, a).otherwise(b)


def remove_batches(edges: DataFrame, nodes: DataFrame, a: int, b: int) -> DataFrame:
    """``nodes`` (side, id) with ``layer``: the round in which the node falls below (a, b), null if it stays.

    Only the neighbours of those that left are touched in a round: their counts are subtracted from the state.
    """
    inside = adjacency(edges).join(nodes, ["side", "id"], "left_semi")
    other = nodes.select((1 - F.col("side")).cast("tinyint").alias("side"), F.col("id").alias("nbr"))
    around = stage(inside.join(other, ["side", "nbr"], "left_semi").select("side", "id", "nbr"), "around")
    degree = around.groupBy("side", "id").agg(F.count(F.lit(1)).alias("deg"))
    state = nodes.select(F.col("side").cast("tinyint").alias("side"), "id").distinct().join(degree, ["side", "id"], "left")
    state = stage(state.select("side", "id", F.coalesce("deg", F.lit(0)).alias("deg"), F.lit(None).cast("int").alias("layer")), "peel")
    round_ = 0
    while True:
        round_ += 1
        failing = F.col("layer").isNull() & (F.col("deg") < _need(a, b))
        gone = state.where(failing).select("side", "id")
        lost = gone.join(around, ["side", "id"]).groupBy((1 - F.col("side")).cast("tinyint").alias("side"), F.col("nbr").alias("id")).agg(F.count(F.lit(1)).alias("lost"))
        marked = state.withColumn("layer", F.when(failing, round_).otherwise(F.col("layer")))
        after = stage(marked.join(lost, ["side", "id"], "left").select("side", "id", (F.col("deg") - F.coalesce("lost", F.lit(0))).alias("deg"), "layer"), "peel")
        left = after.where(F.col("layer") == round_).isEmpty()
        release(state)
        state = after
        if left:
            release(around)
            return state.select("side", "id", "layer")


def all_nodes(edges: DataFrame) -> DataFrame:
    return adjacency(edges).select("side", "id").distinct()


def bicore(edges: DataFrame, a: int, b: int, nodes: DataFrame | None = None) -> DataFrame:
    """Nodes (side, id) of the (a, b)-core. Thresholds of 0 keep the isolated nodes that ``nodes`` lists."""
    return remove_batches(edges, all_nodes(edges) if nodes is None else nodes, a, b).where("layer IS NULL").select("side", "id")


def target(point: tuple[int, int], direction: str) -> tuple[int, int]:
    a, b = point
    return a + (direction in "AK"), b + (direction in "BK")


def layers(edges: DataFrame, point: tuple[int, int], direction: str) -> DataFrame:
    """Onion layers of one stage: side, id, layer (null: the node stays) of the core at ``point``."""
    inside = stage(bicore(edges, *point), "core")
    return remove_batches(edges, inside, *target(point, direction))


def evaluated(state: DataFrame, around: DataFrame, asked: DataFrame) -> DataFrame:
    """``asked`` nodes (lane key, start) with ``new``: what their neighbours' values give them.

    ``state`` has the lane key and ``value`` (reach << 32 | layer); absent nodes count as 0.
    """
    wanted = asked.join(around, ["side", "id"]).withColumn("_other", (1 - F.col("side")).cast("tinyint"))
    of_nbr = state.where("value > 0").select("dir", "fixed", F.col("side").alias("_other"), F.col("id").alias("nbr"), "value")
    heard = wanted.join(of_nbr, ["dir", "fixed", "_other", "nbr"])
    counted = heard.groupBy(*_KEY, "start", "value").agg(F.count(F.lit(1)).alias("n"))
    gathered = counted.groupBy(*_KEY, "start").agg(F.sort_array(F.collect_list(F.struct("value", "n")), asc=False).alias("_v"))
    up = (F.col("dir") == "K") | ((F.col("dir") == "A") == (F.col("side") == LEFT))
    zero = F.lit(0).cast("bigint")
    h = F.aggregate("_v", F.struct(zero.alias("c"), zero.alias("h")), lambda s, e: F.struct((s["c"] + e["n"]).alias("c"), F.greatest(s["h"], F.least(F.shiftright(e["value"], 32), s["c"] + e["n"])).alias("h")))["h"]
    with_h = gathered.withColumn("_up", up).withColumn("_h", F.when(up, h).otherwise(zero)).withColumn("_rank", F.when(up, F.col("_h") + 1).otherwise(F.col("fixed").cast("bigint")))
    # the value at the rank, 0 if there are fewer neighbours
    ranked = F.aggregate("_v", F.struct(zero.alias("c"), zero.alias("x")), lambda s, e: F.struct((s["c"] + e["n"]).alias("c"), F.when((s["c"] < F.col("_rank")) & (s["c"] + e["n"] >= F.col("_rank")), e["value"]).otherwise(s["x"]).alias("x")))["x"]
    low = F.col("_x").bitwiseAND((1 << 32) - 1)
    flat = F.when(F.col("_x") >= NEVER, F.lit(NEVER)).when(F.col("_x") > 0, F.col("_x") + 1).otherwise(zero)
    raised = F.when(F.col("_h") < F.col("start"), zero).otherwise(F.shiftleft(F.col("_h"), 32) + F.when(F.shiftright("_x", 32) == F.col("_h"), low + 1).otherwise(1))
    new = with_h.withColumn("_x", ranked).select(*_KEY, F.when(F.col("_up"), raised).otherwise(flat).alias("new"))
    return asked.select(*_KEY).distinct().join(new, _KEY, "left").select(*_KEY, F.coalesce("new", zero).alias("new"))


def neighbours(nodes: DataFrame, around: DataFrame) -> DataFrame:
    """Lane key of all neighbours of ``nodes`` (lane key)."""
    return nodes.join(around, ["side", "id"]).select("dir", "fixed", (1 - F.col("side")).cast("tinyint").alias("side"), F.col("nbr").alias("id")).distinct()


def relaxed(state: DataFrame, around: DataFrame, frontier: DataFrame | None = None) -> tuple[DataFrame, int]:
    """Lower ``state`` (lane key, start, value) from an upper bound to the solution; also the number of rounds."""
    now = stage(state.select(*_KEY, "start", "value"), "lanes")
    ask = now.select(*_KEY) if frontier is None else frontier.select(*_KEY)
    rounds = 0
    while True:
        rounds += 1
        asked = now.where("value > 0").join(ask, _KEY, "left_semi").select(*_KEY, "start")
        fresh = evaluated(now, around, asked)
        lower = now.join(fresh, _KEY).where("new < value").select(*_KEY, "new")
        changed = stage(lower, "fallen")
        if changed.isEmpty():
            return now, rounds
        after = stage(now.join(changed, _KEY, "left").select(*_KEY, "start", F.coalesce("new", "value").alias("value")), "lanes")
        release(now)
        now, ask = after, neighbours(changed, around)


def closed(state: DataFrame, around: DataFrame, seeds: DataFrame) -> tuple[DataFrame, int]:
    """Lane keys of nodes that could rise after insertion; ``state`` has every node of the new domains, 0 for entrants.

    A seed or a neighbour of a candidate joins when it would rise if no candidate ever left. Entrants are candidates.
    """
    chosen = stage(state.where("value = 0").select(*_KEY), "candidates")
    tests = seeds.select(*_KEY).union(neighbours(chosen, around)).distinct()
    waves = 0
    while True:
        waves += 1
        hope = state.join(chosen.withColumn("_c", F.lit(True)), _KEY, "left").select(*_KEY, "start", F.col("value").alias("old"), F.when(F.col("_c"), F.lit(NEVER)).otherwise(F.col("value")).alias("value"))
        asked = hope.join(tests, _KEY, "left_semi").where(F.col("value") < NEVER).select(*_KEY, "start")
        joins = stage(evaluated(hope, around, asked).join(hope, _KEY).where("new > old").select(*_KEY), "joined")
        if joins.isEmpty():
            return chosen, waves
        more = stage(chosen.union(joins).distinct(), "candidates")
        release(chosen)
        chosen, tests = more, neighbours(joins, around)


def start_lanes(nodes: DataFrame, lanes: list[tuple[str, int, int]]) -> DataFrame:
    """State of ``lanes`` (direction, fixed, start) with every one of ``nodes`` at the upper bound "never leaves"."""
    listed = nodes.sparkSession.createDataFrame(lanes, "dir string, fixed int, start int")
    return nodes.select(F.col("side").cast("tinyint").alias("side"), "id").crossJoin(F.broadcast(listed)).select(*_KEY, "start", F.lit(NEVER).alias("value"))
