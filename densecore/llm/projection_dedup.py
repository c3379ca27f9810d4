"""Operator 2: embedding near-dedup by sorted projection passes.

Vectors that are equal are one representative. In each pass a representative gets the concatenated signs
of fresh random projections; representatives are ordered lexicographically by them, and each is compared
with at least the next WINDOW ones in that order, by cosine in double precision. Close vectors differ in few
signs, so they are near each other in some pass. Pairs verified in any pass are united. The passes grow with
the number of representatives, so that a pair at the threshold is met as often in a large table as in a small one.

The passes only unite; links are counted afterwards, exactly and without being listed, between all members of
a component. Members are dealt into blocks and every two blocks of a component are compared, unless the
triangle inequality of angles on their centres and radii settles all of their pairs at once.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from densecore.llm.tables import read
from densecore.operators.components import connected_components
from densecore.plans.ordering import part_offsets, sorted_stage
from densecore.storage import release, stage

THRESHOLD = 0.9
#: The least number of passes.
PASSES = 12
WINDOW = 128
#: Share of the pairs at the threshold that the passes are to meet, if the others lie evenly.
RECALL = 0.99
_BITS = 62
_SLACK = 1e-6  # on angles that stand in for a comparison; arc cosines of nearly parallel vectors are coarse
_BLOCK, _LARGEST_BLOCK, _BLOCKS = 256, 8_192, 8  # a component has about _BLOCKS blocks, or as many as the sizes ask for
_STRIP = 1_024  # rows of a block multiplied at once


def _signs(passes: int, seed: int):
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        planes: dict[tuple[int, int], np.ndarray] = {}
        weights = (1 << np.arange(_BITS - 1, -1, -1)).astype(np.int64)
        for batch in batches:
            for width, own in batch.groupby(batch["vector"].map(len)):
                vectors = np.stack(own["vector"].to_numpy())
                for p in range(passes):
                    if (width, p) not in planes:
                        planes[width, p] = np.random.default_rng((seed, p, width)).normal(size=(width, _BITS))
                    key = ((vectors @ planes[width, p]) > 0) @ weights
                    yield pd.DataFrame({"pass": p, "width": width, "key": key, "node": own["node"], "vector": own["vector"]})

    return run


def passes_for(rows: int, threshold: float, window: int, least: int = PASSES) -> int:
    """Passes after which a pair at ``threshold`` has been within ``window`` with probability RECALL.

    A pass that brings it there lets it agree in about log2(rows / window) leading signs.
    """
    agree = 1 - math.acos(max(-1.0, min(1.0, threshold))) / math.pi
    met = agree ** max(0.0, math.log2(max(1, rows) / window))
    return least if met >= 1 else max(least, math.ceil(math.log(1 - RECALL) / math.log1p(-met)))


def _compare(threshold: float):
    def run(keys: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("at", kind="stable")
        vectors, node = np.stack(rows["vector"].to_numpy()), rows["node"].to_numpy()
        home = int((~rows["guest"]).sum())
        close = vectors[:home] @ vectors.T >= threshold
        # the least place that links reach, instead of every pair
        label, seen = np.arange(len(node)), None
        while seen is None or (label != seen).any():
            seen = label.copy()
            label[:home] = np.minimum(label[:home], np.where(close, label, len(node)).min(axis=1, initial=len(node)))
            label = np.minimum(label, np.where(close, label[:home, None], len(node)).min(axis=0, initial=len(node)))
        moved = label != np.arange(len(node))
        return pd.DataFrame({"u": node[moved], "v": node[label[moved]]})

    return run


def found_links(nodes: DataFrame, threshold: float = THRESHOLD, passes: int = PASSES, window: int = WINDOW, seed: int = 3) -> DataFrame:
    """Distinct ``u, v`` that unite what verified pairs unite, of ``nodes`` (``node`` BIGINT, ``vector`` of unit length, any widths)."""
    keyed = nodes.mapInPandas(_signs(passes, seed), "pass int, width int, key bigint, node bigint, vector array<double>")
    placed = sorted_stage(keyed, [F.col("pass"), F.col("width"), F.col("key"), F.col("node")], "projection")
    numbered = placed.join(F.broadcast(part_offsets(placed).drop("_rows")), "_part").withColumn("at", F.col("_before") + F.col("_place"))
    # every row is at home in its block, and the guest of the block before, which looks as far as WINDOW ahead
    block = F.floor(F.col("at") / window).cast("bigint")
    seats = numbered.select("pass", "width", "node", "vector", "at", F.explode(F.array(F.struct(block.alias("block"), F.lit(False).alias("guest")), F.struct((block - 1).alias("block"), F.lit(True).alias("guest")))).alias("seat"))
    seats = seats.select("pass", "width", "node", "vector", "at", "seat.block", "seat.guest")
    links = stage(seats.groupBy("pass", "width", "block").applyInPandas(_compare(threshold), "u bigint, v bigint").distinct(), "vector-links")
    release(placed)
    return links


def _ball(keys: tuple, rows: pd.DataFrame) -> pd.DataFrame:
    """Centre of a block, its radius as an angle, and the number of ids in it."""
    vectors = np.stack(rows["vector"].to_numpy())
    centre = vectors.sum(axis=0)
    size = np.sqrt(centre @ centre)
    centre = centre / size if size > 0 else vectors[0]
    radius = float(np.arccos(np.clip((vectors @ centre).min(), -1, 1)))
    return pd.DataFrame({"component": [keys[0]], "block": [keys[1]], "centre": [centre], "radius": [radius], "total": [int(rows["n"].sum())]})


def _count(threshold: float):
    """Links of members with members: within the components of a bucket, or between two blocks of one component."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        out = []
        for _, own in rows.groupby("component", sort=False):
            first, second = own[~own["guest"]], own[own["guest"]]
            within = second.empty
            if within:
                second = first
            left, right = np.stack(first["vector"].to_numpy()), np.stack(second["vector"].to_numpy())
            n, m = first["n"].to_numpy(), second["n"].to_numpy()
            ahead, back = np.zeros(len(n), np.int64), np.zeros(len(m), np.int64)
            for k in range(0, len(n), _STRIP):
                close = left[k : k + _STRIP] @ right.T >= threshold
                if within:
                    here = np.arange(k, k + len(close))
                    close[here - k, here] = True
                ahead[k : k + _STRIP] = np.where(close, m, 0).sum(axis=1)
                if not within:
                    back += np.where(close, n[k : k + _STRIP, None], 0).sum(axis=0)
            out.append(pd.DataFrame({"node": first["node"], "links": ahead}))
            if not within:
                out.append(pd.DataFrame({"node": second["node"], "links": back}))
        return pd.concat(out) if out else pd.DataFrame({"node": [], "links": []})

    return run


def counted_links(members: DataFrame, threshold: float = THRESHOLD, seed: int = 3) -> DataFrame:
    """``node``, ``links``: the ids of all members of its component within the threshold, its own ids included.

    ``members``: component, node, vector, n (ids of the node); a component has one width.
    """
    # by signs, so that blocks are narrow where a component has dense parts
    keyed = members.join(members.select("node", "vector").mapInPandas(_signs(1, seed), "pass int, width int, key bigint, node bigint, vector array<double>").select("node", "key"), "node")
    placed = sorted_stage(keyed, [F.col("component"), F.col("key"), F.col("node")], "vector-order")
    at = F.col("_before") + F.col("_place")
    numbered = placed.join(F.broadcast(part_offsets(placed).drop("_rows")), "_part").withColumn("at", at)
    extent = numbered.groupBy("component").agg(F.min("at").alias("from"), F.count(F.lit(1)).alias("size"))
    wide = F.least(F.lit(_LARGEST_BLOCK), F.greatest(F.lit(_BLOCK), F.ceil(F.col("size") / _BLOCKS))).cast("bigint")
    extent = extent.select("component", "from", wide.alias("wide"), F.ceil(F.col("size") / wide).cast("bigint").alias("blocks"))
    seated = stage(numbered.join(extent, "component").select("component", "node", "vector", "n", "from", "blocks", F.expr("(at - `from`) div wide").alias("block")), "vector-blocks")
    fields, result = ["component", "node", "vector", "n"], "node bigint, links bigint"

    small = seated.where("blocks = 1").select(*fields, F.lit(False).alias("guest"), F.expr(f"`from` div {_BLOCK}").alias("bucket"))
    alone = small.groupBy("bucket").applyInPandas(_count(threshold), result)

    large = seated.where("blocks > 1")
    balls = stage(large.groupBy("component", "block").applyInPandas(_ball, "component bigint, block bigint, centre array<double>, radius double, total bigint"), "vector-balls")
    dot = F.aggregate(F.zip_with("a.centre", "b.centre", lambda x, y: x * y), F.lit(0.0), lambda t, v: t + v)
    apart = F.when(F.col("a.block") == F.col("b.block"), F.lit(0.0)).otherwise(F.acos(F.least(F.lit(1.0), F.greatest(F.lit(-1.0), dot))))
    reach, limit = F.col("a.radius") + F.col("b.radius"), math.acos(max(-1.0, min(1.0, threshold)))
    verdict = F.when(apart + reach <= limit - _SLACK, "all").when((apart - reach > limit + _SLACK) & (F.col("a.block") != F.col("b.block")), "none").otherwise("some")
    pairs = balls.alias("a").join(balls.alias("b"), F.expr("a.component = b.component"))
    pairs = stage(pairs.select(F.col("a.component").alias("component"), F.col("a.block").alias("block"), F.col("b.block").alias("other"), F.col("b.total").alias("total"), verdict.alias("verdict")).where("verdict <> 'none'"), "vector-verdicts")
    whole = pairs.where("verdict = 'all'").groupBy("component", "block").agg(F.sum("total").alias("links"))
    settled = large.join(whole, ["component", "block"]).select("node", "links")
    seats = large.join(pairs.where("verdict = 'some'").select("component", "block", "other"), ["component", "block"])
    seats = seats.select(*fields, (F.col("block") > F.col("other")).alias("guest"), F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"))
    compared = seats.groupBy("component", "low", "high").applyInPandas(_count(threshold), result)
    return alone.union(settled).union(compared).groupBy("node").agg(F.sum("links").alias("links"))


def _unit_vectors(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """Vectors at unit length in double precision; null for those that can't be compared."""
    for batch in batches:
        out = []
        for given in batch["vector"]:
            unit = None
            if given is not None and len(given):
                v = np.array([np.nan if x is None else x for x in given], np.float64)
                most = np.abs(v).max()
                if np.isfinite(v).all() and most > 0:
                    v = v / most  # squares neither overflow nor vanish
                    unit = v / np.sqrt(v @ v)
            out.append(unit)
        yield pd.DataFrame({"id": batch["id"].astype("Int64"), "vector": pd.Series(out, dtype=object)})


def near_dedup(vectors: DataFrame, id_column: str = "vec_id", column: str = "embedding", threshold: float = THRESHOLD, passes: int = PASSES, window: int = WINDOW) -> DataFrame:
    """One row per row of ``vectors``: ``id_column``, n_links, component_id, kept.

    Null, empty or zero vectors, and those with a null or non-finite component, link with nothing; so do vectors of
    different widths, and rows without an id. Rows that share an id are one node. Equal vectors link with each other.
    An empty table gives no rows.
    """
    given = vectors.select(F.col(id_column).cast("bigint").alias("id"), F.col(column).alias("vector"))
    rows = stage(given.mapInPandas(_unit_vectors, "id bigint, vector array<double>"), "unit-vectors")
    classes = stage(rows.where("id IS NOT NULL AND vector IS NOT NULL").groupBy("vector").agg(F.min("id").alias("node"), F.count_distinct("id").alias("n")), "vector-classes")
    passes = passes_for(classes.count(), threshold, window, passes)
    links = found_links(classes.select("node", "vector"), threshold, passes, window)
    part = stage(connected_components(links), "vector-components")
    member = stage(part.join(classes, "node").select("component", "node", "vector", "n"), "vector-members")
    # a node's own ids are in its count
    of_node = stage(part.join(counted_links(member, threshold), "node").select("node", "component", (F.col("links") - 1).alias("links")), "vector-counts")
    node_of = rows.join(classes.select("vector", "node", "n"), "vector", "left").select("id", "node", "n")
    every = node_of.join(of_node, "node", "left")
    every = every.groupBy("id").agg(F.sum(F.coalesce("links", F.col("n") - 1, F.lit(0))).alias("n_links"), F.min(F.coalesce("component", "node", "id")).alias("component_id"), F.count(F.lit(1)).alias("_rows"))
    every = every.withColumn("_row", F.explode(F.sequence(F.lit(1).cast("bigint"), "_rows")))
    return every.select(F.col("id").alias(id_column), F.col("n_links").cast("bigint"), "component_id", (F.coalesce(F.col("id") == F.col("component_id"), F.lit(False))).alias("kept"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup(read(spark, sf_dir, "embeddings"))


ORACLE = r"""
WITH RECURSIVE e AS (
  SELECT vec_id, embedding::DOUBLE[] AS v FROM embeddings
), p AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM e a JOIN e b ON a.vec_id <> b.vec_id AND list_cosine_similarity(a.v, b.v) >= 0.9
), r AS (
  SELECT vec_id AS x, vec_id AS y FROM e UNION SELECT r.x, p.b FROM r JOIN p ON r.y = p.a
), c AS (SELECT x, min(y) AS component_id FROM r GROUP BY x)
SELECT e.vec_id, (SELECT count(*) FROM p WHERE p.a = e.vec_id) AS n_links, c.component_id, e.vec_id = c.component_id AS kept
FROM e JOIN c ON e.vec_id = c.x
"""
