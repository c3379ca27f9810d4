"""Operator 9: mixing sources to target weights by systematic sampling.

Every document of a source expects target / size copies. Within a source the documents are ordered by
size, expected copies are summed up, one offset below 1 is added, and a document is emitted once for each
whole number that its stretch of the sum crosses. As neighbours in that order are nearly equal in size,
the words taken miss the target by about one document at most.

The prefix sums take two passes: local numbers inside range partitions, then one offset for each
partition and source. A hot source is spread over many partitions.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from densecore.llm.tables import read, word_count
from densecore.plans.ordering import sorted_stage

WEIGHTS = (5, 2, 1)
#: No document is emitted more often than this, and no target is above this many times its source's size.
MOST = 3
_OFFSET_BITS = 20


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """``source``, ``source_size``, ``target`` for a table of one row per source.

    Sources in code-point order, null last, weigh ``weights`` in turn and share the total size. A target above
    ``most`` times its source's size stops there and the rest is shared again by weight until none is above: the
    sources fill up in the order of size over weight, so the full ones are a prefix of that order. One row per
    source, no text: the two windows run over the list of sources only.
    """
    turn = F.row_number().over(Window.orderBy(F.col("source").isNull(), "source")) - 1
    weight = F.element_at(F.array(*[F.lit(w) for w in weights]), (turn % len(weights)).cast("int") + 1).cast("bigint")
    weighed = sizes.withColumn("weight", weight)
    # size / weight as an exact integer order: every weight divides the product of all
    scale = 1
    for w in weights:
        scale *= w
    in_turn = Window.orderBy(F.col("source_size") * scale / F.col("weight"), F.col("source").isNull(), "source")
    before, everything = in_turn.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy()
    ranked = (
        weighed.withColumn("rest", F.sum("source_size").over(everything) - most * F.coalesce(F.sum("source_size").over(before), F.lit(0)))
        .withColumn("rest_weight", F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0)))
        .withColumn("full", most * F.col("source_size") * F.col("rest_weight") <= F.col("weight") * F.col("rest"))
        .withColumn("full", F.min("full").over(in_turn.rowsBetween(Window.unboundedPreceding, 0)))
    )
    # the first source that isn't full fixes the share of all later ones
    share = ranked.where("not full").agg(F.min_by("rest", F.struct(-F.col("rest_weight"), "weight")).alias("open_rest"), F.max("rest_weight").alias("open_weight"))
    target = F.when(F.col("full"), (most * F.col("source_size")).cast("double")).otherwise(F.col("weight") * F.col("open_rest") / F.col("open_weight"))
    return ranked.crossJoin(F.broadcast(share)).select("source", "source_size", target.alias("target"))


def source_offset(source: Column, seed: int) -> Column:
    """In [0, 1), fixed by seed and source, with few bits so that sums with whole rates stay exact."""
    drawn = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}/"), F.coalesce(source, F.lit("")))), 1, _OFFSET_BITS // 4), 16, 10)
    return drawn.cast("double") / (1 << _OFFSET_BITS)


def systematic_copies(docs: DataFrame, seed: int = 7, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """``docs`` (with ``doc_id``, ``source``, BIGINT ``size``) plus source_size, target, copies, taken.

    Sources without a word have target 0 and are not taken. Ties in size are ordered by doc_id, nulls first; rows that
    agree in all three are interchangeable. An empty table gives no rows. Columns named like the four are replaced.
    """
    docs = docs.drop("source_size", "target", "copies", "taken")
    placed = sorted_stage(docs, [F.col("source").asc_nulls_last(), F.col("size"), F.col("doc_id").asc_nulls_first()], "mixing")
    parts = placed.groupBy("source", "_part").agg(F.count(F.lit(1)).alias("n"), F.min("_place").alias("first"), F.sum("size").alias("words"))
    earlier = Window.partitionBy("source").orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    parts = parts.withColumn("before", F.coalesce(F.sum("n").over(earlier), F.lit(0)) - F.col("first"))
    sizes = parts.groupBy("source").agg(F.sum("words").alias("source_size"))
    shift = parts.select(F.col("source").alias("_s"), F.col("_part").alias("_p"), "before")
    targets = source_targets(sizes, weights, most).withColumnRenamed("source", "_t")
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
    number = (F.col("before") + F.col("_place")).cast("double")
    offset = source_offset(F.col("source"), seed)
    crossed = F.floor((number + 1) * rate + offset) - F.floor(number * rate + offset)
    joined = placed.join(shift, F.col("source").eqNullSafe(F.col("_s")) & (F.col("_part") == F.col("_p"))).drop("_s", "_p")
    joined = joined.join(targets, F.col("source").eqNullSafe(F.col("_t"))).drop("_t")
    return joined.withColumn("copies", crossed.cast("bigint")).withColumn("taken", F.col("copies") * F.col("size")).drop("before", "_part", "_place")


def mix(docs: DataFrame, seed: int = 7, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """The mixture itself: the columns of ``docs``, each row as often as it is taken."""
    sized = docs.withColumn("size", word_count("text"))
    copies = systematic_copies(sized, seed, weights, most).where("copies > 0")
    return copies.withColumn("_copy", F.explode(F.sequence(F.lit(1).cast("bigint"), "copies"))).select(*docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "source", word_count("text").alias("size"))
    return systematic_copies(docs).select("doc_id", "size", "source_size", "target", "taken")


ORACLE = r"""
WITH d AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size FROM documents
), s AS (
  SELECT source, sum(size)::BIGINT AS source_size,
         [5, 2, 1][((row_number() OVER (ORDER BY source IS NULL, source) - 1) % 3 + 1)::INT]::BIGINT AS weight
  FROM d GROUP BY source
), r AS (
  SELECT *, (sum(source_size) OVER () - 3 * coalesce(sum(source_size) OVER w, 0))::BIGINT AS rest,
         (sum(weight) OVER () - coalesce(sum(weight) OVER w, 0))::BIGINT AS rest_weight
  FROM s WINDOW w AS (ORDER BY source_size * 10 / weight, source IS NULL, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), f AS (
  SELECT *, bool_and(3 * source_size * rest_weight <= weight * rest)
         OVER (ORDER BY source_size * 10 / weight, source IS NULL, source ROWS UNBOUNDED PRECEDING) AS filled FROM r
), o AS (
  SELECT arg_max(rest, rest_weight) AS open_rest, max(rest_weight) AS open_weight FROM f WHERE NOT filled
), t AS (
  SELECT source, source_size,
         CASE WHEN filled THEN (3 * source_size)::DOUBLE ELSE (weight * open_rest)::DOUBLE / open_weight::DOUBLE END AS target,
         ('0x' || substr(md5('7/' || coalesce(source, '')), 1, 5))::BIGINT::DOUBLE / 1048576 AS u
  FROM f CROSS JOIN o
), n AS (
  SELECT d.doc_id, d.size, t.source_size, t.target, t.u, CASE WHEN t.source_size > 0 THEN t.target / t.source_size ELSE 0.0 END AS rate,
         (row_number() OVER (PARTITION BY d.source ORDER BY d.size, d.doc_id NULLS FIRST) - 1)::DOUBLE AS k
  FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source
)
SELECT doc_id, size, source_size, target, ((floor((k + 1) * rate + u) - floor(k * rate + u))::BIGINT * size)::BIGINT AS taken FROM n
"""
