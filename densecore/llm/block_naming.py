"""Operator 3: exact dedup by deterministic block naming.

A text is cut into blocks of a fixed number of code points. The distinct blocks are sorted and numbered,
so each block has an integer name; then the names of adjacent blocks are paired, the distinct pairs are
sorted and numbered, and so on until one name is left. Texts with the same number of blocks get the same
last name exactly when they are equal: names stand for contents that were compared, never for hashes.

Texts cross the network once, as distinct blocks. Their occurrences find their names by a 64-bit hash of
the block; where two different blocks share a hash, those (and only those) are matched by content.

Only DataFrame functions are used. Minima and counts are combined before each shuffle, and rows of very large
groups are joined back by broadcast, so a group with a third of all rows is never gathered in one task.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from densecore.llm.tables import SPACE, read
from densecore.operators.joins import join_groups
from densecore.storage import stage

BLOCK = 2048
_ODD = -1  # the partner of a last name without one


def normalised(text: Column) -> Column:
    """Null as empty, each run of white space as one space."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), SPACE + "+", " ")


def _blocks(text: Column, block: int) -> Column:
    cut = F.regexp_extract_all(text, F.lit(rf"(?s).{{1,{block}}}"), F.lit(0))
    return F.when(text == "", F.array(F.lit(""))).otherwise(cut)


def _sorted_names(distinct: DataFrame, by: list[str], name: str) -> DataFrame:
    return distinct.sortWithinPartitions(*by).withColumn(name, F.monotonically_increasing_id())


def _block_names(texts: DataFrame, block: int, key: Callable[[Column], Column]) -> tuple[DataFrame, DataFrame | None]:
    """Names by hash, staged; names by content for hashes that different blocks share, or None."""
    blocks = texts.select(F.explode(_blocks(F.col("_text"), block)).alias("_block")).select(key(F.col("_block")).alias("_hash"), "_block")
    distinct = blocks.groupBy("_hash", "_block").agg(F.lit(1).alias("_one"))
    named = stage(_sorted_names(distinct.select("_hash", "_block"), ["_hash", "_block"], "_name").select("_hash", "_name"), "block-names")
    by_hash = named.groupBy("_hash").agg(F.min("_name").alias("_name"), F.count(F.lit(1)).alias("_n"))
    shared = stage(by_hash.where("_n > 1").select("_hash"), "block-clashes")
    if shared.isEmpty():
        return by_hash.select("_hash", "_name"), None
    clashing = blocks.join(shared, "_hash", "left_semi").distinct()
    exact = _sorted_names(clashing, ["_hash", "_block"], "_name").withColumn("_name", -2 - F.col("_name"))
    return by_hash.where("_n = 1").select("_hash", "_name"), stage(exact, "block-names")


def _first_level(rows: DataFrame, texts: DataFrame, names: tuple[DataFrame, DataFrame | None], block: int, key: Callable[[Column], Column]) -> DataFrame:
    at = rows.select("_row", F.posexplode("_hashes").alias("_at", "_hash"))
    plain, clashing = names
    level = at.join(plain, "_hash").select("_row", "_at", "_name")
    if clashing is not None:
        again = texts.select("_row", F.posexplode(_blocks(F.col("_text"), block)).alias("_at", "_block"))
        again = again.withColumn("_hash", key(F.col("_block")))
        level = level.union(again.join(clashing, ["_hash", "_block"]).select("_row", "_at", "_name"))
    return stage(level, "names")


def identities(docs: DataFrame, text: str = "text", block: int = BLOCK, key: Callable[[Column], Column] | None = None) -> DataFrame:
    """``docs`` without ``text`` plus ``_row``, ``text_sha256``, ``_blocks`` and ``_name``; equal (_blocks, _name) means equal texts.

    ``key`` is the block hash; a weak one costs time and changes no result.
    """
    key = key or (lambda b: F.xxhash64(b))
    others = [c for c in docs.columns if c != text]
    texts = docs.select(*others, normalised(F.col(text)).alias("_text"))
    hashed = (
        texts.withColumn("_row", F.monotonically_increasing_id())
        .withColumn("text_sha256", F.sha2("_text", 256))
        .withColumn("_hashes", F.transform(_blocks(F.col("_text"), block), key))
        .withColumn("_blocks", F.size("_hashes"))
    )
    names = _block_names(texts.select("_text"), block, key)
    # contents are kept beside the hashes only where some hash has two blocks
    rows = stage(hashed.drop("_text") if names[1] is None else hashed, "texts")
    texts, rows = rows, rows.drop("_text")
    level = _first_level(rows, texts, names, block, key)
    longest = rows.agg(F.max("_blocks")).first()[0] or 1
    done, width = None, longest
    while True:
        ended = level.join(level.where("_at = 1").select("_row"), "_row", "left_anti").select("_row", "_name") if width > 1 else level.select("_row", "_name")
        done = ended if done is None else done.union(ended)
        if width <= 1:
            break
        pairs = level.groupBy("_row", F.shiftright("_at", 1).alias("_at")).agg(
            F.max(F.when(F.col("_at") % 2 == 0, F.col("_name"))).alias("_a"), F.max(F.when(F.col("_at") % 2 == 1, F.col("_name"))).alias("_b")
        )
        pairs = pairs.join(level.where("_at = 1").select("_row"), "_row", "left_semi").withColumn("_b", F.coalesce("_b", F.lit(_ODD)))
        names_of = _sorted_names(pairs.select("_a", "_b").distinct(), ["_a", "_b"], "_name")
        level = stage(pairs.join(names_of, ["_a", "_b"]).select("_row", "_at", "_name"), "names")
        width = -(-width // 2)
    return rows.drop("_hashes").join(done, "_row")


def exact_dedup(docs: DataFrame, id_column: str = "doc_id", text: str = "text", block: int = BLOCK, key: Callable[[Column], Column] | None = None) -> DataFrame:
    """One row per row of ``docs``: its columns but ``text``, and keep_id, group_size, kept, text_sha256.

    Texts are equal when they agree after white-space runs become one space; null is the empty text. Of a group the
    row with the least id stays, null ids last; of rows with the same text and id exactly one. An empty table gives no rows.
    Clashing columns named keep_id, group_size, kept or text_sha256 are replaced.
    """
    docs = docs.drop("keep_id", "group_size", "kept", "text_sha256")
    named = stage(identities(docs, text, block, key), "identities")
    groups = stage(named.groupBy("_blocks", "_name").agg(
        F.min(F.struct(F.col(id_column).isNull().alias("no_id"), F.col(id_column).alias("id"), F.col("_row").alias("row"))).alias("_first"),
        F.count(F.lit(1)).alias("group_size"),
    ), "groups")
    joined = join_groups(named, groups, ["_blocks", "_name"], "group_size")
    return joined.select(*[c for c in docs.columns if c != text], F.col("_first.id").alias("keep_id"), "group_size", (F.col("_row") == F.col("_first.row")).alias("kept"), "text_sha256")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    return exact_dedup(docs).select("doc_id", "keep_id", "group_size", "kept", "text_sha256")


ORACLE = r"""
WITH d AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS t FROM documents),
g AS (SELECT t, min(doc_id) AS keep_id, count(*) AS group_size FROM d GROUP BY t)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, sha256(d.t) AS text_sha256 FROM d JOIN g ON d.t = g.t
"""
