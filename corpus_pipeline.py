"""A corpus pipeline of five stages: toxicity, exact dedup, n-gram Jaccard join, mixing, packing.

Each stage takes (spark, docs, sf_dir) and works on all rows its predecessor kept; all but the last return
the columns of ``documents``. ``run`` writes every stage's result as Parquet and reads it again.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from densecore.llm import block_naming, jaccard_join, mixing, packing, toxicity
from densecore.llm.tables import id_remainder, read
from densecore.storage import stage

#: Near copies are judged on shingles of so many words, at this similarity or more.
SHINGLE, THRESHOLD = 5, (80, 100)


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity model, trained on the labelled ones, doesn't reject."""
    model = toxicity.train(docs.where(id_remainder("doc_id", 5) != 0), read(spark, sf_dir, "labels"))
    return toxicity.predict(docs, model, keep_text=True).where("predicted = 0").select(*docs.columns)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the document with the least id, once."""
    found = stage(block_naming.exact_dedup(docs.select("doc_id", "text")).groupBy("doc_id", "text_sha256").agg(F.max("kept").alias("kept"), F.count(F.lit(1)).alias("rows")), "copies")
    keyed = docs.withColumn("_sha", F.sha2(block_naming.normalised(F.col("text")), 256))

    def same(keys: DataFrame):
        return F.col("doc_id").eqNullSafe(keys["_id"]) & (F.col("_sha") == keys["_key"])

    odd = found.where("NOT kept OR rows > 1").select(F.col("doc_id").alias("_id"), F.col("text_sha256").alias("_key"))
    repeated = found.where("kept AND rows > 1").select(F.col("doc_id").alias("_id"), F.col("text_sha256").alias("_key"))
    once = keyed.join(odd, same(odd), "left_anti")
    again = keyed.join(repeated, same(repeated), "left_semi").dropDuplicates(["doc_id", "_sha"])
    return once.union(again).select(*docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents the one with the least id; documents without links stay."""
    part = jaccard_join.similar_documents(docs.select("doc_id", "text"), SHINGLE, THRESHOLD)
    gone = part.where("component_id <> doc_id").select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as often as its source's target weight takes it."""
    return mixing.mix(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token sequences with their places and checksums."""
    return packing.packed_digest(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("exact_dedup", drop_copies),
    ("ngram_jaccard", drop_near_copies),
    ("mixing", mix_sources),
    ("packing", pack_sequences),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``."""
    docs = read(spark, sf_dir, "documents")
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)


#: The toxicity model, shingle links and token ids are beyond SQL.
ORACLE_SQL = None
