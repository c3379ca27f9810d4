"""Operator 8: language identification by multinomial naive Bayes over hashed character n-grams.

Counts per language and bucket are summed over a bounded training sample in the cluster; the matrix of
log probabilities (languages x buckets) is broadcast, and batches of texts are scored sparsely: each
n-gram adds its column of the matrix. Every text is scored whole, in pieces of bounded size.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField, StructType

from densecore.llm.grams import packed_grams
from densecore.llm.tables import id_remainder, read

ORDERS = (1, 2, 3)
BUCKETS = 1 << 15
#: Expected number of training rows; a table with fewer is used whole. Learning more changes the counts' scale only.
SAMPLE = 12_000
#: Languages that a model may have; more raise an error rather than being dropped.
MOST_LANGUAGES = 400


def bounded_sample(rows: DataFrame, key: str, most: int) -> DataFrame:
    """About ``most`` rows, chosen by a hash of ``key``; all rows of a table with no more than that."""
    n = rows.count()
    if n <= most:
        return rows
    return rows.where(F.pmod(F.xxhash64(F.lit("sample"), F.col(key)), F.lit(1 << 30)) < int((1 << 30) * most / n))


def _count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    totals: dict[str, np.ndarray] = {}
    for batch in batches:
        langs = batch["lang"].to_numpy()
        names, codes = np.unique(langs.astype(str), return_inverse=True)
        for name in names:
            totals.setdefault(name, np.zeros(BUCKETS, np.int64))
        for owner, found in packed_grams(batch["text"].tolist(), ORDERS, BUCKETS):
            of = codes[owner]
            for k in np.unique(of):
                totals[names[k]] += np.bincount(found[of == k], minlength=BUCKETS)
    for name, total in totals.items():
        at = np.flatnonzero(total)
        yield pd.DataFrame({"lang": name, "bucket": at, "n": total[at]})


class NaiveBayes:
    """``languages`` and their log-probability columns (buckets x languages, single precision)."""

    def __init__(self, languages: list[str], log_probability: np.ndarray):
        self.languages, self.log_probability = languages, log_probability

    @classmethod
    def fit(cls, labelled: DataFrame, smoothing: float = 0.5) -> NaiveBayes:
        """``labelled`` has ``text`` and ``lang``; rows with a null in either are left out. Priors are uniform.

        What reaches the driver has at most languages x buckets rows, whatever the size of the table.
        """
        usable = labelled.where("text IS NOT NULL AND lang IS NOT NULL").select("text", "lang")
        counts = usable.mapInPandas(_count, "lang string, bucket bigint, n bigint").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
        found = counts.toPandas()
        languages = sorted(found["lang"].unique())
        if len(languages) > MOST_LANGUAGES:
            raise ValueError(f"{len(languages)} languages; the matrix is made for {MOST_LANGUAGES}")
        table = np.full((BUCKETS, max(1, len(languages))), smoothing)
        at = {name: k for k, name in enumerate(languages)}
        table[found["bucket"].to_numpy(int), found["lang"].map(at).to_numpy(int)] += found["n"].to_numpy(float)
        return cls(languages, np.log(table / table.sum(axis=0)).astype(np.float32))

    def score(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        """Language and posterior share of each text; ``und`` and 0 without a letter or without a model."""
        total = np.zeros((len(texts), max(1, len(self.languages))))
        seen = np.zeros(len(texts), np.int64)
        for owner, found in packed_grams([t or "" for t in texts], ORDERS, BUCKETS):
            count = np.bincount(owner, minlength=len(texts))
            seen += count
            columns = self.log_probability[found]
            for k in range(total.shape[1]):
                total[:, k] += np.bincount(owner, columns[:, k], minlength=len(texts))
        best = total.argmax(axis=1)
        share = np.exp(total - total.max(axis=1, keepdims=True))
        share = share[np.arange(len(texts)), best] / share.sum(axis=1)
        known = (seen > 0) & bool(self.languages)
        return [self.languages[b] if k else "und" for b, k in zip(best, known, strict=True)], np.where(known, share, 0.0)


def predict(docs: DataFrame, model: NaiveBayes, text: str = "text") -> DataFrame:
    """``docs`` without ``text``, plus lang_pred and score (columns of these names are replaced).

    Null and letterless texts give ``und`` with score 0. An empty table gives no rows.
    """
    others = docs.drop("lang_pred", "score", text)
    held = docs.sparkSession.sparkContext.broadcast((model.languages, model.log_probability))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        own = NaiveBayes(*held.value)
        for batch in batches:
            pred, score = own.score([t if isinstance(t, str) else None for t in batch["_text"]])
            yield batch.drop(columns="_text").assign(lang_pred=pred, score=score)

    rows = docs.select(*others.columns, F.col(text).alias("_text"))
    return rows.mapInPandas(run, StructType([*others.schema.fields, StructField("lang_pred", StringType()), StructField("score", DoubleType())]))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    remainder = id_remainder("doc_id", 3)
    labelled = docs.where((remainder != 1) & F.col("lang").isNotNull() & F.col("text").isNotNull())
    model = NaiveBayes.fit(bounded_sample(labelled, "doc_id", SAMPLE))
    return predict(docs.select("doc_id", (remainder == 1).alias("held_out"), "text"), model)
