"""Operator 4: toxicity by averaged subword embeddings under a linear softmax.

Each hashed character n-gram has an embedding; a text's vector is the average over its n-grams, and a
linear softmax reads it. Embeddings and softmax are trained together in numpy on a bounded sample of
labelled rows. A misspelling shares most of its n-grams with the word it comes from, so it need not have
been seen. As the softmax is linear in the average, scoring needs one number for each bucket: the
difference of the two classes' logits, averaged over the text. Texts are scored whole.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, StructField, StructType

from densecore.llm.grams import packed_grams
from densecore.llm.language_id import bounded_sample
from densecore.llm.tables import id_remainder, lean, read

ORDERS = (4, 5)
BUCKETS = 1 << 18
WIDTH = 4
#: Expected number of training rows with label 0 and with label 1; a class with fewer is used whole. Texts are never cut.
SAMPLE = (4_500, 1_500)
#: Passes over the sample, or more on a small one: as many as make STEPS steps.
EPOCHS, STEPS = 6, 500
BATCH = 64
RATE = 0.5
SEED = 5


class SubwordSoftmax:
    """Embeddings (buckets x width), softmax weights (width x 2) and bias (2)."""

    def __init__(self, width: int = WIDTH, buckets: int = BUCKETS, seed: int = SEED):
        rng = np.random.default_rng(seed)
        self.embedding = rng.uniform(-1 / width, 1 / width, (buckets, width)).astype(np.float32)
        self.weight = rng.normal(0, 1 / width**0.5, (width, 2)).astype(np.float32)
        self.bias = np.zeros(2, np.float32)

    @staticmethod
    def features(texts: list[str], buckets: int = BUCKETS) -> list[tuple[np.ndarray, np.ndarray]]:
        """Distinct buckets of each text and their shares of all its n-grams."""
        parts: list[list[np.ndarray]] = [[] for _ in texts]
        for owner, found in packed_grams(texts, ORDERS, buckets):
            order = np.argsort(owner, kind="stable")
            owner, found = owner[order], found[order]
            edges = np.flatnonzero(np.diff(owner)) + 1
            for who, piece in zip(owner[np.r_[0, edges]] if len(owner) else [], np.split(found, edges), strict=False):
                parts[who].append(piece)
        out = []
        for own in parts:
            at, n = np.unique(np.concatenate(own) if own else np.zeros(0, np.int64), return_counts=True)
            out.append((at.astype(np.int32), (n / max(1, n.sum())).astype(np.float32)))
        return out

    def fit(self, texts: list[str], labels: np.ndarray, epochs: int | None = None, rate: float = RATE, seed: int = SEED) -> SubwordSoftmax:
        """Adaptive gradient steps on the log loss, classes weighed by the root of their rarity; deterministic for given rows in any order of ids."""
        epochs = epochs or max(EPOCHS, -(-STEPS * BATCH // max(1, len(texts))))
        features = self.features(texts, len(self.embedding))
        labels = np.asarray(labels, int)
        balance = (len(labels) / (2 * np.maximum(1, np.bincount(labels, minlength=2)))) ** 0.5
        rng = np.random.default_rng(seed)
        speed_e = np.full(len(self.embedding), 1e-8, np.float32)
        speed_w, speed_b = np.full_like(self.weight, 1e-8), np.full_like(self.bias, 1e-8)
        for _ in range(epochs):
            order = rng.permutation(len(labels))
            for start in range(0, len(order), BATCH):
                rows = order[start : start + BATCH]
                at = np.concatenate([features[i][0] for i in rows])
                share = np.concatenate([features[i][1] for i in rows])
                owner = np.repeat(np.arange(len(rows)), [len(features[i][0]) for i in rows])
                if not len(at):
                    continue
                used, local = np.unique(at, return_inverse=True)
                own = self.embedding[used]
                mean = np.stack([np.bincount(owner, own[local, k] * share, minlength=len(rows)) for k in range(own.shape[1])], 1).astype(np.float32)
                logit = mean @ self.weight + self.bias
                logit -= logit.max(axis=1, keepdims=True)
                p = np.exp(logit)
                p /= p.sum(axis=1, keepdims=True)
                error = p
                error[np.arange(len(rows)), labels[rows]] -= 1
                error *= balance[labels[rows], None] / len(rows)
                back = error @ self.weight.T
                for value, slope, speed in ((self.weight, mean.T @ error, speed_w), (self.bias, error.sum(axis=0), speed_b)):
                    speed += slope**2
                    value -= rate * slope / np.sqrt(speed)
                slope = np.stack([np.bincount(local, back[owner, k] * share, minlength=len(used)) for k in range(own.shape[1])], 1).astype(np.float32)
                speed_e[used] += (slope**2).mean(axis=1)
                self.embedding[used] -= rate * slope / np.sqrt(speed_e[used])[:, None]
        return self

    def logit_by_bucket(self) -> tuple[np.ndarray, float]:
        difference = self.weight[:, 1] - self.weight[:, 0]
        return self.embedding @ difference, float(self.bias[1] - self.bias[0])


def score_texts(texts: list[str | None], table: np.ndarray, bias: float) -> np.ndarray:
    total, seen = np.zeros(len(texts)), np.zeros(len(texts))
    for owner, found in packed_grams([t or "" for t in texts], ORDERS, len(table)):
        total += np.bincount(owner, table[found], minlength=len(texts))
        seen += np.bincount(owner, minlength=len(texts))
    logit = np.where(seen > 0, total / np.maximum(seen, 1), 0) + bias
    return 1 / (1 + np.exp(-np.clip(logit, -50, 50)))


def _fit(rows: pd.DataFrame) -> pd.DataFrame:
    """One row: the sample's logits by bucket as bytes, and the bias."""
    rows = rows.sort_values(["doc_id", "text"])
    if rows["toxic"].nunique() < 2:
        table, bias = np.zeros(BUCKETS, np.float32), 2.0 * float(rows["toxic"].iloc[0]) - 1
    else:
        table, bias = SubwordSoftmax().fit(rows["text"].tolist(), rows["toxic"].to_numpy()).logit_by_bucket()
    return pd.DataFrame({"logits": [table.astype(np.float32).tobytes()], "bias": [bias]})


def train(docs: DataFrame, labels: DataFrame, sample: tuple[int, int] = SAMPLE) -> tuple[np.ndarray, float]:
    """Logits by bucket and bias, fitted on labelled rows of ``docs`` (doc_id, text) by ``labels`` (doc_id, toxic).

    Rows with a null label or text are left out, and ids with both labels; of rows that share an id the least text is
    taken. Labels of one class only give a model that always says it, no labels one
    that says 0. The sample is bounded in each class, so one task trains on it, and the driver gets one number a bucket.
    """
    marked = labels.where("toxic IN (0, 1) AND doc_id IS NOT NULL").groupBy("doc_id").agg(F.min("toxic").alias("toxic"), F.max("toxic").alias("most")).where("toxic = most").drop("most")
    no, yes = (bounded_sample(marked.where(F.col("toxic") == k), "doc_id", sample[k]) for k in (0, 1))
    rows = docs.where("text IS NOT NULL").select("doc_id", "text").join(F.broadcast(no.union(yes)), "doc_id")
    rows = rows.groupBy("doc_id", "toxic").agg(F.min("text").alias("text"))
    found = rows.groupBy(F.lit(0).alias("all")).applyInPandas(lambda key, own: _fit(own), "logits binary, bias double").first()
    if found is None:
        return np.zeros(BUCKETS, np.float32), -1.0
    return np.frombuffer(found["logits"], np.float32), found["bias"]


def predict(docs: DataFrame, model: tuple[np.ndarray, float], text: str = "text", keep_text: bool = False) -> DataFrame:
    """``docs`` plus ``score`` and ``predicted`` (replaced where they exist); without ``text`` unless ``keep_text``.

    Null, empty and letterless texts get the score of the bias alone. An empty table gives no rows.
    """
    others = docs.drop("score", "predicted", text)
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        table, bias = held.value
        for batch in batches:
            score = score_texts([t if isinstance(t, str) else None for t in batch["_text"]], table, bias)
            out = batch.rename(columns={"_text": text}) if keep_text else batch.drop(columns="_text")
            yield out.assign(score=score, predicted=(score >= 0.5).astype(np.int32))

    ordered = docs.drop("score", "predicted").columns if keep_text else others.columns
    schema = StructType([*docs.select(*ordered).schema.fields, StructField("score", DoubleType()), StructField("predicted", IntegerType())])
    return docs.select(*[F.col(text).alias("_text") if c == text else c for c in ordered], *([] if keep_text else [F.col(text).alias("_text")])).mapInPandas(lean(run), schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels")
    model = train(docs.where(id_remainder("doc_id", 5) != 0), labels)
    return predict(docs.select("doc_id", (id_remainder("doc_id", 5) == 0).alias("held_out"), "text"), model)
