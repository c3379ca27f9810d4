"""Operator 7: substring dedup by hashing of lines, and of the sentences that lines are made of.

Units are the lines of a text and, as a passage may be pasted into the middle of a line, the sentences of each
line. Units of any length are normalised (A-Z in lower case, white-space runs as one space, trimmed) and hashed
to 128 bits; digests are grouped over all documents with partial aggregation. Every occurrence of a unit but the
one with the least (id, offset) is repeated. Repeated units of a document that follow each other or overlap make
a stretch, and stretches of at least ``least_words`` words are removed: single lines and sentences that recur by
chance stay, while a passage goes with all of its short sentences. Spans refer to the original text in code points.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from hashlib import md5

import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from densecore.llm.tables import lean, read
from densecore.operators.joins import join_groups
from densecore.storage import stage

#: White space and marks before a unit belong to it, so that units follow each other without gaps.
LINE = r"[\x20\x09-\x0D]*[^\x20\x09-\x0D][^\n]*"
SENTENCE = r"[.!?\x20\x09-\x0D]*[^.!?\x20\x09-\x0D][^.!?\n]*[.!?]*"
#: Words of a stretch that is removed: half of a passage of 50 words. With 1, every repeated line and sentence goes.
LEAST_WORDS = 25
_ROWS = 100_000
_TASK_BITS = 33

_UNITS = pa.schema([(k, pa.int64()) for k in ("row", "doc_id", "start", "end", "first", "last", "h1", "h2")])
_UNITS_SQL = "row bigint, doc_id bigint, start bigint, end bigint, first bigint, last bigint, h1 bigint, h2 bigint"


def _places(text: str, pattern: re.Pattern) -> Iterator[tuple[int, int, int, int, list[bytes]]]:
    """Start, end, number of words that start before the unit (less one that it cuts) and before its end, words."""
    before = 0
    for found in pattern.finditer(text):
        words = found[0].encode("utf-8", "surrogatepass").lower().split()
        start = found.start()
        cuts = start > 0 and not found[0][0].isspace() and not text[start - 1].isspace()
        first = before - cuts
        before = first + len(words)
        yield start, found.end(), first, before, words


def _units(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    patterns = re.compile(LINE), re.compile(SENTENCE)
    row = TaskContext.get().partitionId() << _TASK_BITS

    def table(rows: list[tuple]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], schema=_UNITS)

    rows: list[tuple] = []
    for batch in batches:
        for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            row += 1
            whole, seen = text.as_py() or "", set()
            for pattern in patterns:
                for start, end, first, last, words in _places(whole, pattern):
                    if (start, end) in seen:  # a line of one sentence
                        continue
                    seen.add((start, end))
                    digest = md5(b" ".join(words)).digest()
                    rows.append((row, doc, start, end, first, last, int.from_bytes(digest[:8], "big", signed=True), int.from_bytes(digest[8:], "big", signed=True)))
                    if len(rows) > _ROWS:
                        yield table(rows)
                        rows = []
    if rows:
        yield table(rows)


def repeated_spans(docs: DataFrame, least_words: int = LEAST_WORDS) -> DataFrame:
    """One row per stretch to remove: doc_id, start, end, n_words, units, copies, keep_doc_id, keep_start.

    ``units`` counts its repeated lines and sentences, ``copies`` is the largest number of occurrences of one of them,
    and the kept occurrence is that of the first (longest) one. ``docs`` has doc_id and text; other columns are ignored.
    Null and empty texts have no units; null ids rank last. Rows that share an id count as one document: an occurrence
    at the id and place of the one kept is kept too, and each row gets its own spans. No rows give none.
    """
    units = stage(docs.select(F.col("doc_id").cast("bigint"), F.col("text").cast("string")).mapInArrow(lean(_units), _UNITS_SQL), "line-units")
    rank = F.struct(F.col("doc_id").isNull().alias("no"), F.col("doc_id").alias("doc"), F.col("start").alias("at"), F.col("end").alias("stop"))
    groups = stage(units.groupBy("h1", "h2").agg(F.min(rank).alias("kept"), F.count(F.lit(1)).alias("copies")).where("copies > 1"), "repeated-units")
    again = join_groups(units, groups, ["h1", "h2"], "copies")
    again = again.where(~(F.col("doc_id").eqNullSafe(F.col("kept.doc")) & (F.col("start") == F.col("kept.at")) & (F.col("end") == F.col("kept.stop"))))
    # a row's units are bounded by its own text
    order = Window.partitionBy("row", "doc_id").orderBy("start", F.desc("end"))
    reach = F.max("end").over(order.rowsBetween(Window.unboundedPreceding, -1))
    marked = again.withColumn("opens", F.when(F.col("start") <= reach, 0).otherwise(1)).withColumn("stretch", F.sum("opens").over(order))
    spans = marked.groupBy("row", "doc_id", "stretch").agg(
        F.min("start").alias("start"), F.max("end").alias("end"), (F.max("last") - F.min("first")).alias("n_words"), F.count(F.lit(1)).alias("units"),
        F.max("copies").alias("copies"), F.min_by("kept", F.struct("start", -F.col("end"))).alias("kept"),
    )
    return spans.where(F.col("n_words") >= least_words).select("doc_id", "start", "end", "n_words", "units", "copies", F.col("kept.doc").alias("keep_doc_id"), F.col("kept.at").alias("keep_start"))


def remove_spans(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """``docs`` with the spans cut out of ``text``, plus ``removed``: an array of (start, end) in the original text, in order.

    The number of spans of one document is bounded by the length of its own text.
    """
    cut = spans.groupBy("doc_id").agg(F.sort_array(F.collect_set(F.struct("start", "end"))).alias("removed"))
    joined = docs.drop("removed").join(cut, "doc_id", "left")
    order = [c for c in docs.columns if c != "removed"]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            texts = []
            for text, gone in zip(batch["text"], batch["removed"], strict=True):
                if gone is not None and len(gone):
                    at, parts = 0, []
                    for span in gone:
                        parts.append(text[at : span["start"]])
                        at = span["end"]
                    text = "".join(parts) + text[at:]
                texts.append(text)
            yield batch.assign(text=texts)

    result = joined.select(*order, "removed")
    return result.mapInPandas(run, result.schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_spans(read(spark, sf_dir, "documents"))


ORACLE = r"""
WITH u AS (
  SELECT doc_id, 0 AS level, unnest(regexp_extract_all(text, 'LINE')) AS unit, generate_subscripts(regexp_extract_all(text, 'LINE'), 1) AS k
  FROM documents WHERE text <> ''
  UNION ALL
  SELECT doc_id, 1, unnest(regexp_extract_all(text, 'SENTENCE')), generate_subscripts(regexp_extract_all(text, 'SENTENCE'), 1)
  FROM documents WHERE text <> ''
), o AS (
  SELECT doc_id, unit, (sum(length(unit)) OVER (PARTITION BY doc_id, level ORDER BY k) - length(unit))::BIGINT AS start, length(unit)::BIGINT AS n
  FROM u
), d AS (
  SELECT DISTINCT doc_id, start, start + n AS stop,
         translate(trim(regexp_replace(unit, '[\x20\x09-\x0D]+', ' ', 'g'), ' '), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS t
  FROM o
), r AS (
  SELECT *, first_value(doc_id) OVER w AS kept_doc, first_value(start) OVER w AS kept_at, first_value(stop) OVER w AS kept_stop, count(*) OVER (PARTITION BY t) AS copies
  FROM d WINDOW w AS (PARTITION BY t ORDER BY doc_id, start, stop)
), a AS (
  SELECT *, max(stop) OVER (PARTITION BY doc_id ORDER BY start, stop DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS reach
  FROM r WHERE copies > 1 AND NOT (doc_id = kept_doc AND start = kept_at AND stop = kept_stop)
), m AS (
  SELECT *, sum(CASE WHEN start <= reach THEN 0 ELSE 1 END) OVER (PARTITION BY doc_id ORDER BY start, stop DESC ROWS UNBOUNDED PRECEDING) AS stretch FROM a
), s AS (
  SELECT doc_id, min(start) AS start, max(stop) AS stop, count(*) AS units, max(copies) AS copies,
         arg_min(kept_doc, (start, -stop)) AS keep_doc_id, arg_min(kept_at, (start, -stop)) AS keep_start
  FROM m GROUP BY doc_id, stretch
), n AS (
  SELECT s.*, len(regexp_extract_all(substring(text, s.start + 1, s.stop - s.start), '[^\x20\x09-\x0D]+'))::BIGINT AS n_words FROM s JOIN documents USING (doc_id)
)
SELECT doc_id, start, stop AS "end", n_words, units, copies, keep_doc_id, keep_start FROM n WHERE n_words >= 25
""".replace("LINE", LINE).replace("SENTENCE", SENTENCE)
