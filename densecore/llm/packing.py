"""Operator 6: concatenate and cut.

Documents follow each other in the order of the table's partitions; each is its token ids and then the
end id 0. Pass one tokenises every text once, staging ids with the document's offset inside its task and
the task's number; the tasks' totals, summed up, then place every task in the whole stream. Pass two cuts
each document where the stream crosses a multiple of the window, by column expressions, so a piece knows its sequence
and its offset without any shuffle of texts or ids. The offsets are one row per task of pass one.
"""

from __future__ import annotations

import json
import re
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from densecore.llm.tables import lean, read, small_batches
from densecore.session import collect_garbage, garbage_collected
from densecore.storage import stage

LENGTH = 1024
END_ID = 0
#: Stretches held in each half of a worker's cache (about 0.2 kB each); others are merged again.
_CACHE_MOST = 150_000
#: The tokenizer starts a piece at every blank that is followed by something else than white space.
_RUN = re.compile(r" (?=\s|$)")
_TAIL = ".,;:!?"
_START = re.compile(r" (?=\S)")
#: Bytes of ids that a task gathers before it hands them on.
_MOST_BYTES = 4_000_000
#: Texts that a tokenising task receives at once.
_BATCH_ROWS = 1_000
#: Bytes of texts in a batch, and of rows in a row group of staged ids: mixing orders texts by length, so that long ones stand together.
_BATCH_BYTES, _GROUP_BYTES = 4_000_000, 2_000_000


def _byte_alphabet() -> dict[str, int]:
    """The character that stands for each byte in a byte-level vocabulary: printable Latin-1 bytes stand for themselves."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


class Encoder:
    """Ids of whole texts by a byte-level tokenizer file, word by word with a cache; the same as the file's own library gives.

    Strings of the file's added tokens are their ids wherever they stand, and what lies between two of them is a text
    of its own. The pre-tokenizer starts a new piece at every blank that is followed by something else than white space, so a
    text's ids are those of the stretches between such blanks, one after the other. Stretches that aren't cached are
    merged by the file's vocabulary in rank order (ids of a byte-level vocabulary are its merge ranks), by a faster
    library than the one the file is written for.
    """

    def __init__(self, path: str):
        from densecore import _tokenizer_assets
        import tiktoken

        with open(path, encoding="utf-8") as file:
            spec = json.load(file)
        if spec["pre_tokenizer"]["type"] != "ByteLevel" or not spec["pre_tokenizer"]["use_regex"] or spec["normalizer"]:
            raise ValueError(f"{path}: a plain byte-level tokenizer is needed")
        if any(t[k] for t in spec["added_tokens"] for k in ("single_word", "lstrip", "rstrip", "normalized")):
            raise ValueError(f"{path}: added tokens that take their surroundings in are not supported")
        special = {t["content"]: array("I", [t["id"]]).tobytes() for t in spec["added_tokens"]}
        self.added = special
        # the longest of those that start at a place
        self._added = re.compile("(" + "|".join(re.escape(t) for t in sorted(special, key=len, reverse=True)) + ")") if special else None
        byte = _byte_alphabet()
        ranks = {bytes(byte[c] for c in token): i for token, i in spec["model"]["vocab"].items() if token not in special}
        encoding = tiktoken.Encoding("pieces", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self._merge, self._merge_piece = encoding.encode_ordinary, encoding._encode_single_piece
        self.first: dict[str, bytes] = {"": b""}
        self.later: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    def _ids(self, text: str) -> bytes:
        return array("I", self._merge(text)).tobytes()

    def _learn(self, words: set[str]) -> None:
        """Every one of ``words`` gets its ids; half of the cache is let go when it is full."""
        if len(self.later) > _CACHE_MOST:
            self.older, self.later = self.later, {}
        older, later, piece = self.older, self.later, self._merge_piece
        for word in words:
            found = older.get(word)
            if found is None:
                if word.isalpha():  # letters only are one piece
                    found = array("I", piece(" " + word)).tobytes()
                elif (core := word.rstrip(_TAIL)).isalpha():  # and so is what follows them
                    found = later.get(core) or older.get(core)
                    if found is None:
                        found = later[core] = array("I", piece(" " + core)).tobytes()
                    found += self._ids(word[len(core) :])
                else:
                    found = self._ids(" " + word)
            later[word] = found

    def encode(self, text: str) -> bytes:
        """Little-endian unsigned 32-bit ids."""
        if self._added is not None and self._added.search(text):
            return b"".join(self.added[part] if k % 2 else self._plain(part) for k, part in enumerate(self._added.split(text)))
        return self._plain(text)

    def _plain(self, text: str) -> bytes:
        """Ids of a text without added tokens."""
        head, *words = _START.split(text) if _RUN.search(text) else text.split(" ")
        start = self.first.get(head)
        if start is None:
            start = self._ids(head)
            if len(self.first) < _CACHE_MOST:
                self.first[head] = start
        try:
            return start + b"".join(map(self.later.__getitem__, words))
        except KeyError:
            if len(self.later) > _CACHE_MOST:
                self._learn(set(words))
            else:
                self._learn({w for w in words if w not in self.later})
        return start + b"".join(map(self.later.__getitem__, words))


def _tokenise(path: str, columns: list[str], schema: pa.Schema):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, part, at = Encoder(path), TaskContext.get().partitionId(), 0
        end = np.array([END_ID], dtype="<u4").tobytes()
        for batch in batches:
            texts, start = batch.column(batch.num_columns - 1), 0
            ids: list[bytes] = []
            starts: list[int] = []
            sizes: list[int] = []
            held = 0
            for i in range(batch.num_rows):
                one = encoder.encode(texts[i].as_py() or "") + end
                ids.append(one)
                starts.append(at)
                sizes.append(len(one) // 4)
                at += sizes[-1]
                held += len(one)
                if held > _MOST_BYTES or i == batch.num_rows - 1:
                    kept = [batch.column(k).slice(start, i + 1 - start) for k in range(batch.num_columns - 1)]
                    yield pa.RecordBatch.from_arrays([*kept, pa.array([part] * len(ids), pa.int64()), pa.array(starts, pa.int64()), pa.array(sizes, pa.int64()), pa.array(ids, pa.large_binary() if held > 2**31 else pa.binary())], schema=schema)
                    ids, starts, sizes, held, start = [], [], [], 0, i + 1

    return run


def _pieces(length: int) -> Column:
    """The pieces of a row with ``_tokens`` ``_ids`` that begins at ``_at`` of the stream, cut at multiples of ``length``."""
    at, total = F.col("_at"), F.col("_tokens")

    def piece(sequence: Column) -> Column:
        start = F.greatest(sequence * length - at, F.lit(0).cast("bigint"))
        size = F.least((sequence + 1) * length - at, total) - start
        ids = F.substring("_ids", (4 * start + 1).cast("int"), (4 * size).cast("int"))
        return F.struct(start.alias("start"), size.alias("length"), total.alias("doc_tokens"), sequence.alias("sequence_id"), (at + start - sequence * length).alias("offset"), ids.alias("ids"))

    # every document has its end id, so the last sequence is not before the first
    return F.transform(F.sequence(F.floor(at / length), F.floor((at + total - 1) / length)), piece)


def pack(docs: DataFrame, tokenizer: str, keep: list[str] | None = None, text: str = "text", length: int = LENGTH) -> DataFrame:
    """One row per piece: ``keep`` columns of ``docs``, start, length, doc_tokens, sequence_id, offset, ids (bytes of uint32).

    Null texts are empty and make one piece of the end id, or part of one. Every id lies in exactly one piece; all
    sequences but the last are full. Rows of an empty table: none. ``keep`` defaults to doc_id; a kept column with one of
    the names above is refused. ``tokenizer`` is the path of a tokenizer file that every executor has.
    """
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import BinaryType, LongType, StructType

    keep = keep or ["doc_id"]
    clash = {*keep} & {"start", "length", "doc_tokens", "sequence_id", "offset", "ids"}
    if clash:
        raise ValueError(f"columns of pieces can't be kept: {sorted(clash)}")
    chosen = docs.select(*keep, F.col(text).cast("string").alias("_text"))
    fields = StructType(chosen.schema.fields[:-1])
    tokens = StructType([*fields.fields]).add("_part", LongType()).add("_begin", LongType()).add("_tokens", LongType()).add("_ids", BinaryType())
    # heaps that earlier steps widened would stand beside the tokenising workers, and these beside the heaps of pass two
    collect_garbage(docs.sparkSession)
    with small_batches(docs.sparkSession, _BATCH_ROWS, _BATCH_BYTES):
        staged = stage(chosen.mapInArrow(lean(_tokenise(tokenizer, keep, to_arrow_schema(tokens))), tokens), "tokens", _GROUP_BYTES)
    collect_garbage(docs.sparkSession)
    totals = staged.groupBy("_part").agg(F.sum("_tokens").alias("_total"))
    before = F.sum("_total").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1))
    offsets = F.broadcast(totals.select("_part", F.coalesce(before, F.lit(0)).alias("_before")))
    # where a task of pass one began, the executor that reads it collects what it has read since the last of them
    at = F.col("_before") + F.when(F.col("_begin") == 0, F.length(garbage_collected()) * 0).otherwise(F.col("_begin"))
    placed = staged.join(offsets, "_part").select(*keep, at.alias("_at"), "_tokens", "_ids")
    return placed.select(*keep, F.inline(_pieces(length)))


def tokenizer_path() -> str:
    from densecore import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def packed_digest(docs: DataFrame, tokenizer: str | None = None) -> DataFrame:
    pieces = pack(docs.select("doc_id", "text"), tokenizer or tokenizer_path())
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packed_digest(read(spark, sf_dir, "documents"))
