"""Operator 1: Jaccard self-join on word n-grams with adaptive multi-match prefixes.

A document is the set of its distinct word shingles, hashed to 64 bits. Tokens have one global order,
rare ones first. If two sets are similar enough, their prefixes of length |x| - ceil(t |x|) + m share at
least m tokens, for any m. So each document chooses its own m: a longer prefix asks for more shared tokens
before a pair is verified, which pays where the prefix has frequent tokens. A pair is judged by the lesser
m of its two documents.

Frequencies decide only about order and cost, never about results: they are estimates from two tables of
proven size (words with at least WORD_SHARE of all words; shingles with at least SHINGLE_SHARE of the
documents, by partial counts).

Pairs are never expanded inside a group of copies. Equal sets are linked first. Then, for a few rounds, every
document is compared with one leader of its tokens' lists, and the links found are contracted into
components; what is left to compare are pairs of documents that share enough prefix tokens, are not connected
yet, and whose signatures (parities of hashed slots, a lower bound of the difference) allow the similarity.
Verification is exact, on the whole sets.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from densecore.llm.tables import lean, read
from densecore.operators.components import connected_components
from densecore.operators.joins import join_groups
from densecore.storage import release, stage

SHINGLE = 3
#: Similarity as a fraction: 100 * intersection >= 90 * union.
THRESHOLD = (90, 100)
MOST_MATCHES = 4
SIGNATURE_BITS = 256
WORD_SHARE = 2e-5  # at most 1 / WORD_SHARE words reach it
SHINGLE_SHARE = 5e-4
FREQUENT_MOST = 1 << 17  # tokens kept of the frequent ones, the most frequent first
#: Cost of a set element in verification, against one entry of a token's list.
VERIFY_COST = 0.05
#: Other documents to be expected in the list of a token that no count calls frequent: passages recur.
COMPANY = 0.2
#: Share of the candidates that signatures leave where they can tell sets apart.
LEFT_BY_SIGNATURES = 0.02
#: Rounds, one at least, in which each document meets one leader, before all remaining pairs are looked at.
LEADER_TURNS = 2
_ROWS = 60_000
_SCAN_WORDS = 300_000
_FILTER_BITS = 1 << 24
_SETS_SEEN = 100_000


def distinct(values: np.ndarray) -> np.ndarray:
    """Sorted values without repeats, by one sort: quicker for hashes than ``np.unique``, which builds a hash table first."""
    values = np.sort(values)
    return values[np.concatenate([values[:1] == values[:1], values[1:] != values[:-1]])]


class Shingler:
    """Hashed shingle sets of whole texts."""

    def __init__(self, width: int):
        self.width = width

    def words(self, text: str | None) -> np.ndarray:
        """62-bit hashes of the words of a text, A-Z in lower case."""
        words = (text or "").encode("utf-8", "surrogatepass").lower().split()
        # hashing a word takes less time than finding it in a table
        return (np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words)) >> np.uint64(2)).view(np.int64)

    def sequences(self, words: np.ndarray) -> np.ndarray:
        """One hash per shingle in text order; the whole sequence as one where there are fewer words than a shingle has."""
        width = min(self.width, len(words))
        words = words.view(np.uint64)
        if not width:
            return words
        h = np.full(len(words) - width + 1, width, np.uint64)
        for k in range(width):
            h = (h ^ words[k : len(words) - width + 1 + k]) * np.uint64(0x9FB21C651E98DF25)
            h ^= h >> np.uint64(32)
        return h

    def set_of(self, text: str | None) -> np.ndarray:
        return distinct(self.sequences(self.words(text)))


def _signed(a: np.ndarray) -> pa.Array:
    return pa.array(a.view(np.int64), pa.int64())


def parities(tokens: np.ndarray, threshold: tuple[int, int] = THRESHOLD) -> bytes:
    """For each of some slots whether an odd number of tokens falls into it.

    Two sets differ in at least as many tokens as their parities do in bits. There are 4 to 8 times as many slots as
    similar sets of this size can differ in tokens, so that few differences hide each other.
    """
    p, q = threshold
    apart = 2 * len(tokens) * (q - p) / (p + q)
    bits = 64
    while bits < 4 * apart:
        bits *= 2
    odd = np.bincount((tokens & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8)).tobytes()


def signature(tokens: np.ndarray) -> np.ndarray:
    """Parities in SIGNATURE_BITS slots as four integers: what a join's condition can compare."""
    odd = np.bincount((tokens >> np.uint64(40) & np.uint64(SIGNATURE_BITS - 1)).astype(np.int64), minlength=SIGNATURE_BITS) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64)


def least_difference(a: bytes, b: bytes) -> int:
    """A lower bound of the number of tokens that only one of two sets has, from their parities."""
    x, y = np.frombuffer(a, np.uint8), np.frombuffer(b, np.uint8)
    while len(x) > len(y):  # slots are low bits of the hash, so halves of a longer table fall together
        x = x[: len(x) // 2] ^ x[len(x) // 2 :]
    while len(y) > len(x):
        y = y[: len(y) // 2] ^ y[len(y) // 2 :]
    return int(np.bitwise_count(x ^ y).sum())


_SCAN = pa.schema([("kind", pa.int32()), ("id", pa.int64()), ("n", pa.int64()), ("f1", pa.int64()), ("f2", pa.int64()), ("parity", pa.binary()), *((k, pa.int64()) for k in ("s0", "s1", "s2", "s3"))])
_SCAN_SQL = "kind int, id bigint, n bigint, f1 bigint, f2 bigint, parity binary, s0 bigint, s1 bigint, s2 bigint, s3 bigint"
_SIGNATURE = ("s0", "s1", "s2", "s3")
_DOC, _WORD, _TOKEN, _TOTAL = 0, 1, 2, 3
_SLOTS = 1 << 20


def _frequent(values: np.ndarray, least: float, slots: int = _SLOTS) -> tuple[np.ndarray, np.ndarray]:
    """Values that occur ``least`` times or more, with counts; only those in slots that are full enough are sorted."""
    slot = (values & np.array(slots - 1, values.dtype)).astype(np.int64)
    full = np.bincount(slot, minlength=slots) >= least
    value, count = np.unique(values[full[slot]], return_counts=True)
    return value[count >= least], count[count >= least]


def _scan(width: int, threshold: tuple[int, int]):
    """Kind 0: id, set size, the set's fingerprint and parities. Kinds 1 and 2: frequent words and shingles of a batch, with counts."""

    def other(kind: int, ids: np.ndarray, n: np.ndarray, f1: np.ndarray) -> pa.RecordBatch:
        zero = np.zeros(len(ids), np.int64)
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(ids), kind, np.int32)), _signed(ids), pa.array(n.astype(np.int64)), pa.array(f1), pa.array(zero), pa.nulls(len(ids), pa.binary()), *[pa.array(zero)] * 4], schema=_SCAN)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler = Shingler(width)
        for batch in batches:
            ids, texts = batch.column(0), batch.column(1)
            rows, start = [], 0
            words: list[np.ndarray] = []
            tokens: list[np.ndarray] = []
            held = 0
            for i in range(batch.num_rows):
                own = shingler.words(texts[i].as_py())
                found = distinct(shingler.sequences(own))
                mark = xxhash.xxh3_128_intdigest(found.tobytes())
                rows.append((len(found), mark & (2**64 - 1), mark >> 64, parities(found, threshold), signature(found)))
                words.append(own)
                tokens.append(found)
                held += len(own)
                if held > _SCAN_WORDS or i == batch.num_rows - 1:
                    n = np.array([r[0] for r in rows], np.int64)
                    f1, f2 = np.array([r[1] for r in rows], np.uint64), np.array([r[2] for r in rows], np.uint64)
                    yield pa.RecordBatch.from_arrays([pa.array(np.zeros(len(n), np.int32)), ids.slice(start, len(n)), pa.array(n), _signed(f1), _signed(f2), pa.array([r[3] for r in rows], pa.binary()), *map(pa.array, np.stack([r[4] for r in rows], 1))], schema=_SCAN)
                    for kind, many, least in ((_WORD, words, max(2, WORD_SHARE * held)), (_TOKEN, tokens, max(3, SHINGLE_SHARE * len(n)))):
                        value, count = _frequent(np.concatenate(many), least)
                        yield other(kind, value, count, np.zeros(len(value), np.int64))
                    yield other(_TOTAL, np.zeros(1, np.int64), np.array([held]), np.array([len(n)], np.int64))
                    rows, words, tokens, held, start = [], [], [], 0, i + 1

    return run


class Frequencies:
    """Estimated document frequencies of shingles as powers of two, from slots of fixed number.

    A slot holds the share of the most frequent word, or the count of the most frequent shingle, that falls into it.
    """

    def __init__(self, words: tuple[np.ndarray, np.ndarray], tokens: tuple[np.ndarray, np.ndarray], total: int):
        self.total = max(1, total)
        self.words, self.tokens = np.zeros(_SLOTS, np.float32), np.zeros(4 * _SLOTS, np.float32)
        for table, (key, count), scale in ((self.words, words, self.total), (self.tokens, tokens, 1)):
            np.maximum.at(table, (key & (len(table) - 1)).astype(np.int64), (count / scale).astype(np.float32))

    def classes(self, words: np.ndarray, shingles: np.ndarray, width: int) -> np.ndarray:
        """For every shingle in text order log2 of what was counted, or else of what its words' shares let expect."""
        width = min(width, len(words))
        share = self.words[words & (_SLOTS - 1)]
        expected = np.full(len(shingles), self.total, np.float32)
        for k in range(width):
            expected = expected * share[k : len(words) - width + 1 + k]
        counted = self.tokens[(shingles & np.uint64(4 * _SLOTS - 1)).astype(np.int64)]
        return np.log2(np.maximum(np.maximum(expected, counted), 1)).astype(np.uint64)

    def ordered(self, words: np.ndarray, shingles: np.ndarray, width: int) -> np.ndarray:
        """The set in global order, rare ones first: class in the top byte, 56 bits of the hash below."""
        return distinct(self.classes(words, shingles, width) << np.uint64(56) | shingles >> np.uint64(8))


def _frequencies(scanned: DataFrame) -> Frequencies:
    total, docs = scanned.where(F.col("kind") == _TOTAL).agg(F.sum("n"), F.sum("f1")).first()
    total, docs = total or 0, docs or 0

    def table(kind: int, least: float, most: int) -> tuple[np.ndarray, np.ndarray]:
        summed = scanned.where(F.col("kind") == kind).groupBy("id").agg(F.sum("n").alias("n")).where(F.col("n") >= least)
        found = summed.orderBy(F.desc("n"), "id").limit(most).toPandas()
        return found["id"].to_numpy(np.int64), found["n"].to_numpy(float)

    return Frequencies(table(_WORD, max(2, WORD_SHARE * total), int(1 / WORD_SHARE)), table(_TOKEN, max(3, SHINGLE_SHARE * docs), FREQUENT_MOST), total)


def prefix_length(n: int, matches: int, threshold: tuple[int, int]) -> int:
    """Tokens of a set of n that must be looked at so that a similar set shares at least ``matches`` of them."""
    return min(n, n - -(-threshold[0] * n // threshold[1]) + matches)


def choose_matches(frequency: np.ndarray, n: int, threshold: tuple[int, int], most: int) -> int:
    """The number of shared tokens to ask for at least cost: tokens to send, list entries to read, candidates to verify.

    ``frequency`` covers the longest prefix of a set of ``n``. Signatures rule out most candidates of sets whose
    permitted difference is well below the half of the slots that unrelated sets differ in.
    """
    p, q = threshold
    apart = 2 * n * (q - p) / (p + q)
    verify = n * VERIFY_COST * (1 if apart > 0.4 * SIGNATURE_BITS else LEFT_BY_SIGNATURES)
    upto = np.cumsum(frequency - 1 + COMPANY)
    best, least = 1, None
    for m in range(1, most + 1):
        if n - -(-p * n // q) + m > n:
            break
        length = prefix_length(n, m, threshold)
        entries = upto[length - 1]
        cost = length + entries + entries / m * verify
        if least is None or cost < least:
            best, least = m, cost
    return best


_POSTING = pa.schema([("token", pa.int64()), ("node", pa.int64()), ("n", pa.int32()), ("matches", pa.int32())])
_POSTING_SQL = "token bigint, node bigint, n int, matches int"


def _prefixes(width: int, threshold: tuple[int, int], most: int, held):
    """Prefix tokens of every document that is the first of its set among the last _SETS_SEEN sets of this task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler, frequencies, seen = Shingler(width), held.value, set()
        parts: list[tuple] = []
        rows = 0

        def flush() -> pa.RecordBatch:
            sizes = [len(p[0]) for p in parts]
            repeat = lambda k, t: pa.array(np.repeat(np.array([p[k] for p in parts], t), sizes))
            return pa.RecordBatch.from_arrays([_signed(np.concatenate([p[0] for p in parts])), repeat(1, np.int64), repeat(2, np.int32), repeat(3, np.int32)], schema=_POSTING)

        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                words = shingler.words(text.as_py())
                if not len(words):
                    continue
                tokens = frequencies.ordered(words, shingler.sequences(words), width)
                mark = xxhash.xxh3_128_intdigest(tokens.tobytes())
                if mark in seen:  # this task has had the same set: it is linked through its fingerprint
                    continue
                if len(seen) >= _SETS_SEEN:
                    seen.clear()
                seen.add(mark)
                n = len(tokens)
                longest = prefix_length(n, most, threshold)
                matches = choose_matches(np.exp2((tokens[:longest] >> np.uint64(56)).astype(float)), n, threshold, most)
                length = prefix_length(n, matches, threshold)
                parts.append((tokens[:length], doc, n, matches))
                rows += length
                if rows > _ROWS:
                    yield flush()
                    parts, rows = [], 0
        if parts:
            yield flush()

    return run


def _texts(bits: np.ndarray):
    """Texts of the documents that the filter lets through; its size is fixed, its false hits are harmless."""
    held = np.frombuffer(bits, np.uint8)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            slot = _slot(np.array(batch.column(0).to_numpy(zero_copy_only=False), np.int64))
            yield batch.filter(pa.array(((held[slot >> 3] >> (slot & 7)) & 1).astype(bool)))

    return run


def _slot(ids: np.ndarray) -> np.ndarray:
    h = ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return ((h ^ (h >> np.uint64(29))) % np.uint64(_FILTER_BITS)).astype(np.int64)


def _mark_ids(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    schema = pa.schema([("byte", pa.int64()), ("bits", pa.int64())])
    marks = np.zeros(_FILTER_BITS // 8, np.uint8)
    for batch in batches:
        slot = _slot(batch.column(0).to_numpy(zero_copy_only=False))
        np.bitwise_or.at(marks, slot >> 3, (1 << (slot & 7)).astype(np.uint8))
    at = np.flatnonzero(marks)
    yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(marks[at].astype(np.int64))], schema=schema)


def _possible(threshold: tuple[int, int]):
    """Pairs whose sizes and parities don't rule out the threshold. Columns: x, y, sizes, parities."""
    schema = pa.schema([("x", pa.int64()), ("y", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            nx, ny = batch.column(2).to_numpy(), batch.column(3).to_numpy()
            # union >= (sum + difference) / 2 and common = (sum - difference) / 2
            a, b = batch.column(4), batch.column(5)
            good = np.zeros(batch.num_rows, bool)
            for i in range(batch.num_rows):
                both = int(nx[i]) + int(ny[i])
                apart = max(abs(int(nx[i]) - int(ny[i])), least_difference(a[i].as_py(), b[i].as_py()))
                good[i] = threshold[1] * (both - apart) >= threshold[0] * (both + apart)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(good)), batch.column(1).filter(pa.array(good))], schema=schema)

    return run


def _verify(width: int, threshold: tuple[int, int]):
    schema = pa.schema([("u", pa.int64()), ("v", pa.int64()), ("common", pa.int64()), ("either", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shingler = Shingler(width)
        last, last_text, own = None, None, None
        for batch in batches:
            out = []
            x, y = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for i in range(batch.num_rows):
                text = batch.column(2)[i].as_py()
                if x[i] != last or text != last_text:
                    last, last_text, own = x[i], text, shingler.set_of(text)
                other = shingler.set_of(batch.column(3)[i].as_py())
                both = len(np.intersect1d(own, other, assume_unique=True))
                union = len(own) + len(other) - both
                if both and threshold[1] * both >= threshold[0] * union:
                    out.append((x[i], y[i], both, union))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], schema=schema)

    return run


class JaccardJoin:
    """The join's phases over one table ``docs`` with BIGINT ``doc_id`` and ``text``."""

    def __init__(self, docs: DataFrame, width: int = SHINGLE, threshold: tuple[int, int] = THRESHOLD, most_matches: int = MOST_MATCHES):
        self.docs = docs.select(F.col("doc_id").cast("bigint"), F.col("text").cast("string"))
        self.named = self.docs.where("doc_id IS NOT NULL")
        self.width, self.threshold, self.most = width, threshold, most_matches
        self.spark = docs.sparkSession
        self.scanned = stage(self.docs.mapInArrow(lean(_scan(width, threshold)), _SCAN_SQL), "shingle-scan")
        self.sets = self.scanned.where("kind = 0").select(F.col("id").alias("doc_id"), "n", "f1", "f2", "parity", *_SIGNATURE)

    def class_edges(self) -> DataFrame:
        """Links of each document with the least id of its set."""
        usable = self.sets.where("n > 0 AND doc_id IS NOT NULL").select("f1", "f2", "doc_id")
        least = stage(usable.groupBy("f1", "f2").agg(F.min("doc_id").alias("v"), F.count(F.lit(1)).alias("c")).where("c > 1"), "shared-sets")
        return join_groups(usable, least, ["f1", "f2"], "c").where("doc_id <> v").select(F.col("doc_id").alias("u"), "v")

    def lists(self) -> DataFrame:
        """Prefix tokens that at least two documents have: token, node, n, matches."""
        held = self.spark.sparkContext.broadcast(_frequencies(self.scanned))
        made = stage(self.named.mapInArrow(lean(_prefixes(self.width, self.threshold, self.most, held)), _POSTING_SQL), "prefixes")
        several = made.groupBy("token").agg(F.min("node").alias("lead"), F.max("node").alias("last")).where("lead <> last").select("token")
        lists = stage(made.join(several, "token"), "prefix-lists")
        release(made)
        return lists

    def near(self, a: str, b: str):
        """Set sizes that can be similar at all."""
        return (F.least(a, b).cast("bigint") * self.threshold[1]) >= (F.greatest(a, b).cast("bigint") * self.threshold[0])

    def alike(self, a: str, b: str):
        """Signatures that don't rule out the threshold: the sets differ in at least as many tokens."""
        apart = sum(F.bit_count(F.col(f"{a}.{k}").bitwiseXOR(F.col(f"{b}.{k}"))) for k in _SIGNATURE)
        p, q = self.threshold
        return apart.cast("bigint") * (p + q) <= (F.col(f"{a}.n").cast("bigint") + F.col(f"{b}.n")) * (q - p)

    def verified(self, pairs: DataFrame) -> DataFrame:
        """u, v, common, either of the distinct ``pairs`` (x, y) that are similar.

        Parities of the sets, a few bytes each, rule out most pairs that aren't; texts are sent for the others only.
        """
        small = self.sets.where("n > 0 AND doc_id IS NOT NULL")
        sized = pairs.join(small.select(F.col("doc_id").alias("x"), F.col("n").alias("nx"), F.col("parity").alias("px")), "x").join(small.select(F.col("doc_id").alias("y"), F.col("n").alias("ny"), F.col("parity").alias("py")), "y")
        pairs = stage(sized.where(self.near("nx", "ny")).select("x", "y", "nx", "ny", "px", "py").mapInArrow(lean(_possible(self.threshold)), "x bigint, y bigint").distinct(), "possible-pairs")
        ids = pairs.select(F.col("x").alias("i")).union(pairs.select(F.col("y").alias("i")))
        marks = ids.mapInArrow(lean(_mark_ids), "byte bigint, bits bigint").groupBy("byte").agg(F.bit_or("bits").alias("bits")).toPandas()
        bits = np.zeros(_FILTER_BITS // 8, np.uint8)
        bits[marks["byte"].to_numpy(int)] = marks["bits"].to_numpy(int)
        texts = self.named.mapInArrow(lean(_texts(bits.tobytes())), "doc_id bigint, text string")
        first = pairs.join(texts.select(F.col("doc_id").alias("y"), F.col("text").alias("right")), "y")
        both = first.join(texts.select(F.col("doc_id").alias("x"), F.col("text").alias("left")), "x").select("x", "y", "left", "right")
        return both.mapInArrow(lean(_verify(self.width, self.threshold)), "u bigint, v bigint, common bigint, either bigint")

    def led(self, of: DataFrame, turn: int) -> DataFrame:
        """x, y: each document with one leader outside of its component, the one that leads most of its lists.

        A list is cut by bands of set size, as wide as similar sets can differ; bands and the order in which the first
        document of a band leads it change with ``turn``.
        """
        wide = math.log(self.threshold[1] / self.threshold[0])
        of = of.select("token", "node", "component", F.floor(F.log(F.col("n").cast("double")) / wide + turn / 2).cast("int").alias("band"))
        order = F.xxhash64("node", F.lit(turn)) if turn else F.lit(0).cast("bigint")
        first = of.groupBy("token", "band").agg(F.min(F.struct(order.alias("h"), F.col("node").alias("lead"), F.col("component").alias("lead_component"))).alias("f"), F.count(F.lit(1)).alias("c")).where("c > 1").drop("c")
        met = of.join(first, ["token", "band"]).where("component <> f.lead_component").groupBy("node", F.col("f.lead").alias("lead")).agg(F.count(F.lit(1)).alias("c"))
        best = met.groupBy("node").agg(F.max_by("lead", F.struct("c", "lead")).alias("lead"))
        return best.select(F.col("lead").alias("x"), F.col("node").alias("y"))

    def open_lists(self, lists: DataFrame, part: DataFrame) -> DataFrame:
        """Lists whose documents are in several components, with the documents' components."""
        of = lists.drop("component").join(part, "node", "left").withColumn("component", F.coalesce("component", "node"))
        ends = of.groupBy("token").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("token")
        return stage(of.join(ends, "token"), "open-lists")

    def shared(self, of: DataFrame) -> DataFrame:
        """x, y: documents of different components that share enough prefix tokens, and aren't ruled out by sizes and signatures.

        Of a run of tokens that follow each other in both documents' open lists only the first one makes a row. It counts
        as one match if the run ends there, and else as many as any document asks for, so no pair is lost.
        """
        # one row for a document and token: rows that share an id may have sets of several sizes
        signed = self.sets.where("n > 0 AND doc_id IS NOT NULL").select(F.col("doc_id").alias("node"), *_SIGNATURE, F.col("n").alias("whole"))
        of = of.join(signed, "node").where("n = whole").drop("whole")
        order = Window.partitionBy("node").orderBy("token")
        of = stage(of.select("*", F.lag("token").over(order).alias("before"), F.lead("token").over(order).alias("after")), "signed-lists")
        a, b = of.alias("a"), of.alias("b")
        starts = ~F.coalesce(F.col("a.before") == F.col("b.before"), F.lit(False))
        runs = a.join(b, (F.col("a.token") == F.col("b.token")) & (F.col("a.node") < F.col("b.node")) & (F.col("a.component") != F.col("b.component")) & starts & self.near("a.n", "b.n") & self.alike("a", "b"))
        longer = F.col("a.after") == F.col("b.after")
        counted = runs.groupBy(F.col("a.node").alias("x"), F.col("b.node").alias("y")).agg(F.sum(F.when(longer, self.most).otherwise(1)).alias("c"), F.min(F.least("a.matches", "b.matches")).alias("need"))
        found = stage(counted.where("c >= need").select("x", "y"), "open-pairs")
        release(of)
        return found

    def components(self) -> DataFrame:
        """node, component: links are all pairs at or above the threshold, though not all are listed."""
        links = stage(self.class_edges(), "links")
        # links with the least id of a set are stars, unless rows that share an id join them; the first contraction settles that
        stars = links.select(F.col("u").alias("node"), F.col("v").alias("component")).union(links.select(F.col("v").alias("node"), F.col("v").alias("component")))
        part = stage(stars.groupBy("node").agg(F.min("component").alias("component")), "components")
        of = self.lists()
        for turn in range(LEADER_TURNS):
            lists, of = of, self.open_lists(of, part)
            leading = stage(self.led(of, turn), "leader-pairs")
            found = stage(self.verified(leading).select("u", "v"), "links")
            release(lists, leading)
            if not turn or not found.isEmpty():
                before = links if not turn else part.select(F.col("node").alias("u"), F.col("component").alias("v"))
                part = stage(connected_components(before.union(found)), "components")
        lists, of = of, self.open_lists(of, part)
        rest = self.shared(of)
        release(lists, of)
        if rest.isEmpty():
            return part
        more = stage(self.verified(rest).select("u", "v"), "links")
        release(rest)
        if more.isEmpty():
            return part
        return connected_components(part.select(F.col("node").alias("u"), F.col("component").alias("v")).union(more))


def similar_documents(docs: DataFrame, width: int = SHINGLE, threshold: tuple[int, int] = THRESHOLD, most_matches: int = MOST_MATCHES) -> DataFrame:
    """One row per row of ``docs``: doc_id, n_shingles, component_id (least id reachable by links, itself included).

    Null, empty and wordless texts have no shingles and link with nothing; nor do rows without an id (their component is
    null). Rows that share an id are one node, linked when any of them is. Other columns are ignored. No rows give none.
    Shingles are compared by 64-bit hashes.
    """
    join = JaccardJoin(docs, width, threshold, most_matches)
    part = join.components().withColumnRenamed("node", "doc_id")
    return join.sets.join(part, "doc_id", "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component", "doc_id").alias("component_id"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similar_documents(read(spark, sf_dir, "documents"))
