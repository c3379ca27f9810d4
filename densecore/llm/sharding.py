"""Operator 10: reproducible shuffle into shards by a Feistel permutation of global row numbers.

A row's number n in a total order of the rows is mapped to p = pi(n), where pi is a keyed bijection of
[0, N): alternating modular additions on the two digits of n in a mixed-radix domain of a * b >= N
points, walked again while the result falls outside [0, N). Shard p mod S and slot p div S follow from
p alone, so any row's place can be computed from its number, and counts differ by at most one.

Only DataFrame functions are used. Numbers come from one range shuffle of the key columns.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from densecore.llm.tables import read
from densecore.plans.ordering import with_row_number

ROUNDS = 4
#: The domain has less than sqrt(N) + 1 points too many, so the share of rows that take k walks falls as N ** (-k / 2).
MAX_WALKS = 24
PRIME = 2_147_483_647  # keeps every product of the round function below 2 ** 63


def round_keys(seed: int) -> list[tuple[int, int, int]]:
    """Three keys below PRIME for each round, from the seed."""
    keys = []
    for r in range(ROUNDS):
        digest = hashlib.sha256(f"feistel/{seed}/{r}".encode()).digest()
        keys.append(tuple(int.from_bytes(digest[i : i + 8], "big") % (PRIME - 1) + 1 for i in (0, 8, 16)))
    return keys


def domain(rows: int) -> tuple[int, int]:
    """(a, b) with a * b >= rows and less than a points too many."""
    a = max(1, int(max(rows, 1) ** 0.5))
    while a * a < rows:
        a += 1
    return a, max(1, -(-rows // a))


def _steps(n: Column, a: int, b: int, seed: int) -> Column:
    """One pass of the permutation over [0, a * b), as an expression that shares its inner values through structs."""
    state = F.struct(F.floor(n / b).cast("bigint").alias("l"), (n % b).alias("r"))
    keys = F.array(*[F.struct(*[F.lit(v).cast("bigint").alias(k) for k, v in zip("xyz", key, strict=True)]) for key in round_keys(seed)])

    def one(s: Column, k: Column) -> Column:
        # the lambda's arguments are bound once, so the right digit's mix reuses the new left digit
        left = F.transform(F.array(s), lambda v: (v["l"] + _mixed_by(v["r"], k)) % a)
        return F.transform(left, lambda v: F.struct(v.alias("l"), ((s["r"] + _mixed_by(v, k)) % b).alias("r")))[0]

    end = F.aggregate(keys, state, one)
    return end["l"] * b + end["r"]


def _mixed_by(value: Column, key: Column) -> Column:
    first = F.transform(F.array((value % PRIME * key["x"] + key["y"]) % PRIME), lambda v: F.struct(v.alias("v"), ((v * v + key["z"]) % PRIME).alias("w")))
    return F.transform(first, lambda p: (p["w"] * p["v"] + key["y"]) % PRIME)[0]


def permuted(number: Column, rows: int, seed: int) -> Column:
    """pi(number) over [0, rows), walking at most MAX_WALKS times and failing loudly beyond that."""
    a, b = domain(rows)
    walk = F.aggregate(
        F.sequence(F.lit(1), F.lit(MAX_WALKS)),
        _steps(number, a, b, seed),
        lambda p, _: F.when(p < rows, p).otherwise(_steps(p, a, b, seed)),
    )
    return F.when(walk < rows, walk).otherwise(F.raise_error(F.lit("cycle walk too long: choose another seed")).cast("bigint"))


def shard_rows(df: DataFrame, keys: list[str], shards: int = 8, seed: int = 11) -> DataFrame:
    """``df`` with ``row_number``, ``position``, ``shard`` (INT) and ``slot`` (BIGINT, gapless from 0 in each shard).

    ``keys`` is the total order that numbers the rows; nulls come first. Rows that agree in all of ``keys`` are
    interchangeable. An empty table gives no rows. Columns of ``df`` with the four names above are replaced.
    """
    if shards < 1:
        raise ValueError("shards must be positive")
    df = df.drop("row_number", "position", "shard", "slot")
    numbered = with_row_number(df, [F.col(k).asc_nulls_first() for k in keys], "row_number", "sharding")
    rows = numbered.count()
    placed = numbered.withColumn("position", permuted(F.col("row_number"), max(rows, 1), seed))
    return placed.withColumn("shard", (F.col("position") % shards).cast("int")).withColumn("slot", F.floor(F.col("position") / shards).cast("bigint"))


def digest(docs: DataFrame) -> DataFrame:
    """doc_id, size (UTF-8 bytes plus 1) and text_crc32; null text counts as empty."""
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select("doc_id", (F.octet_length(text).cast("bigint") + 1).alias("size"), F.crc32(F.encode(text, "utf-8")).alias("text_crc32"))


def _pass_sql(rows: str, seed: int) -> str:
    """One pass of the permutation over ``rows``, which has p, a, b and columns to keep (number, total, walks)."""
    sql = f"SELECT number, total, walks, a, b, p // b AS l, p % b AS r FROM ({rows})"
    for x, y, z in round_keys(seed):
        for end, other, base in (("l", "r", "a"), ("r", "l", "b")):
            sql = f"SELECT *, ({other} % {PRIME} * {x} + {y}) % {PRIME} AS v FROM ({sql})"
            sql = f"SELECT * EXCLUDE (v), (((v * v + {z}) % {PRIME}) * v + {y}) % {PRIME} AS mix FROM ({sql})"
            sql = f"SELECT number, total, walks, a, b, ({end} + mix) % {base} AS {end}, {other} FROM ({sql})"
    return f"SELECT number, total, walks + 1 AS walks, a, b, l * b + r AS p FROM ({sql})"


def oracle(shards: int = 8, seed: int = 11) -> str:
    """The query as DuckDB SQL: row numbers by a window, walks by recursion, checksums by a table made from the polynomial."""
    return f"""
WITH RECURSIVE steps AS (
  SELECT list_transform(range(256), lambda i: list_reduce(range(8), lambda c, k: CASE WHEN c & 1 = 1 THEN xor(3988292384, c >> 1) ELSE c >> 1 END, i)) AS t
), own AS (
  SELECT doc_id, strlen(coalesce(text, '')) + 1 AS size,
    xor(list_reduce(list_transform(regexp_extract_all(hex(encode(coalesce(text, ''))), '..'), lambda h: ('0x' || h)::BIGINT),
      lambda c, byte: xor(c >> 8, t[(xor(c, byte) & 255) + 1]), 4294967295::BIGINT), 4294967295::BIGINT) AS text_crc32
  FROM documents, steps
), numbered AS (
  SELECT *, row_number() OVER (ORDER BY doc_id NULLS FIRST, size, text_crc32) - 1 AS number FROM own
), domain AS (
  SELECT total, a, (total + a - 1) // a AS b FROM (SELECT count(*) AS total, greatest(1, ceil(sqrt(count(*)))::BIGINT) AS a FROM documents)
), walk AS (
  SELECT number, total, 0::BIGINT AS walks, a, b, number AS p FROM numbered, domain
  UNION ALL
  {_pass_sql("SELECT * FROM walk WHERE walks = 0 OR p >= total", seed)}
)
SELECT doc_id, size::BIGINT AS size, text_crc32::BIGINT AS text_crc32, 'rows' AS law, (p % {shards})::INTEGER AS shard, (p // {shards})::BIGINT AS slot, NULL::INTEGER AS grown_shard
FROM numbered JOIN (SELECT number, p FROM walk WHERE walks > 0 AND p < total) USING (number)
"""


ORACLE = oracle()


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in 8 shards under the law ``rows``: counts at most one apart.

    Places follow from row numbers alone. Equal texts aren't kept together: a group may hold a third of all rows, and
    shards that took such a group whole could not have counts at most one apart.
    The texts stay at the scan: only id, size and checksum are shuffled.
    """
    placed = shard_rows(digest(read(spark, sf_dir, "documents")), ["doc_id", "size", "text_crc32"])
    return placed.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
