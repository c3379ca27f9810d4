"""Index maintenance under a stream of edge updates, and stream operators around it."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from densecore.index import store
from densecore.maintain import batch as maintain

UPDATE = "u bigint, v bigint, op string, t timestamp, seq bigint"


def last_operations(updates: DataFrame) -> DataFrame:
    """Of each edge's operations in a batch the last by (t, seq): u, v, op."""
    return updates.groupBy("u", "v").agg(F.max_by("op", F.struct("t", "seq")).alias("op"))


def commit_batch(updates: DataFrame, batch_id: int, root: str) -> None:
    """Maintain the latest version of the index at ``root`` and commit it as version ``batch_id + 1``.

    A batch that is committed already is skipped, so a replay changes nothing. The index lives in the store, not in the
    stream's state: it is global.
    """
    spark = updates.sparkSession
    version = batch_id + 1
    if version in store.versions(spark, root):
        return
    index = store.load(spark, root)
    index, _ = maintain.apply(index, last_operations(updates))
    store.save(index, root, version)


def maintain_stream(updates: DataFrame, root: str, checkpoint: str, trigger: dict | None = None) -> StreamingQuery:
    """Start maintenance of the index at ``root`` (version 0 must exist) under a stream of ``UPDATE`` rows."""
    writer = updates.writeStream.foreachBatch(lambda df, k: commit_batch(df, k, root)).option("checkpointLocation", checkpoint)
    return writer.trigger(**(trigger or {"availableNow": True})).start()


def read_updates(spark: SparkSession, path: str, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(UPDATE).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def once_within(updates: DataFrame, watermark: str) -> DataFrame:
    """Updates once each within the watermark; repeats in it are dropped by the stream's state."""
    return updates.withWatermark("t", watermark).dropDuplicatesWithinWatermark(["u", "v", "op", "seq"])


def live_degrees(updates: DataFrame) -> DataFrame:
    """``id, degree`` of left nodes as the stream goes, from per-node state: the node's present neighbours.

    A node's state is bounded by its degree; for hubs count in ``foreachBatch`` instead.
    """

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        here = set(state.get[0]) if state.exists else set()
        for batch in batches:
            for v, op in batch.sort_values(["t", "seq"])[["v", "op"]].itertuples(index=False):
                (here.add if op == "+" else here.discard)(int(v))
        state.update((sorted(here),))
        yield pd.DataFrame({"id": [key[0]], "degree": [len(here)]})

    return updates.groupBy("u").applyInPandasWithState(step, "id bigint, degree bigint", "nbrs array<bigint>", "update", GroupStateTimeout.NoTimeout)


def windowed_activity(events: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    """Events and distinct users by window; works on streams (with a watermark on ``ts``) and tables alike."""
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.groupBy(window, "event_type").agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").alias("from_ts"), "event_type", "n")


def sessions(events: DataFrame, gap: str) -> DataFrame:
    return events.groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("session_window.start").alias("from_ts"), F.col("session_window.end").alias("to_ts"), "n")


def sliding_updates(edges: DataFrame, days: int) -> DataFrame:
    """A sliding-window graph as updates: every dated edge ``u, v, t`` arrives at t and expires ``days`` later."""
    come = edges.select("u", "v", F.lit("+").alias("op"), "t")
    gone = edges.select("u", "v", F.lit("-").alias("op"), (F.col("t") + F.make_dt_interval(F.lit(days))).alias("t"))
    return come.union(gone).withColumn("seq", F.when(F.col("op") == "-", 0).otherwise(1).cast("bigint"))


def paired_updates(updates: DataFrame, within: str = "1 day") -> DataFrame:
    """Stream-stream join: insertions with a deletion of the same edge within an interval, which need not be applied."""
    plus = updates.where("op = '+'").select("u", "v", F.col("t").alias("t_plus")).withWatermark("t_plus", within)
    minus = updates.where("op = '-'").select(F.col("u").alias("u2"), F.col("v").alias("v2"), F.col("t").alias("t_minus")).withWatermark("t_minus", within)
    return plus.join(minus, F.expr(f"u = u2 AND v = v2 AND t_minus >= t_plus AND t_minus <= t_plus + INTERVAL {within}")).select("u", "v", "t_plus", "t_minus")
