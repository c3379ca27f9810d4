"""The pipeline's stages against plain Python on a small table."""

from collections import Counter

import corpus_pipeline as pipeline
from densecore.llm import block_naming, packing, tables, toxicity
from densecore.session import collect_garbage
from densecore.storage import stage as packing_stage


def test_stages_keep_what_they_should(spark):
    sf = "/root/testdata/sf0.001"
    docs = tables.read(spark, sf, "documents")
    columns = docs.columns
    clean = pipeline.drop_toxic(spark, docs, sf)
    assert clean.columns == columns
    model = toxicity.train(docs.where(tables.id_remainder("doc_id", 5) != 0), tables.read(spark, sf, "labels"))
    assert clean.count() == toxicity.predict(docs, model).where("predicted = 0").count()

    from pyspark.sql import functions as F

    doubled = docs.union(docs.limit(9))
    once = pipeline.drop_copies(spark, doubled, sf)
    texts = Counter(r.t for r in docs.select(block_naming.normalised(F.col("text")).alias("t")).collect())
    kept = once.select("doc_id", block_naming.normalised(F.col("text")).alias("t")).collect()
    assert once.columns == columns and sorted(r.t for r in kept) == sorted(texts)

    far = pipeline.drop_near_copies(spark, once, sf)
    from tests.llm.test_operators import brute_components

    rows = [(r.doc_id, r.text) for r in once.collect()]
    want = brute_components(rows, pipeline.SHINGLE, pipeline.THRESHOLD)
    assert sorted(r.doc_id for r in far.collect()) == sorted(i for i, (_, c) in want.items() if c == i)

    mixed = pipeline.mix_sources(spark, far, sf)
    assert mixed.columns == columns
    pieces = pipeline.pack_sequences(spark, mixed, sf).collect()
    copies = Counter(r.doc_id for r in mixed.collect())
    tokens = {}
    encoder = packing.Encoder(packing.tokenizer_path())
    for r in mixed.dropDuplicates(["doc_id"]).collect():
        tokens[r.doc_id] = len(encoder.encode(r.text or "")) // 4 + 1
    held = Counter()
    for p in pieces:
        held[p.doc_id] += p.length
    assert held == Counter({i: n * tokens[i] for i, n in copies.items()})


def test_packing_holds_little_of_long_texts_at_once(spark, monkeypatch):
    """Batches and row groups are bounded by bytes, heaps are narrowed before each pass, and the pieces are whole."""
    import glob

    import pyarrow as pa
    import pyarrow.parquet as pq
    from pyspark.sql import functions as F

    def sizes(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([batch.nbytes])], names=["size"])

    # words that don't repeat: row groups are bounded by their bytes as written
    words = F.transform(F.sequence(F.lit(1), F.lit(600)), lambda k: F.sha2(F.concat_ws("/", "id", k), 256))
    docs = spark.range(0, 400, 1, 1).select(F.col("id").alias("doc_id"), F.array_join(words, " ").alias("text"))
    with tables.small_batches(spark, packing._BATCH_ROWS, packing._BATCH_BYTES):
        assert max(r.size for r in docs.mapInArrow(sizes, "size bigint").collect()) < 2 * packing._BATCH_BYTES

    staged, asked = [], []
    monkeypatch.setattr(packing, "stage", lambda *a: staged.append(packing_stage(*a)) or staged[-1])
    monkeypatch.setattr(packing, "collect_garbage", lambda s: asked.append(collect_garbage(s)))
    pieces = packing.packed_digest(docs)
    groups = [m.row_group(k).total_byte_size for f in glob.glob(f"{staged[0]._densecore_path.removeprefix('file:')}/*.parquet") for m in [pq.read_metadata(f)] for k in range(m.num_row_groups)]
    assert len(groups) > 1 and max(groups) <= 3 * packing._GROUP_BYTES
    assert len(asked) == 2 and min(asked) == spark.sparkContext.defaultParallelism
    got = pieces.groupBy("doc_id").agg(F.sum("length").alias("n"), F.max("doc_tokens").alias("total")).collect()
    assert len(got) == 400 and all(r.n == r.total for r in got)


def test_packing_collects_between_parts_and_counts_without_ids(spark, monkeypatch):
    """Pass two keeps heaps small: small row groups, a collection where a part of the stream begins, totals without the ids."""
    import glob

    import pyarrow.parquet as pq
    from pyspark.sql import functions as F

    words = F.transform(F.sequence(F.lit(1), F.lit(900)), lambda k: F.sha2(F.concat_ws("/", "id", k), 256))
    docs = spark.range(0, 120, 1, 1).select(F.col("id").alias("doc_id"), F.array_join(words, " ").alias("text"))
    staged = []
    monkeypatch.setattr(packing, "stage", lambda *a: staged.append(packing_stage(*a)) or staged[-1])
    pieces = packing.packed_digest(docs)
    plan = pieces._jdf.queryExecution().optimizedPlan().toString()
    assert "java.lang.System, gc" in plan and "octet_length" not in plan
    files = glob.glob(f"{staged[0]._densecore_path.removeprefix('file:')}/*.parquet")
    groups = [m.row_group(k).total_byte_size for f in files for m in [pq.read_metadata(f)] for k in range(m.num_row_groups)]
    assert len(groups) > 3 and max(groups) < 6_000_000
    # the stream is gapless: every sequence but the last is full
    rows = sorted((r.sequence_id, r.offset, r.length) for r in pieces.collect())
    assert [s * 1024 + o for s, o, _ in rows] == [0, *(s * 1024 + o + n for s, o, n in rows[:-1])]
