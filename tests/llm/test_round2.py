"""What the second round of findings asked of the training-data operators."""

import tracemalloc

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from cadence.llm import jaccard, quality, suffix_dedup


def test_texts_are_read_by_one_worker_and_not_shuffled(spark):
    docs = spark.createDataFrame([(i, f"text number {i} of a plain kind", "en", "a") for i in range(40)], "doc_id long, text string, lang string, source string")
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(20)], "doc_id long, quality int, toxic int")
    plan = quality.keep_good(docs, labels)._jdf.queryExecution().sparkPlan().toString()
    assert plan.count("MapInArrow") == 1 and "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan


def test_parts_that_no_set_can_be_near_are_not_met(spark):
    rows = [(1, 10, 10, 1, 70, 0, 0, 0, 0), (1, 20, 20, 2, 70, -1, 7, 0, 0), (1, 21, 20, 2, 72, -1, 5, 0, 0), (1, 30, 30, 3, 70, 0, 1, 0, 0), (1, 31, 30, 3, 70, 0, 2, 0, 0), (1, 32, 30, 3, 200, 0, 4, 0, 0)]
    df = spark.createDataFrame(rows, "token long, key long, part long, m long, n long, p0 long, p1 long, p2 long, p3 long")
    met = {(r["key"], r["of"]) for r in jaccard._meets(df).collect()}
    assert met == {(10, 30)}  # 64 cells of part 20 differ from all others, and 70 + 72 allow 20


def test_one_shard_of_anchors_is_small():
    rng = np.random.default_rng(5)
    size = suffix_dedup.SHARD_BYTES
    sent = pa.RecordBatch.from_arrays([pa.array([0]), pa.array([0]), pa.array([rng.integers(97, 123, size, np.uint8).tobytes().decode()])], names=["uid", "ord", "text"])
    batches = list(suffix_dedup._send([sent], 1, 50))
    tracemalloc.start()
    list(suffix_dedup._meet(batches))
    assert tracemalloc.get_traced_memory()[1] < 64 << 20
    tracemalloc.stop()


def test_toxic_chance_beside_the_verdict(spark):
    from cadence.llm import toxic_words

    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.001/{t}.parquet") for t in ("documents", "labels"))
    lexicon = toxic_words.train(docs, labels, "doc_id", "text", quality.SAMPLE)
    apart = {r[0]: r[1] for r in toxic_words.judged(docs.select("doc_id", "text"), lexicon, "text").select("doc_id", "p_toxic").collect()}
    both = {r[0]: r[1] for r in quality.quality(docs, labels).select("doc_id", F.col("p_toxic")).collect()}
    assert both == apart


def test_one_worker_encodes_and_decodes_in_the_pipeline(spark):
    import corpus_pipeline

    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    out = corpus_pipeline.as_pieces(spark, docs, "/root/testdata/sf0.001")
    assert out._jdf.queryExecution().sparkPlan().toString().count("MapInArrow") == 1
    assert out.select("doc_id", "text").exceptAll(docs.select("doc_id", "text")).isEmpty() and out.count() == docs.count()


def test_shingles_of_many_texts_take_little_memory():
    rng = np.random.default_rng(3)
    texts = [" ".join(map(str, rng.integers(0, 10**6, 900))) for _ in range(600)]
    part = pa.RecordBatch.from_arrays([pa.array(texts)], names=["text"])
    jaccard._sets(part, 0)
    tracemalloc.start()
    h, edge = jaccard._sets(part, 0)
    assert tracemalloc.get_traced_memory()[1] < 64 << 20
    tracemalloc.stop()
    for k in (0, 1, 599):
        one, _ = jaccard._sets(part.slice(k, 1), 0)
        assert (h[edge[k] : edge[k + 1]] == one).all()


def test_sets_of_one_passage_are_told_apart_at_a_token(spark):
    rng = np.random.default_rng(7)
    passage = rng.integers(0, 1 << 63, 220, np.uint64)
    sets = [np.sort(np.concatenate([passage, rng.integers(0, 1 << 63, 110, np.uint64)]) * np.uint64(2)) for _ in range(20)]
    sets.append(np.sort(np.concatenate([sets[0][:310], rng.integers(0, 1 << 63, 10, np.uint64)])))  # links with the first
    size = np.array([len(s) for s in sets])
    cells = jaccard._cells(np.concatenate(sets), size)
    batch = pa.RecordBatch.from_arrays([pa.array(range(21)), pa.array(size), cells], names=["key", "n", "cells"])
    rows = [(1, r["key"], r["key"], 1, *list(r.values())[1:]) for b in jaccard._narrow([batch]) for r in b.to_pylist()]
    df = spark.createDataFrame(rows, f"token long, key long, part long, m long, n long, {', '.join(f'{c} long' for c in jaccard.P)}")
    assert [{r["key"], r["only"]} for r in jaccard._meets(df).collect()] == [{0, 20}]  # 190 cases of 220 differences, where 94 are allowed


def test_edges_and_anchors_are_worked_on_some_at_a_time():
    rng = np.random.default_rng(11)
    n = 20_000
    context = [rng.integers(97, 123, 84, np.uint8).tobytes() for _ in range(n)]
    context[1::2] = context[::2]  # every second one has all strings of the one before
    ids = pa.array(range(n))
    rows = pa.RecordBatch.from_arrays([pa.array(np.arange(n) // 2), ids, ids, pa.array([34] * n, pa.int32()), pa.array([34] * n, pa.int32()), pa.array(context)], names=["grp", "uid", "ord", "pos", "lft", "ctx"])
    text = pa.RecordBatch.from_arrays([pa.array([k for k in range(32)]), pa.array([k for k in range(32)]), pa.array([rng.integers(97, 123, 1 << 17, np.uint8).tobytes().decode() for _ in range(32)])], names=["uid", "ord", "text"])
    tracemalloc.start()
    found = {tuple(r.values()) for b in suffix_dedup._edges([rows], 50) for r in b.to_pylist()}
    edges = tracemalloc.get_traced_memory()[1]
    tracemalloc.reset_peak()
    list(suffix_dedup._send([text], 8, 50))
    sent = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert found == {(k, 0, 84) for k in range(1, n, 2)}
    assert edges < 64 << 20 and sent < 64 << 20, (edges >> 20, sent >> 20)


def test_anchors_are_dealt_to_all_shards_alike():
    rng = np.random.default_rng(13)
    text = pa.RecordBatch.from_arrays([pa.array(range(8)), pa.array(range(8)), pa.array([rng.integers(97, 123, 1 << 16, np.uint8).tobytes().decode() for _ in range(8)])], names=["uid", "ord", "text"])
    count = np.zeros(64, int)
    for batch in suffix_dedup._send([text], 64, 50):
        for shard, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            count[shard] += len(suffix_dedup._unpack(blob)[0])
    assert count.max() < 1.5 * count.mean() and count.min() > 0.5 * count.mean(), count
