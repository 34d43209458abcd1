"""What the pipeline's tasks hold beside the executor's heap, which has two Python workers and 40 % of an executor's memory."""

import corpus_pipeline
import numpy as np
import pyarrow as pa
import zstandard
from conftest import DATA
from pyspark.sql import functions as F

from livemono.llm import substrings

ROWS = "spark.sql.execution.arrow.maxRecordsPerBatch"


def test_super_kmers_hold_words_once():
    rng = np.random.default_rng(3)
    texts = [" ".join(f"word{x}" for x in rng.integers(0, 5000, 400)).encode() for _ in range(500)]
    data, off = np.frombuffer(b"".join(texts), np.uint8), np.concatenate(([0], np.cumsum([len(t) for t in texts])))
    k = substrings.SuperKmers(data, off, 64)
    held = sum(x.nbytes for x in vars(k).values())
    assert held < 2 * len(data), held / len(data)  # 3.4 with every super-k-mer's own string


def test_nothing_is_lost_where_texts_are_sent_one_by_one(monkeypatch):
    sent = []
    monkeypatch.setattr(substrings, "GATHER", 1)

    class Docs:
        def mapInArrow(self, run, kinds):
            for i in range(6):
                ids = pa.array([i])
                sent.extend(run([pa.RecordBatch.from_pydict({"doc_id": ids, "row": ids, "text": [" ".join(f"w{j}" for j in range(40 * i))]})]))

    substrings.super_kmers(Docs(), 4)
    opened = zstandard.ZstdDecompressor().decompress
    doc = np.concatenate([substrings.windows_of(opened, b)[2] for part in sent for b in part.column("block").to_pylist()])
    assert np.bincount(doc, minlength=6).tolist() == [max(0, 40 * i - substrings.WINDOW + 1) for i in range(6)]


def test_stages_hand_over_short_batches(spark):
    docs = spark.read.parquet(f"{DATA}/documents.parquet")
    many = docs.crossJoin(F.broadcast(spark.range(12).select(F.col("id").alias("copy")))).coalesce(1)

    def sizes(batches):
        for b in batches:
            yield pa.RecordBatch.from_pydict({"n": pa.array([len(b)], pa.int64())})

    before = spark.conf.get(ROWS)
    try:
        spark.conf.set(ROWS, 10_000)
        for _, stage in corpus_pipeline.STAGES[1:2]:
            stage(spark, docs, DATA)
        got = [r.n for r in many.mapInArrow(sizes, "n long").collect()]
        assert sum(got) == 12 * docs.count() and max(got) <= 1000, got
        spark.conf.set(ROWS, 300)
        corpus_pipeline.drop_boilerplate(spark, docs, DATA)
        assert spark.conf.get(ROWS) == "300"  # a lower bound of the session's own stays
    finally:
        spark.conf.set(ROWS, before)


def test_stages_do_not_depend_on_the_batches(spark, monkeypatch):
    docs = spark.read.parquet(f"{DATA}/documents.parquet")
    before, got = spark.conf.get(ROWS), []
    try:
        for rows in (10_000, 7):
            spark.conf.set(ROWS, 10_000)
            monkeypatch.setattr(corpus_pipeline, "BATCH_ROWS", rows)
            got.append([sorted(map(repr, stage(spark, docs, DATA).collect())) for _, stage in corpus_pipeline.STAGES[:4]])
    finally:
        spark.conf.set(ROWS, before)
    assert got[0] == got[1]
