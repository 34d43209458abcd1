"""From raw documents to packed sequences: toxicity, line dedup, near-dedup, substring dedup, packing.

Every stage reads all that its predecessor kept, written as Parquet in the shared folder. All but
the last return the columns of documents, with text and n_chars as the stage leaves them.
"""

from __future__ import annotations

import functools
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livemono.llm import linededup, neardup, packing, substrings, toxicity
from livemono.llm.common import stored, table

#: SQL cannot express the classifier, the forest or the fitted plan; the tests hold the stages against brute force.
ORACLE_SQL = None
#: Rows of documents that a task hands to Python at once, at most. A batch is held several times over outside the executor's
#: heap and once in the worker, and memory grown for one stage stays for those that follow.
BATCH_ROWS = 1000


def short_batches(stage: Callable[..., DataFrame]) -> Callable[..., DataFrame]:
    """stage, in a session whose batches have at most BATCH_ROWS rows; results do not depend on it."""

    @functools.wraps(stage)
    def run(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        name = "spark.sql.execution.arrow.maxRecordsPerBatch"
        if not 0 < int(spark.conf.get(name)) <= BATCH_ROWS:
            spark.conf.set(name, BATCH_ROWS)
        return stage(spark, docs, sf_dir)

    return run


def _as_documents(out: DataFrame, docs: DataFrame) -> DataFrame:
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)


@short_batches
def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier marks toxic go."""
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    marked = toxicity.score(docs, model, docs.columns, ("__lm_score", "__lm_predicted"))
    return marked.filter("__lm_predicted = 0").select(*docs.columns)


@short_batches
def drop_boilerplate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines that too many documents of a source share go; every document stays."""
    return _as_documents(linededup.drop_boilerplate_lines(docs), docs)


@short_batches
def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates the document with the least doc_id stays."""
    keyed = docs.withColumn("__lm_key", neardup.row_key(docs))
    found = neardup.near_duplicates(keyed.select(F.col("__lm_key").alias("doc_id"), "text"))
    gone = found.filter(~F.col("kept")).select(F.col("doc_id").alias("__lm_key")).distinct()
    return keyed.join(gone, "__lm_key", "left_anti").select(*docs.columns)


@short_batches
def drop_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Words that an earlier document's windows hold go; every document stays, with what is left."""
    return _as_documents(substrings.drop_repeats(docs), docs)


@short_batches
def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents, placed in sequences."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_boilerplate),
    ("near_dedup", drop_near_duplicates),
    ("substring_dedup", drop_repeated_passages),
    ("packing", pack_sequences),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages on documents; the result is the last one's."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
