"""Shared plumbing: tables, the folder all executors share, and lineage cuts."""

from __future__ import annotations

import atexit
import ctypes
import gc
import shutil
import sys
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from livemono.plans.ship import ship


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table, through Spark's reader only (the path may be in any store that Spark reads)."""
    return ship(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir of the session.

    Only where the session names none (tests in local mode) a temporary folder is used and
    removed at exit.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        kept = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = kept.get() if kept.isDefined() else None
    if not found:
        found = f"file://{tempfile.mkdtemp(prefix='livemono-')}"
        atexit.register(shutil.rmtree, found.removeprefix("file://"), ignore_errors=True)
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def fresh_dir(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/livemono/{label}-{uuid.uuid4().hex[:12]}"


def stored(df: DataFrame, label: str) -> DataFrame:
    """Write df to the shared folder and read it back: the lineage ends here, and a lost
    executor costs no recomputation of what stands above."""
    spark = df.sparkSession
    path = fresh_dir(spark, label)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


#: Stands for a null doc_id where a file format has none; the least long, which no document may have as its id.
NO_ID = -(1 << 63)


def id_of(df: DataFrame) -> Column:
    """doc_id as long, null as NO_ID."""
    return F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID))


def text_of(df: DataFrame, text: str = "text") -> Column:
    """The text column as string, null as the empty text."""
    return F.coalesce(F.col(text).cast("string"), F.lit(""))


def lean(run: Callable[[Iterator], Iterator], encodes: bool = False) -> Callable[[Iterator], Iterator]:
    """run, the function of a task, leaving its Python worker small. Workers serve one stage after another and keep what
    they hold: so tasks that do not encode let go of tokenizers that earlier ones loaded into this worker (a later task
    loads them again), and every task ends by giving freed memory back to the system."""

    def task(batches: Iterator) -> Iterator:
        if not encodes:
            forget()
        try:
            yield from run(batches)
        finally:
            give_back()

    return task


def forget() -> None:
    """Drop the tokenizers that this process has loaded."""
    held = [f for m in ("tokens", "bpe") for f in vars(sys.modules.get(f"livemono.llm.{m}", object)).values() if hasattr(f, "cache_clear") and f.cache_info().currsize]
    for f in held:
        f.cache_clear()
    if held:
        gc.collect()
        give_back()


def give_back() -> None:
    """Return freed memory to the system, where the C library can."""
    pa.default_memory_pool().release_unused()
    if trim := getattr(ctypes.CDLL(None), "malloc_trim", None):
        trim(0)
