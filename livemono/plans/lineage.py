"""Written tables as cuts of lineage: what an iteration builds on survives lost executors."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session, or a temporary folder where it is unset (local tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        kept = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = kept.get() if kept.isDefined() else None
    if not found:
        found = f"file://{tempfile.mkdtemp(prefix='livemono-')}"
        atexit.register(shutil.rmtree, found.removeprefix("file://"), ignore_errors=True)
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def written(df: DataFrame, label: str, path: str = "") -> DataFrame:
    path = path or shared_path(df.sparkSession, label)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._written_at = path
    return out


def written_at(df: DataFrame) -> str:
    """Where a table that `written` gave lies; empty for any other."""
    return df.__dict__.get("_written_at", "")


def shared_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/livemono/{label}-{uuid.uuid4().hex[:12]}"


def bucketed(df: DataFrame, label: str, buckets: int) -> str:
    """df as a table on the shared folder, bucketed by src and sorted: a join by src needs no shuffle of it. → its name."""
    name = f"{label}_{uuid.uuid4().hex[:12]}"
    df.repartition(buckets, "src").write.bucketBy(buckets, "src").sortBy("src", "dst").option("path", shared_path(df.sparkSession, label)).saveAsTable(name)
    return name


def written_counting(df: DataFrame, label: str, keep: str | None = None, only: list[str] | None = None, path: str = "", greatest: str = "", **counts) -> tuple[DataFrame, dict[str, int]]:
    """As written, with sums (and the greatest of a column) taken in the same job. keep, only: a condition that written rows
    meet, and their columns; sums are over all rows."""
    seen = Observation(label)
    more = [F.max(greatest).alias("greatest")] if greatest else []
    out = df.observe(seen, *[F.coalesce(F.sum(c.cast("long")), F.lit(0)).alias(k) for k, c in counts.items()], *more)
    out = out.filter(keep) if keep else out
    return written(out.select(*only) if only else out, label, path), seen.get


def numbered(rows: DataFrame, *order: str | Column) -> DataFrame:
    """rows with seq = place in the given total order, from 1, without a window over the whole: a range partition sorts, each
    partition numbers its rows, and the partitions' running counts, one row per partition, are added."""
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ordered = rows.repartitionByRange(parts, *order).sortWithinPartitions(*order)
    local = written(ordered.select("*", F.monotonically_increasing_id().alias("_m")), "numbered")
    part, row = F.shiftright("_m", 33), F.col("_m").bitwiseAND((1 << 33) - 1)
    counts = local.groupBy(part.alias("_p")).agg(F.count(F.lit(1)).alias("_n"))
    before = Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)  # one row per partition
    base = counts.select("_p", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_b"))
    return local.withColumn("_p", part).join(F.broadcast(base), "_p").withColumn("seq", F.col("_b") + row + 1).drop("_m", "_p", "_b")


def numbered_within(rows: DataFrame, key: str, order: str, name: str) -> DataFrame:
    """rows with their place among those of equal key, from 1. A key of any number of rows is spread over partitions: only each
    partition's count per key, at most one row for each, is added up in a window."""
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ordered = rows.repartitionByRange(parts, key, order).sortWithinPartitions(key, order)
    local = written(ordered.select("*", F.monotonically_increasing_id().alias("_m")), "numbered")
    part = F.shiftright("_m", 33)
    counts = local.groupBy(F.col(key).alias("_k"), part.alias("_p")).agg(F.count(F.lit(1)).alias("_n"), F.min("_m").alias("_first"))
    before = Window.partitionBy("_k").orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select("_k", "_p", "_first", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_b"))
    placed = local.withColumn("_q", part).join(base, F.col(key).eqNullSafe(F.col("_k")) & (F.col("_q") == F.col("_p")))
    return placed.withColumn(name, F.col("_b") + F.col("_m") - F.col("_first") + 1).select(*rows.columns, name)


_memo: dict[tuple, DataFrame] = {}


def once(spark: SparkSession, key: tuple, make) -> DataFrame:
    """A written table kept for the life of the application."""
    full = (spark.sparkContext.applicationId, *key)
    if full not in _memo:
        _memo[full] = written(make(), str(key[-1]))
    return _memo[full]
