"""Measures: rates, ratios, work per event, imbalance, sizes."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def timed(step: Callable[[], object]) -> tuple[object, float]:
    began = time.perf_counter()
    out = step()
    return out, time.perf_counter() - began


def repeat(n: int, step: Callable[[], object]) -> float:
    """Mean seconds of n runs."""
    return statistics.fmean(timed(step)[1] for _ in range(n))


def events_per_second(events: int, seconds: float) -> float:
    return events / max(seconds, 1e-9)


def overhead(rate: float, construct_only: float) -> float:
    """Share of the construction-only rate that is left with a live query."""
    return rate / max(construct_only, 1e-9)


def work_per_event(log, events: int) -> dict[str, float]:
    return {"messages": log.messages / max(events, 1), "accepted": log.accepted / max(events, 1), "rounds": len(log.rows)}


def edges_at(events: DataFrame, cuts: list[int]) -> DataFrame:
    """cut_id, events, pairs: the size of the graph at each cut, in one pass."""
    at = [F.struct(F.lit(i).cast("long").alias("cut_id"), F.lit(c).cast("long").alias("last")) for i, c in enumerate(cuts)]
    seen = events.groupBy("src", "dst", "seq").count().withColumn("c", F.explode(F.array(*at))).filter(F.col("seq") <= F.col("c.last"))
    per = seen.groupBy("c.cut_id", "src", "dst").agg(F.sum("count").alias("n"))
    return per.groupBy("cut_id").agg(F.sum("n").alias("events"), F.count(F.lit(1)).alias("pairs"))


def disk_bytes(df: DataFrame) -> int:
    """Bytes of the files that df reads, as the file system tells."""
    spark = df.sparkSession
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    sizes = 0
    for name in df.inputFiles():
        path = jvm.org.apache.hadoop.fs.Path(name)
        sizes += path.getFileSystem(conf).getFileStatus(path).getLen()
    return sizes


def dataset_stats(view: DataFrame) -> DataFrame:
    """events, pairs, vertices, max_degree of a view."""
    ends = view.select(F.explode(F.array("src", "dst")).alias("v"))
    per = ends.groupBy("v").agg(F.count(F.lit(1)).alias("d"))
    top = per.agg(F.count(F.lit(1)).alias("vertices"), F.max("d").alias("max_degree"))
    return view.agg(F.count(F.lit(1)).alias("events"), F.countDistinct("src", "dst").alias("pairs")).join(top)
