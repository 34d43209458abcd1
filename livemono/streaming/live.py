"""Live maintenance on Structured Streaming, and streaming operators around it."""

from __future__ import annotations

import time
from collections.abc import Iterator

import pandas as pd
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from livemono.operators.graph import LiveGraph
from livemono.plans.lineage import shared_dir, shared_path, written


class LiveStream:
    """Feeds each micro-batch to a LiveGraph; a batch counts once, whatever is run again.

    After every batch a manifest of the graph's tables, which lie on the shared folder, is committed; `restore` goes
    on from the last one, sources that are not due yet included. Without a commit it starts as the graph was given."""

    COMMIT = "batch long, manifest string"

    def __init__(self, graph: LiveGraph, path: str):
        self.graph, self.path, self.done = graph, path, -1

    def batch(self, rows: DataFrame, batch_id: int) -> None:
        if batch_id <= self.done:
            return
        self.graph.ingest(written(rows.select(*[c for c in ("seq", "src", "dst", "weight", "op") if c in rows.columns]), "batch"))
        self.save(batch_id)
        self.done = batch_id

    def save(self, batch_id: int) -> None:
        self.graph.spark.createDataFrame([(batch_id, self.graph.manifest())], self.COMMIT).coalesce(1).write.mode("append").parquet(f"{self.path}/commits")

    def restore(self) -> LiveStream:
        try:
            last = self.graph.spark.read.schema(self.COMMIT).parquet(f"{self.path}/commits").orderBy(F.desc("batch")).first()
        except AnalysisException:  # nothing has been committed yet
            return self
        self.graph.resume(last["manifest"])
        self.done = last["batch"]
        return self

    def run(self, stream: DataFrame, checkpoint: str) -> LiveStream:
        q = stream.writeStream.foreachBatch(self.batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
        q.awaitTermination()
        return self


def as_files(rows: DataFrame, label: str) -> str:
    """rows (with `file`) as files for a file stream, one after the other, so that the source (which goes by age) sees them in
    order; inside a file they lie shuffled."""
    path = shared_path(rows.sparkSession, label)
    for i in sorted(r["file"] for r in rows.select("file").distinct().collect()):
        part = rows.filter(F.col("file") == i).drop("file")
        part.coalesce(1).sortWithinPartitions(F.md5(F.col(part.columns[0]).cast("string").cast("binary"))).write.mode("append").parquet(path)
        time.sleep(0.05)
    return path


def late_flags(stream: DataFrame) -> DataFrame:
    """Rows of a stream with `late`: older (ts) than the newest of all batches before theirs. A batch that is run again
    overwrites its own rows and reads the newest from those before it."""
    spark, base = stream.sparkSession, shared_path(stream.sparkSession, "late")
    schema = T.StructType([*stream.schema.fields, T.StructField("late", T.BooleanType())])

    def step(rows: DataFrame, batch_id: int) -> None:
        newest = None
        if batch_id:
            before = spark.read.schema(schema).parquet(*[f"{base}/out/{i}" for i in range(batch_id)])
            newest = before.agg(F.max("ts")).first()[0]
        flag = F.lit(False) if newest is None else F.col("ts") < F.lit(newest)
        rows.withColumn("late", F.coalesce(flag, F.lit(False))).write.mode("overwrite").parquet(f"{base}/out/{batch_id}")

    stream.writeStream.foreachBatch(step).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(schema).option("recursiveFileLookup", "true").parquet(f"{base}/out")


def stream_of(spark: SparkSession, path: str, schema, files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over all there is and return what it wrote (append) or its last complete result."""
    import uuid

    spark = stream.sparkSession
    base = f"{shared_dir(spark)}/livemono/stream-{uuid.uuid4().hex[:12]}"
    if mode == "append":
        q = stream.writeStream.format("parquet").option("path", f"{base}/out").option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{base}/out")

    def keep(rows: DataFrame, batch_id: int) -> None:
        rows.write.mode("overwrite").parquet(f"{base}/out")

    q = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{base}/checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out")


def stateful_degree(stream: DataFrame, threshold: int) -> DataFrame:
    """v, degree, seq rows when a vertex's running degree first exceeds the threshold: local state per key, kept by Spark."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n = state.get[0] if state.exists else 0
        out = []
        rows = pd.concat(list(batches))
        for q in sorted(rows["seq"]):
            n += 1
            if n == threshold + 1:
                out.append((key[0], n, int(q)))
        state.update((n,))
        yield pd.DataFrame(out, columns=["v", "degree", "seq"])

    ends = stream.select("seq", F.explode(F.array_distinct(F.array("src", "dst"))).alias("v"))
    return ends.groupBy("v").applyInPandasWithState(step, "v long, degree long, seq long", "n long", "append", GroupStateTimeout.NoTimeout)
