"""Global states at cuts.

A cut names the last event of every stream. Quiescent: events up to it are ingested and run out,
then the state is read. Versioned: all events run at once; a value carries the versions it holds
for. The state keeps one value per version, `prev` and `new` or one per cut, as an array; an
edge that came after a cut passes nothing on to that cut's value, whatever the message was
(edge_tags=False keeps the plain reading, in which only messages carry the tag).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livemono.operators import fixpoint
from livemono.operators.graph import LiveGraph, oriented
from livemono.operators.rules import MonotoneRule
from livemono.plans.lineage import written


def cut_positions(streams: DataFrame, cut_seq: int) -> DataFrame:
    """stream_id, last_pos of the last event of each stream up to a moment. streams: stream_id, pos, seq."""
    return streams.filter(F.col("seq") <= cut_seq).groupBy("stream_id").agg(F.max("pos").alias("last_pos"))


def tag_versions(events: DataFrame, cuts: DataFrame) -> DataFrame:
    """events (stream_id, pos) with version 0 up to the stream's cut, 1 after. The cut table has one row per stream; Spark
    broadcasts it if its size is known to be small."""
    return events.join(cuts, "stream_id", "left").withColumn("version", F.when(F.col("pos") <= F.coalesce("last_pos", F.lit(-1)), 0).otherwise(1)).drop("last_pos")


def quiescent(graph: LiveGraph, events: DataFrame, cut_seq: int) -> DataFrame:
    graph.ingest(events.filter(F.col("seq") <= cut_seq))
    return graph.state()


def series(rule: MonotoneRule, events: DataFrame, cuts: list[int], source: int | None = None, directed: bool = False, hops: int = 2) -> DataFrame:
    """cut_id, v, value for K cuts in one run: one value per cut moves together, an edge serves the cuts it lies before.

    events need seq; for stream cuts, see versioned()."""
    version = F.lit(0)
    for c in cuts:
        version = version + F.when(F.col("seq") > c, 1).otherwise(0)
    tagged = events.withColumn("version", version)
    return _many(rule, tagged, len(cuts), source, directed, hops)


def versioned(rule: MonotoneRule, events: DataFrame, source: int | None = None, directed: bool = False, hops: int = 2) -> DataFrame:
    """cut_id 0 (prev) and 1 (new) of events tagged version 0 or 1."""
    return _many(rule, events, 2, source, directed, hops)


def _many(rule: MonotoneRule, tagged: DataFrame, k: int, source: int | None, directed: bool, hops: int) -> DataFrame:
    """K rules in one state, the i-th on edges of version <= i."""
    name = [f"x{i}" for i in range(k)]
    rules = [MonotoneRule(n, rule.dtype, _bounded(rule, i), rule.merge, rule.better, rule.joined, rule.seed, rule.start) for i, n in enumerate(name)]
    # the version rides in seq: an edge's version decides for which cuts it counts
    edges = written(oriented(tagged, directed, "version").groupBy("src", "dst", "version").agg(F.min("weight").alias("weight")).withColumnRenamed("version", "seq"), "tagged-edges")
    ends = edges.select(F.col("src").alias("v"), "seq").unionByName(edges.select(F.col("dst").alias("v"), "seq"))
    known = written(ends.groupBy("v").agg(F.min("seq").alias("since")), "tagged-vertices")
    spark = tagged.sparkSession
    sources = spark.createDataFrame([(source, *[rule.start] * k)], "v long, " + ", ".join(f"{n} long" for n in name)) if source is not None else None
    state = fixpoint.start_state(known, rules, sources)
    state = fixpoint.run(state, edges, rules, hops=hops)
    rows = F.explode(F.array(*[F.struct(F.lit(i).cast("long").alias("cut_id"), F.col(n).alias(rule.name)) for i, n in enumerate(name)])).alias("x")
    out = state.join(known, "v").select("v", "since", rows).select("x.cut_id", "v", f"x.{rule.name}", "since")
    return out.filter(F.col(rule.name).isNotNull() & ((F.col("since") <= F.col("cut_id")) | F.lit(source is not None))).drop("since")


def _bounded(rule: MonotoneRule, i: int):
    return lambda x, w, q: F.when(q <= i, rule.along(x, w, q))
