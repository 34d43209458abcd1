"""Layouts and streams: inserts, degrees, hubs apart, ownership, balance, stream splits and orders."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livemono.functions.ids import md5_long, owner
from livemono.operators.graph import oriented
from livemono.plans.lineage import numbered, numbered_within


def insert_edges(edges: DataFrame, delta: DataFrame) -> DataFrame:
    """Edges after a delta: per pair the least weight and first event; inserting twice changes nothing."""
    return edges.unionByName(delta).groupBy("src", "dst").agg(F.min("weight").alias("weight"), F.min("seq").alias("seq"))


def degrees(events: DataFrame, distinct: bool = False) -> DataFrame:
    """v, degree: events at a vertex (add 1, delete -1 where events have op), or its distinct neighbours. A loop counts once."""
    sign = F.when(F.col("op") == "del", -1).otherwise(1) if "op" in events.columns else F.lit(1)
    ends = events.select(F.explode(F.when(F.col("src") == F.col("dst"), F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("o")))).otherwise(F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("o")), F.struct(F.col("dst").alias("v"), F.col("src").alias("o"))))).alias("e"), sign.alias("s"))
    if distinct:
        return ends.select("e.v", "e.o").distinct().groupBy("v").agg(F.count(F.lit(1)).alias("degree"))
    return ends.groupBy("e.v").agg(F.sum("s").cast("long").alias("degree"))


def degree_trigger(events: DataFrame, threshold: int) -> DataFrame:
    """v, seq of the event at which a degree first exceeds the threshold."""
    ends = events.select("seq", F.explode(F.array_distinct(F.array("src", "dst"))).alias("v"))
    return numbered_within(ends, "v", "seq", "n").filter(F.col("n") == threshold + 1).select("v", "seq")


def degree_aware(edges: DataFrame, hub_threshold: int, salts: int = 16) -> tuple[DataFrame, DataFrame]:
    """(lists, hubs): low-degree vertices as one row of neighbours, hubs as rows dealt over salts."""
    degree = edges.groupBy("src").agg(F.count(F.lit(1)).alias("degree"))
    known = edges.join(degree, "src")
    lists = known.filter(F.col("degree") <= hub_threshold).groupBy("src").agg(F.sort_array(F.collect_list(F.struct("dst", "weight", "seq"))).alias("out"))
    hubs = known.filter(F.col("degree") > hub_threshold).withColumn("salt", F.pmod(F.xxhash64("dst"), F.lit(salts)).cast("int")).drop("degree")
    return lists, hubs


def from_layout(lists: DataFrame, hubs: DataFrame) -> DataFrame:
    return lists.select("src", F.explode("out").alias("o")).select("src", "o.dst", "o.weight", "o.seq").unionByName(hubs.select("src", "dst", "weight", "seq"))


def owners(vertices: DataFrame, ranks: int) -> DataFrame:
    return vertices.select("v", owner(F.col("v"), ranks).alias("rank"))


def balance(events: DataFrame, ranks: int) -> DataFrame:
    """rank, vertices, edges: what each of the ranks would own, edges with their source."""
    edges = oriented(events)
    per = edges.groupBy("src").agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy(owner(F.col("src"), ranks).alias("rank")).agg(F.count(F.lit(1)).alias("vertices"), F.sum("n").cast("long").alias("edges"))


def imbalance(per_rank: DataFrame) -> DataFrame:
    """Largest over mean, in thousandths."""
    share = lambda c: (F.max(c) * 1000 / F.avg(c)).cast("long").alias(f"{c}_imbalance")
    return per_rank.agg(share("vertices"), share("edges"))


def split_streams(events: DataFrame, n: int, mode: str = "hash") -> DataFrame:
    """events with stream_id and pos (the order inside the stream)."""
    stream = {"hash": F.pmod(md5_long(F.col("src").cast("string")), F.lit(n)), "round_robin": F.pmod(F.col("seq"), F.lit(n)), "random": F.pmod(md5_long(F.concat(F.lit("s"), F.col("seq").cast("string"))), F.lit(n))}[mode]
    return numbered_within(events.withColumn("stream_id", stream.cast("int")), "stream_id", "seq", "pos")


def randomise(events: DataFrame, seed: int) -> DataFrame:
    """events with `place`, a pseudo-random key to order by, the same in any engine."""
    return events.withColumn("place", F.md5(F.concat_ws(":", F.lit(seed), F.col("seq")).cast("binary")))


def shuffled(events: DataFrame, seed: int) -> DataFrame:
    """events in a pseudo-random order, as a new seq."""
    return numbered(randomise(events, seed).drop("seq"), "place", "src", "dst").drop("place")


def sources_inside(labels: DataFrame, k: int) -> list[int]:
    """k vertices of the largest component (v, label), in the order of their md5: the same in any engine."""
    top = labels.groupBy("label").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "label").first()
    inside = labels.filter(F.col("label") == top["label"]) if top else labels.limit(0)
    return [r["v"] for r in inside.orderBy(md5_long(F.col("v").cast("string")), "v").limit(k).collect()]


def expand_vertex_events(vertex_events: DataFrame, edges: DataFrame) -> DataFrame:
    """Removal of a vertex as removals of its edges. vertex_events: v, seq, op. Two joins by key, one for each end."""
    gone = vertex_events.filter("op = 'del'").select("v", F.col("seq").alias("_seq"))
    at = lambda end: edges.join(gone.withColumnRenamed("v", end), end).select(F.col("_seq").alias("seq"), "src", "dst", "weight", F.lit("del").alias("op"))
    return at("src").unionByName(at("dst")).distinct()


def interleave(streams: DataFrame, seed: int) -> DataFrame:
    """streams (stream_id, pos, ...) in one legal order, as a new seq: every stream keeps its own, and how fast each goes
    is drawn from the seed."""
    speed = F.pmod(md5_long(F.concat_ws(":", F.lit("speed"), F.lit(seed), "stream_id")), F.lit(97)) + 3
    return numbered(streams.drop("seq").withColumn("_at", F.col("pos") * speed), "_at", "stream_id", "pos").drop("_at")
