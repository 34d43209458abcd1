"""Histories: every strict improvement of every vertex, with the event that caused it.

The state of a vertex is its front of (seq, value) pairs, none of which another beats in both;
along an edge a pair becomes (the later of its and the edge's event, the rule's next value).
One table answers every cut: the value at a cut is that of the last pair not after it.
Parallel edges stay apart where weights count: a later, lighter one belongs to the history.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from livemono.operators.fixpoint import FOLD, RunLog
from livemono.operators.graph import lightest
from livemono.operators.rules import MonotoneRule
from livemono.plans.lineage import written, written_counting


MOST_CUTS = 1000


def front(pairs: DataFrame, value: str) -> DataFrame:
    """Pairs (v, seq, value, fresh) without those that an earlier event had reached as well; of equal pairs an old one stays."""
    one = pairs.groupBy("v", "seq").agg(F.min(F.struct(value, "fresh")).alias("p")).select("v", "seq", f"p.{value}", "p.fresh")
    before = Window.partitionBy("v").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    best = F.min(value).over(before)
    return one.withColumn("_b", best).filter(F.col("_b").isNull() | (F.col(value) < F.col("_b"))).drop("_b")


def event_edges(edges: DataFrame, weighted: bool) -> DataFrame:
    """Per ordered pair the edges that matter to a history: the first, or those lighter than all before."""
    if not weighted:
        return edges.groupBy("src", "dst").agg(F.min("seq").alias("seq"), F.lit(1).cast("long").alias("weight"))
    named = edges.select(F.struct("src", "dst").alias("v"), "seq", "weight", F.lit(False).alias("fresh"))
    return front(named, "weight").select("v.src", "v.dst", "seq", "weight")


def timeline(rule: MonotoneRule, edges: DataFrame, sources: list[tuple[int, int]] | None, log: RunLog | None = None, weighted: bool = False, hops: int = 1) -> DataFrame:
    """v, seq, value of every improvement; sources: (vertex, event from which it counts), or None for rules with a seed, whose
    vertices hold it from their first event on. Least-wins rules only; `flows` and `mask_history` serve sets of sources."""
    spark, value = edges.sparkSession, rule.name
    log = log if log is not None else RunLog()
    over = written(event_edges(edges, weighted).select(F.col("src").alias("_src"), F.col("dst").alias("_dst"), F.col("seq").alias("_seq"), F.col("weight").alias("_weight")), "history-edges")
    if sources is None:
        own = over.groupBy(F.col("_src").alias("v")).agg(F.min("_seq").alias("seq"))
        begin = own.select("v", "seq", rule.seed(F.col("v")).cast("long").alias(value), F.lit(True).alias("fresh"))
    else:
        begin = spark.createDataFrame([(v, q, rule.start, True) for v, q in sources], f"v long, seq long, {value} long, fresh boolean")
    state = written(begin, "history")
    while True:
        sent, out = state.filter("fresh"), None
        for _ in range(hops):
            sent = sent.join(over, F.col("v") == F.col("_src")).select(F.col("_dst").alias("v"), F.greatest("seq", "_seq").alias("seq"), rule.along(F.col(value), F.col("_weight"), F.col("_seq")).alias(value), F.lit(True).alias("fresh"))
            out = sent if out is None else out.unionByName(sent)
        state, n = written_counting(front(state.withColumn("fresh", F.lit(False)).unionByName(out), value), "history", accepted=F.col("fresh"))
        log.add("history", n["accepted"], n["accepted"])
        if not n["accepted"]:
            return state.drop("fresh")


def flows(rule: MonotoneRule, edges: DataFrame, sources: list[int], log: RunLog | None = None) -> DataFrame:
    """source (its place in the list), v, value: independent flows in one state keyed by source and vertex. Least-wins rules."""
    value = rule.name
    log = log if log is not None else RunLog()
    over = written(lightest(edges).select(F.col("src").alias("_src"), F.col("dst").alias("_dst"), F.col("weight").alias("_weight"), F.col("seq").alias("_seq")), "flow-edges")
    front = edges.sparkSession.createDataFrame([(i, v, rule.start) for i, v in enumerate(sources)], f"source long, v long, {value} long")
    parts = [front]
    best = lambda rows: rows.groupBy("source", "v").agg(F.min(value).alias(value))
    while True:
        sent = front.join(over, F.col("v") == F.col("_src")).select("source", F.col("_dst").alias("v"), rule.along(F.col(value), F.col("_weight"), F.col("_seq")).alias(value))
        known = best(reduce(DataFrame.unionByName, parts)).withColumnRenamed(value, "_old")
        new = best(sent).join(known, ["source", "v"], "left").filter(F.col("_old").isNull() | rule.better(F.col(value), F.col("_old"))).drop("_old")
        front, n = written_counting(new, "flow", accepted=F.lit(1))
        log.add("flow", n["accepted"], n["accepted"])
        if not n["accepted"]:
            return best(reduce(DataFrame.unionByName, parts))
        parts.append(front)
        if len(parts) >= FOLD:
            parts = [written(best(reduce(DataFrame.unionByName, parts)), "flows")]


def mask_history(first: DataFrame) -> DataFrame:
    """v, seq, mask: how a vertex's set of sources grew. first: source, v, seq of the first connection, at most 63 sources."""
    got = first.groupBy("v", "seq").agg(F.bit_or(F.expr("shiftleft(1L, cast(source as int))")).alias("bits"))
    grown = Window.partitionBy("v").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0)  # at most a row per source
    return got.select("v", "seq", F.bit_or("bits").over(grown).alias("mask"))


def at_cuts(history: DataFrame, cuts: DataFrame, value: str) -> DataFrame:
    """cut_id, v, value: the state at each cut (cut_id, last_seq). The cuts travel as one literal array, so they are few: more
    than MOST_CUTS are refused, and as_of answers for any number of points."""
    rows = cuts.limit(MOST_CUTS + 1).collect()
    if len(rows) > MOST_CUTS:
        raise ValueError(f"more than {MOST_CUTS} cuts; as_of takes any number")
    every = F.array(*[F.struct(F.lit(r["cut_id"]).cast("long").alias("cut_id"), F.lit(r["last_seq"]).cast("long").alias("last")) for r in rows])
    if not rows:
        return history.limit(0).select(F.lit(0).cast("long").alias("cut_id"), "v", value)
    seen = history.withColumn("c", F.explode(F.filter(every, lambda c: c["last"] >= F.col("seq"))))
    return seen.groupBy("c.cut_id", "v").agg(F.min(value).alias(value))


def when(history: DataFrame, value: str, most: int) -> DataFrame:
    """v, seq: the event at which a vertex's value first was at most `most`."""
    return history.filter(F.col(value) <= most).groupBy("v").agg(F.min("seq").alias("seq"))


def as_of(points: DataFrame, history: DataFrame, value: str) -> DataFrame:
    """points (v, at) with the value each vertex had at that event: one sorted pass over both, no range join."""
    left = points.select("v", F.col("at").alias("seq"), F.lit(1).alias("_k"), F.lit(None).cast("long").alias(value))
    both = left.unionByName(history.select("v", "seq", F.lit(0).alias("_k"), value))
    w = Window.partitionBy("v").orderBy("seq", "_k").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(w)).filter("_k = 1").select("v", F.col("seq").alias("at"), value)


@dataclass(frozen=True)
class Trigger:
    """A named condition on a vertex's own value. `reads` names what the condition looks at."""

    name: str
    condition: Callable[[Column], Column]
    reads: tuple[str, ...] = ("own",)

    def validate(self) -> Trigger:
        """Local state can only answer for its own vertex; what needs others is to be accumulated at one (all_connected)."""
        if set(self.reads) - {"own"}:
            raise ValueError(f"{self.name} reads {', '.join(self.reads)}: a condition on other vertices needs an accumulating query, such as all_connected")
        return self


def audit(fired: DataFrame, now: DataFrame, value: str, condition: Callable[[Column], Column]) -> DataFrame:
    """fired, repeated, false, missed: trigger rows held against the state they speak of."""
    both = fired.groupBy("v").agg(F.count(F.lit(1)).alias("n")).join(now.select("v", condition(F.col(value)).alias("met")), "v", "full_outer")
    count = lambda c: F.sum(F.coalesce(c.cast("long"), F.lit(0))).cast("long")
    return both.agg(count(F.col("n")).alias("fired"), count(F.col("n") > 1).alias("repeated"), count(F.col("n").isNotNull() & ~F.coalesce("met", F.lit(False))).alias("false"), count(F.col("n").isNull() & F.col("met")).alias("missed"))


def fire(history: DataFrame, value: str, name: str, condition) -> DataFrame:
    """Trigger rows (trigger, v, value, seq): the first improvement that meets a condition monotone in the value. Once per vertex, never false."""
    met = history.filter(condition(F.col(value)))
    return met.groupBy("v").agg(F.min(F.struct("seq", value)).alias("x")).select(F.lit(name).alias("trigger"), "v", f"x.{value}", "x.seq")


def all_connected(first: DataFrame, targets: DataFrame) -> DataFrame:
    """seq at which the last of all targets (v) was reached; null while one is not. first: v, seq."""
    both = targets.distinct().join(first, "v", "left")
    return both.agg(F.when(F.count("seq") == F.count(F.lit(1)), F.max("seq")).alias("seq"))


def first_of(spark: SparkSession, view: DataFrame) -> int:
    return view.filter("seq = 1").first()["src"]
