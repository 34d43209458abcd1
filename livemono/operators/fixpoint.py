"""The semi-naive loop: only what improved in a round goes out in the next.

A state is a base, with a row for every known vertex (values null where nothing has come yet), and
parts of changed rows above it; as values only ever move one way, the value of a vertex is the merge
of all its rows. A round is one job: the frontier meets the edges, messages are combined before the
shuffle, looked up in the state, and only the rows that improved are written, which are the next
frontier; the written rows are the cut of lineage. Where messages are few, Spark broadcasts them and
the base is scanned, neither shuffled nor sorted. After FOLD rounds the parts are folded into one.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from livemono.operators.rules import MonotoneRule
from livemono.plans.lineage import written, written_at, written_counting

MAX_ROUNDS = 100_000
#: Parts of changed rows that are looked up one by one before they are folded into one.
FOLD = 12


@dataclass
class RunLog:
    """Per round: messages sent (counted before they are combined), rows written because they improved."""

    rows: list[tuple[str, int, int, int]] = field(default_factory=list)

    def add(self, stage: str, messages: int, accepted: int) -> None:
        self.rows.append((stage, len(self.rows) + 1, messages, accepted))

    @property
    def messages(self) -> int:
        return sum(r[2] for r in self.rows)

    @property
    def accepted(self) -> int:
        return sum(r[3] for r in self.rows)

    def frame(self, spark) -> DataFrame:
        return spark.createDataFrame(self.rows, "stage string, round int, messages long, accepted long")


def messages(frontier: DataFrame, edges: DataFrame | list[DataFrame], rules: list[MonotoneRule]) -> DataFrame:
    """frontier (v, values) over edges (src, dst, weight, seq) → target, one combined value per rule and _sent, the messages it
    got. Edges may be several tables: each is joined in its own way, so that bucketed ones stay where they lie."""
    sent = []
    for part in edges if isinstance(edges, list) else [edges]:
        over = part.select(F.col("src").alias("_src"), F.col("dst").alias("_dst"), F.col("weight").alias("_weight"), F.col("seq").alias("_seq"))
        sent.append(frontier.join(over, F.col("v") == F.col("_src")).select(F.col("_dst").alias("v"), *[F.when(F.col(r.name).isNotNull(), r.along(F.col(r.name), F.col("_weight"), F.col("_seq"))).alias(r.name) for r in rules], F.lit(1).cast("long").alias("_sent")))
    return combine(reduce(DataFrame.unionByName, sent), rules)


def combine(sent: DataFrame, rules: list[MonotoneRule]) -> DataFrame:
    count = [F.sum("_sent").alias("_sent")] if "_sent" in sent.columns else []
    return sent.groupBy("v").agg(*[r.merge(F.col(r.name)).alias(r.name) for r in rules], *count)


def newest(changed: list[DataFrame], rules: list[MonotoneRule]) -> DataFrame | None:
    """v and the values that parts of changed rows come to; written parts are read as one."""
    if not changed:
        return None
    names = ["v", *[r.name for r in rules]]
    paths = [p for p in map(written_at, changed) if p]
    rows = [c.select(*names) for c in changed if not written_at(c)]
    if paths:
        schema = next(c for c in changed if written_at(c)).select(*names).schema
        rows.append(changed[0].sparkSession.read.schema(schema).parquet(*paths))
    return combine(reduce(DataFrame.unionByName, rows), rules)


def overlay(base: DataFrame, changed: list[DataFrame], rules: list[MonotoneRule]) -> DataFrame:
    """v and values of a state: the base with what parts of changed rows say."""
    names = [r.name for r in rules]
    new = newest(changed, rules)
    if new is None:
        return base.select("v", *names)
    new = new.select("v", *[F.col(n).alias(f"_{n}") for n in names])
    return base.select("v", *names).join(new, "v", "left").select("v", *[F.coalesce(f"_{n}", n).alias(n) for n in names])


def improvements(arrived: DataFrame, base: DataFrame, changed: list[DataFrame], rules: list[MonotoneRule], label: str) -> tuple[DataFrame, int, int]:
    """The rows (v, values) of a state that messages improve, written; messages, and how many rows. Targets meet the base
    first, so that few messages are broadcast to its scan."""
    both = arrived.join(base.select("v", *[F.col(r.name).alias(f"_{r.name}") for r in rules]), "v")
    own = {r.name: F.col(f"_{r.name}") for r in rules}
    new = newest(changed, rules)
    if new is not None:
        both = both.join(new.select("v", *[F.col(r.name).alias(f"_new_{r.name}") for r in rules]), "v", "left")
        own = {n: F.coalesce(F.col(f"_new_{n}"), x) for n, x in own.items()}
    better = {r.name: F.col(r.name).isNotNull() & (own[r.name].isNull() | r.better(F.col(r.name), own[r.name])) for r in rules}
    values = [F.when(better[r.name], r.joined(own[r.name], F.col(r.name))).otherwise(own[r.name]).alias(r.name) for r in rules]
    some = reduce(Column.__or__, better.values())
    sent = F.col("_sent") if "_sent" in arrived.columns else F.lit(1).cast("long")
    out = both.select("v", *values, F.coalesce(some, F.lit(False)).alias("_some"), sent.alias("_sent"))
    rows, n = written_counting(out, label, keep="_some", only=["v", *own], accepted=F.col("_some"), messages=F.col("_sent"))
    return rows, n["messages"], n["accepted"]


def settle(base: DataFrame, changed: list[DataFrame], frontier: DataFrame, edges: DataFrame | list[DataFrame], rules: list[MonotoneRule], log: RunLog, stage: str = "run", hops: int = 1, max_rounds: int = MAX_ROUNDS) -> list[DataFrame]:
    """Propagate from the frontier until nothing improves; → the written parts of rows that changed.

    hops: how many steps one job takes before it looks at the state; more of them help where
    paths are long and thin."""
    mine: list[DataFrame] = []
    for _ in range(max_rounds):
        steps = [messages(frontier, edges, rules)]
        for _ in range(hops - 1):
            steps.append(messages(steps[-1], edges, rules))
        arrived = steps[0] if hops == 1 else combine(reduce(DataFrame.unionByName, steps), rules)
        frontier, n, accepted = improvements(arrived, base, [*changed, *mine], rules, stage)
        log.add(stage, n, accepted)
        if not accepted:
            return mine
        mine.append(frontier)
        if len(mine) >= FOLD:
            mine = [written(combine(reduce(DataFrame.unionByName, mine), rules), "folded")]
    raise RuntimeError(f"no fixpoint after {max_rounds} rounds")


def accept(state: DataFrame, arrived: DataFrame, rules: list[MonotoneRule], label: str) -> tuple[DataFrame, int, int]:
    """State after messages (with `fresh`: improved just now), messages, improved."""
    new = arrived.select("v", *[F.col(r.name).alias(f"_{r.name}") for r in rules])
    improved = {r.name: F.col(f"_{r.name}").isNotNull() & (F.col(r.name).isNull() | r.better(F.col(f"_{r.name}"), F.col(r.name))) for r in rules}
    values = [F.when(improved[r.name], r.joined(F.col(r.name), F.col(f"_{r.name}"))).otherwise(F.col(r.name)).alias(r.name) for r in rules]
    some = reduce(Column.__or__, improved.values())
    came = reduce(Column.__or__, [F.col(f"_{r.name}").isNotNull() for r in rules])
    out = state.drop("fresh").join(new, "v", "left").select("v", *values, F.coalesce(some, F.lit(False)).alias("fresh"), F.coalesce(came, F.lit(False)).alias("_came"))
    counted, n = written_counting(out, label, accepted=F.col("fresh"), messages=F.col("_came"))
    return counted.drop("_came"), n["messages"], n["accepted"]


def run(state: DataFrame, edges: DataFrame, rules: list[MonotoneRule], log: RunLog | None = None, stage: str = "run", hops: int = 1, max_rounds: int = MAX_ROUNDS) -> DataFrame:
    """State (v, values) after propagation from the rows that are `fresh` until nothing improves."""
    log = log if log is not None else RunLog()
    changed = settle(state, [], state.filter("fresh").drop("fresh"), edges, rules, log, stage, hops, max_rounds)
    return written(overlay(state, changed, rules), "state") if changed else state.drop("fresh")


def run_with_cache(state: DataFrame, edges: DataFrame, rule: MonotoneRule, log: RunLog | None = None, max_rounds: int = MAX_ROUNDS) -> DataFrame:
    """As run, for one rule on edges that lie both ways, with what each edge's source last heard from its other end.

    A message that would not beat what was heard is dropped before the shuffle. The cache rewrites
    the edges each round, so it pays where messages cost more than edges (hubs), not in general."""
    log = log if log is not None else RunLog()
    known = edges.withColumn("heard", F.lit(None).cast(rule.dtype))
    for _ in range(max_rounds):
        front = state.filter("fresh").select(F.col("v").alias("_v"), F.col(rule.name).alias("_x"))
        heard = known.join(front, F.col("dst") == F.col("_v"), "left").select("src", "dst", "weight", "seq", F.coalesce("_x", "heard").alias("heard"))
        offer = rule.along(F.col("_x"), F.col("weight"), F.col("seq"))
        sent = known.join(front, F.col("src") == F.col("_v")).filter(F.col("heard").isNull() | rule.better(offer, F.col("heard"))).select(F.col("dst").alias("v"), offer.alias(rule.name))
        arrived = combine(sent, [rule])
        state, n, accepted = accept(state, arrived, [rule], "cached")
        log.add("cached", n, accepted)
        if not accepted:
            return state
        known = written(heard, "heard")
    raise RuntimeError(f"no fixpoint after {max_rounds} rounds")


def start_state(vertices: DataFrame, rules: list[MonotoneRule], sources: DataFrame | None = None) -> DataFrame:
    """v → state with seeds; sources: v and a value per rule that has sources."""
    base = vertices.select("v", *[(r.seed(F.col("v")) if r.seed else F.lit(None)).cast(r.dtype).alias(r.name) for r in rules])
    if sources is not None:
        own = [r for r in rules if r.name in sources.columns]
        given = sources.select("v", *[F.col(r.name).alias(f"_{r.name}") for r in own])
        base = base.join(given, "v", "left").select("v", *[F.coalesce(F.col(f"_{r.name}"), F.col(r.name)).alias(r.name) if r in own else F.col(r.name) for r in rules])
    known = reduce(Column.__or__, [F.col(r.name).isNotNull() for r in rules])
    return written(base.withColumn("fresh", known), "state")
