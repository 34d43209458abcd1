"""Deletes: what breaks monotonicity, repaired by generations, by cutting the tree, or by starting over.

Deletes name events (seq); where another event of the same pair remains, the pair stays joined
by its lightest. States carry the deterministic parent (least id).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livemono.functions.ids import md5_long
from livemono.operators import fixpoint
from livemono.operators.graph import lightest, oriented
from livemono.operators.rules import MonotoneRule
from livemono.operators.static_graph import contract, static_run
from livemono.plans.lineage import written, written_counting

GENERATION = 1 << 40


def derived_deletes(events: DataFrame, share: int = 20) -> DataFrame:
    """A reproducible choice of about one event in `share`, by pair: seq, src, dst."""
    return events.filter(F.pmod(md5_long(F.concat_ws(":", "src", "dst")), F.lit(share)) == 0).select("seq", "src", "dst")


def remaining(events: DataFrame, deletes: DataFrame) -> DataFrame:
    return events.join(deletes.select("seq"), "seq", "left_anti")


def classify(state: DataFrame, events: DataFrame, deletes: DataFrame) -> DataFrame:
    """seq, class of each deleted pair: `noop` (no best path lost), `singleton` (neither end has an edge left), `leaf` (its child has none left), `cut`. state: v, value, parent."""
    rest = lightest(oriented(remaining(events, deletes)))
    pairs = deletes.filter("src <> dst").select("seq", "src", "dst").withColumn("u", F.col("src")).withColumn("w", F.col("dst"))
    both = pairs.select("seq", "u", "w").unionByName(pairs.select("seq", F.col("w").alias("u"), F.col("u").alias("w")))
    used = both.join(state.select(F.col("v").alias("w"), "parent"), "w").filter("parent = u").join(rest.select(F.col("src").alias("u"), F.col("dst").alias("w"), F.lit(1).alias("_still")), ["u", "w"], "left").filter("_still is null")
    left = rest.groupBy(F.col("src").alias("w")).agg(F.count(F.lit(1)).alias("_d"))
    up = left.select(F.col("w").alias("u"), F.col("_d").alias("_e"))
    alone = F.when(F.col("_d").isNull() & F.col("_e").isNull(), "singleton").when(F.col("_d").isNull(), "leaf").otherwise("cut")
    kind = used.join(left, "w", "left").join(up, "u", "left").select("seq", alone.alias("class"))
    return deletes.select("seq").join(kind, "seq", "left").select("seq", F.coalesce("class", F.lit("noop")).alias("class"))


def tree_cut(rule: MonotoneRule, state: DataFrame, events: DataFrame, deletes: DataFrame, hops: int = 2) -> tuple[DataFrame, int]:
    """State after deletes, and how many vertices were reset: only what hangs below a lost tree edge is, and is filled again from its rim.

    state: v, value, parent, with the parent a neighbour the value comes from."""
    value = rule.name
    edges = written(lightest(oriented(remaining(events, deletes))), "rest")
    gone = deletes.select("src", "dst").unionByName(deletes.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    gone = gone.join(edges.select("src", "dst"), ["src", "dst"], "left_anti").distinct()
    lost = written(state.join(gone, (F.col("parent") == F.col("src")) & (F.col("v") == F.col("dst"))).select("v").distinct(), "lost")
    frontier = lost
    while True:
        below = state.join(frontier.select(F.col("v").alias("parent")), "parent", "left_semi").select("v").join(lost, "v", "left_anti")
        frontier, n = written_counting(below, "below", new=F.lit(1))
        if not n["new"]:
            break
        lost = lost.unionByName(frontier)
    lost = written(lost, "lost")
    rim = written(state.join(lost, "v", "left_anti").select("v", value), "rim")
    sent = fixpoint.messages(rim, edges.join(lost.select(F.col("v").alias("dst")), "dst", "left_semi"), [rule])
    start = rim.unionByName(lost.select("v", F.lit(None).cast("long").alias(value))).withColumn("fresh", F.lit(False))
    out, _, accepted = fixpoint.accept(start, sent, [rule], "rim")
    if accepted:
        out = fixpoint.run(out, edges, [rule], hops=hops)
    return out.filter(F.col(value).isNotNull()).select("v", value), lost.count()


def generational(rule: MonotoneRule, state: DataFrame, events: DataFrame, deletes: DataFrame, source: int, generation: int = 1, hops: int = 2) -> DataFrame:
    """State (generation, value), a higher generation always better, as one number: value - generation * GENERATION. The source
    opens the next generation; who has not heard of it when all is quiet is not reached any more."""
    value, shift = rule.name, GENERATION * (generation + 1)
    edges = written(lightest(oriented(remaining(events, deletes))), "rest")
    old = state.select("v", (F.col(value) - GENERATION * generation).alias(value)).withColumn("fresh", F.lit(False))
    given = events.sparkSession.createDataFrame([(source, rule.start - shift)], f"v long, {value} long")
    out, _, _ = fixpoint.accept(old, given, [rule], "generation")
    out = fixpoint.run(out, edges, [rule], hops=hops)
    between = (F.col(value) >= -GENERATION * generation - GENERATION // 2) & (F.col(value) < -GENERATION * generation)
    if out.filter(between).limit(1).count():
        raise OverflowError(f"a {value} of {GENERATION // 2} or more does not fit into a generation")
    return out.filter(F.col(value) < F.lit(-GENERATION * generation - GENERATION // 2)).select("v", (F.col(value) + shift).alias(value))


def delete_components(labels: DataFrame, events: DataFrame, deletes: DataFrame) -> DataFrame:
    """v, label after deletes: only components that lost an edge are labelled anew; vertices without edges keep their own."""
    hit = deletes.select(F.explode(F.array("src", "dst")).alias("v")).join(labels, "v").select("label").distinct()
    touched = written(labels.join(hit, "label", "left_semi"), "touched")
    rest = oriented(remaining(events, deletes)).join(touched.select(F.col("v").alias("src")), "src", "left_semi")
    new = contract(rest)
    fresh = touched.select("v").join(new, "v", "left").select("v", F.coalesce("label", "v").alias("label"))
    return labels.join(hit, "label", "left_anti").select("v", "label").unionByName(fresh)


def delete_sync(rule: MonotoneRule, events: DataFrame, deletes: DataFrame, source: int | None) -> DataFrame:
    """Stop, delete, start over."""
    return static_run(rule, oriented(remaining(events, deletes)), source)


def compare_states(a: DataFrame, b: DataFrame, value: str) -> DataFrame:
    """v, old, new where two states differ."""
    both = a.select("v", F.col(value).alias("old")).join(b.select("v", F.col(value).alias("new")), "v", "full_outer")
    return both.filter(~F.col("old").eqNullSafe(F.col("new")))
