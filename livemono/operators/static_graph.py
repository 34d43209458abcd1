"""Static baselines: a compressed build of the whole topology, and level-by-level algorithms on it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from livemono.operators import fixpoint
from livemono.operators.fixpoint import RunLog
from livemono.operators.graph import lightest, oriented
from livemono.operators.rules import MonotoneRule
from livemono.plans.lineage import written, written_counting


def build_csr(events: DataFrame, directed: bool = False) -> DataFrame:
    """v, offset, degree, neighbours, weights: one row per vertex with out-edges, neighbours sorted.

    One shuffle by vertex; offsets run inside a partition's range of vertices, whose bases are
    one row per partition."""
    edges = lightest(oriented(events, directed))
    rows = edges.groupBy("src").agg(F.sort_array(F.collect_list(F.struct("dst", "weight"))).alias("n"))
    parts = int(events.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    local = written(rows.repartitionByRange(parts, "src").sortWithinPartitions("src").select(F.col("src").alias("v"), "n", F.size("n").cast("long").alias("degree"), F.spark_partition_id().alias("p")), "csr")
    total = local.groupBy("p").agg(F.sum("degree").alias("d"))
    base = total.select("p", F.coalesce(F.sum("d").over(Window.orderBy("p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("b"))
    inside = Window.partitionBy("p").orderBy("v").rowsBetween(Window.unboundedPreceding, -1)
    placed = local.withColumn("o", F.coalesce(F.sum("degree").over(inside), F.lit(0))).join(F.broadcast(base), "p")
    return placed.select("v", (F.col("b") + F.col("o")).alias("offset"), "degree", F.col("n.dst").alias("neighbours"), F.col("n.weight").alias("weights"))


def csr_edges(csr: DataFrame) -> DataFrame:
    return csr.select(F.col("v").alias("src"), F.posexplode("neighbours").alias("i", "dst"), "weights").select("src", "dst", F.element_at("weights", F.col("i") + 1).alias("weight"), F.lit(0).cast("long").alias("seq"))


def static_bfs(edges: DataFrame, source: int, base: int = 1, log: RunLog | None = None) -> DataFrame:
    """Top-down, level by level, from nothing: every level visits all neighbours of the last and drops what was seen."""
    spark = edges.sparkSession
    log = log if log is not None else RunLog()
    seen = frontier = written(spark.createDataFrame([(source, base)], "v long, level long"), "levels")
    level = base
    while True:
        level += 1
        reached = frontier.select(F.col("v").alias("src")).join(edges.select("src", "dst"), "src").select(F.col("dst").alias("v")).distinct()
        frontier, n = written_counting(reached.join(seen, "v", "left_anti").withColumn("level", F.lit(level).cast("long")), "levels", new=F.lit(1))
        log.add("static", n["new"], n["new"])
        if not n["new"]:
            return seen
        seen = seen.unionByName(frontier)


def static_run(rule: MonotoneRule, edges: DataFrame, source: int | None = None, value: int | None = None, log: RunLog | None = None, hops: int = 2) -> DataFrame:
    """Any rule from nothing on a finished topology (shortest paths by rounds of relaxation, components, reachability)."""
    plain = written(lightest(edges), "topology")
    ends = plain.select(F.col("src").alias("v")).unionByName(plain.select(F.col("dst").alias("v"))).distinct()
    given = edges.sparkSession.createDataFrame([(source, rule.start if value is None else value)], f"v long, {rule.name} long") if source is not None else None
    state = fixpoint.run(fixpoint.start_state(ends, [rule], given), plain, [rule], log, "static", hops)
    return state.filter(F.col(rule.name).isNotNull()).select("v", rule.name)


def recompute_each(rule: MonotoneRule, events: DataFrame, source: int, directed: bool = False) -> DataFrame:
    """seq, v, value after every single event, each from nothing: the worst case, for tiny graphs."""
    out = None
    for q in range(1, events.count() + 1):
        one = static_run(rule, oriented(events.filter(F.col("seq") <= q), directed), source).withColumn("seq", F.lit(q).cast("long"))
        out = one if out is None else out.unionByName(one)
    return out


#: Places that one array holds while intervals are laid out, and intervals that are laid out side by side.
STRIDE = 256
GROUP = 4096


def recompute_levels_each(events: DataFrame, source: int) -> DataFrame:
    """seq, v, level after every single event of the whole stream, by one search from nothing for all prefixes at once:
    level by level it carries, for each vertex, the first place from which so many hops reach it. A vertex keeps a
    level from that place until the next better one begins, and has a row for each place between, so rows
    still grow with the square of the stream. Only the intervals are shuffled, never rows or pieces of them."""
    spark = events.sparkSession
    places = written(events.agg(F.min("seq").alias("low"), F.max("seq").alias("high")), "places")
    # a pair is shuffled once, and turned both ways afterwards
    pairs = oriented(events, directed=True).filter("src <> dst").groupBy(F.least("src", "dst").alias("_a"), F.greatest("src", "dst").alias("_b")).agg(F.min("seq").alias("since"))
    both = F.array(F.struct(F.col("_a").alias("src"), F.col("_b").alias("dst")), F.struct(F.col("_b").alias("src"), F.col("_a").alias("dst")))
    edges = written(pairs.select(F.explode(both).alias("_e"), "since").select("_e.src", "_e.dst", "since"), "since")
    start = spark.createDataFrame([(source,)], "v long").crossJoin(places.filter("low is not null")).select("v", F.lit(1).cast("long").alias("level"), F.col("low").alias("since"))
    found = front = written(start, "levels")
    best = found.select("v", "since")
    level = total = 1
    while True:
        level += 1
        heard = front.select(F.col("v").alias("src"), F.col("since").alias("_s")).join(edges, "src").groupBy(F.col("dst").alias("v")).agg(F.min(F.greatest("_s", "since")).alias("since"))
        earlier = heard.join(best.withColumnRenamed("since", "_b"), "v", "left").filter("_b is null or since < _b")
        front, n = written_counting(earlier.select("v", F.lit(level).cast("long").alias("level"), "since"), "levels", new=F.lit(1))
        if not n["new"]:
            break
        total += n["new"]
        found = found.unionByName(front)
        best = written(best.unionByName(front.select("v", "since")).groupBy("v").agg(F.min("since").alias("since")), "best")
    # a deeper level holds only before a less deep one begins
    until = F.lag("since").over(Window.partitionBy("v").orderBy("level")) - 1
    spans = found.withColumn("_u", until).crossJoin(F.broadcast(places)).select("v", "level", "since", F.coalesce("_u", "high").alias("until")).filter("since <= until")
    parts = max(spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))
    return laid_out(spans, total, parts)


def laid_out(spans: DataFrame, total: int, parts: int) -> DataFrame:
    """seq, v, level: a row for each place from since to until of about `total` intervals. Groups of intervals are cut into
    stretches of places, which are dealt out; a task goes through its stretches run by run, and through all intervals of
    a run, so that its rows have few distinct places at a time and take little room where they are written."""
    groups = -(-total // GROUP)
    group = F.pmod(F.xxhash64("v", "level"), F.lit(groups))
    side = spans.groupBy(group.alias("_g")).agg(F.min("since").alias("_low"), F.max("until").alias("_high"), F.collect_list(F.struct("v", "level", "since", "until")).alias("_all"))
    width = F.greatest(F.ceil((F.col("_high") - F.col("_low") + 1) / F.lit(-(-4 * parts // groups))), F.lit(STRIDE).cast("long"))
    cut = side.select("_high", "_all", width.alias("_w"), F.explode(F.sequence("_low", "_high", width)).alias("_from")).withColumn("_to", F.least(F.col("_from") + F.col("_w") - 1, "_high"))
    cells = cut.select("_from", "_to", F.filter("_all", lambda x: (x["since"] <= F.col("_to")) & (x["until"] >= F.col("_from"))).alias("_all")).repartition(parts)
    # generated code keeps all rows that come of one of its rows, so only the last step, a piece of a run, may be such code:
    # functions over arrays, as transform and filter, are evaluated row by row
    starts = F.sequence("_from", "_to", F.lit(STRIDE).cast("long"))
    runs = cells.select("_all", F.explode(F.transform(starts, lambda x: F.struct(x.alias("at"), F.least(x + (STRIDE - 1), F.col("_to")).alias("end")))).alias("_r"))
    each = runs.select("_r", F.explode(F.filter("_all", lambda x: (x["since"] <= F.col("_r.end")) & (x["until"] >= F.col("_r.at")))).alias("_x"))
    return each.select(F.explode(F.sequence(F.greatest("_r.at", "_x.since"), F.least("_r.end", "_x.until"))).alias("seq"), "_x.v", "_x.level")


def contract(edges: DataFrame) -> DataFrame:
    """v, label (least id): components by star contraction, a number of rounds logarithmic in the longest path."""
    pairs = written(edges.filter("src <> dst").select(F.greatest("src", "dst").alias("u"), F.least("src", "dst").alias("w")).distinct(), "stars")
    alone = edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    last = None
    while True:
        both = pairs.unionByName(pairs.select(F.col("w").alias("u"), F.col("u").alias("w")))
        least = both.groupBy("u").agg(F.least(F.min("w"), F.first("u")).alias("m"))
        large = both.filter("w > u").join(least, "u").select(F.col("w").alias("u"), F.col("m").alias("w")).unionByName(least.filter("m < u").select("u", F.col("m").alias("w"))).distinct()
        low = large.groupBy("u").agg(F.min("w").alias("m"))
        pairs = written(large.join(low, "u").filter("w > m").select(F.col("w").alias("u"), F.col("m").alias("w")).unionByName(low.select("u", F.col("m").alias("w"))).distinct(), "stars")
        now = tuple(pairs.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "w").cast("decimal(38,0)"))).first())
        if now == last:
            return alone.join(pairs.withColumnRenamed("u", "v"), "v", "left").select("v", F.coalesce("w", "v").alias("label"))
        last = now


def pagerank(edges: DataFrame, rounds: int = 10, damping: float = 0.85) -> DataFrame:
    """v, rank after a fixed number of rounds, vertices without out-edges spreading evenly."""
    links = written(edges.select("src", "dst").distinct(), "links")
    vs = links.select(F.explode(F.array("src", "dst")).alias("v")).distinct().join(links.groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("out")), "v", "left")
    vs = written(vs, "ranked")
    n = vs.count()
    rank = vs.select("v", "out", F.lit(1.0 / max(n, 1)).alias("rank"))
    for _ in range(rounds):
        loose = rank.filter("out is null").agg(F.coalesce(F.sum("rank"), F.lit(0.0)).alias("d"))
        got = rank.filter("out is not null").select(F.col("v").alias("src"), (F.col("rank") / F.col("out")).alias("r")).join(links, "src").groupBy(F.col("dst").alias("v")).agg(F.sum("r").alias("r"))
        rank = written(vs.join(got, "v", "left").join(F.broadcast(loose)).select("v", "out", ((1 - damping) / n + damping * (F.coalesce("r", F.lit(0.0)) + F.col("d") / n)).alias("rank")), "ranked")
    return rank.select("v", "rank")


def harmonic(levels: DataFrame) -> DataFrame:
    """v, harmonic, reached: closeness to pivots, the sum of 1 / hops. levels: source, v, level (1 at the source)."""
    hops = F.col("level") - 1
    return levels.groupBy("v").agg(F.round(F.sum(F.when(hops > 0, F.lit(1.0) / hops)), 9).alias("harmonic"), F.count(F.lit(1)).alias("reached"))


def triangles(edges: DataFrame) -> DataFrame:
    """v, triangles: edges point from the lower to the higher degree, so a hub opens few pairs."""
    one = edges.filter("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    degree = one.select(F.explode(F.array("a", "b")).alias("v")).groupBy("v").agg(F.count(F.lit(1)).alias("d"))
    d1, d2 = degree.select(F.col("v").alias("a"), F.col("d").alias("da")), degree.select(F.col("v").alias("b"), F.col("d").alias("db"))
    swap = F.struct("da", "a") > F.struct("db", "b")
    up = written(one.join(d1, "a").join(d2, "b").select(F.when(swap, F.col("b")).otherwise(F.col("a")).alias("u"), F.when(swap, F.col("a")).otherwise(F.col("b")).alias("w")), "upward")
    open_ = up.select("u", F.col("w").alias("x")).join(up.select("u", F.col("w").alias("y")), "u").filter("x < y")
    closed = up.select(F.least("u", "w").alias("x"), F.greatest("u", "w").alias("y"))
    return open_.join(closed, ["x", "y"]).select(F.explode(F.array("u", "x", "y")).alias("v")).groupBy("v").agg(F.count(F.lit(1)).alias("triangles"))
