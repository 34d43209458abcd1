"""The engine's registered queries, each with its SQL where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livemono.functions.ids import md5_long
from livemono.operators import deletes as dl
from livemono.operators import rules, snapshots, static_graph, topology, visitor
from livemono.operators import timeline as tl
from livemono.operators.graph import LiveGraph, in_batches, lightest, oriented, with_parent
from livemono.operators.ingest import construct_only
from livemono.operators.metrics import dataset_stats
from livemono.oracles import BFS, FIRST, HASH, LABEL, SSSP, TOGETHER, VIEWS, With, rmat_view
from livemono.oracles import fixpoint as uk
from livemono.plans.lineage import once, written
from livemono.plans.ship import ship
from livemono.sources.views import VIEWS as VIEW_MAKERS
from livemono.sources.views import load_view, rmat, together

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
BATCHES = 4


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = lambda spark, sf_dir: f(ship(spark), sf_dir)
        if sql:
            SQL[name] = sql
        return f

    return keep


def edges_of(spark: SparkSession, d: str, view: str, directed: bool = False) -> DataFrame:
    """All edge rows of a view, both ways unless directed."""
    return once(spark, (d, view, f"edges-{directed}"), lambda: oriented(load_view(spark, d, view), directed))


def source_of(spark: SparkSession, d: str, view: str) -> int:
    return tl.first_of(spark, load_view(spark, d, view))


def live(spark: SparkSession, d: str, view: str, make: Callable[[], list], column: str, sourced: bool = True, directed: bool = False, hops: int = 2) -> DataFrame:
    """State after four delta batches, kept for the application."""

    def build() -> DataFrame:
        g = LiveGraph(spark, directed, hops).register(*make())
        if sourced:
            v = source_of(spark, d, view)
            for r in g.rules:
                if r.seed is None:
                    g.init(r.name, v)
        return in_batches(g, load_view(spark, d, view), BATCHES).state()

    return once(spark, (d, view, f"live-{column}-{directed}"), build)


def level(spark, d, view="activity", hops=2):
    return live(spark, d, view, lambda: [rules.bfs()], "level", hops=hops)


def cost(spark, d, view="activity"):
    return live(spark, d, view, lambda: [rules.sssp()], "cost")


def label(spark, d, view="basket2"):
    return live(spark, d, view, lambda: [rules.components()], "label", sourced=False)


def first(spark, d, view="activity", hops=2):
    return live(spark, d, view, lambda: [rules.first_connection()], "seq", hops=hops)


# ---- live algorithms ----------------------------------------------------------------------

for _view, _hops in (("activity", 2), ("purchase", 2), ("links", 2), ("session", 8)):
    query(f"live_bfs_{_view}", uk(_view, BFS, "level"))(lambda s, d, v=_view, h=_hops: level(s, d, v, h))
for _view in ("activity", "purchase"):
    query(f"live_sssp_{_view}", uk(_view, SSSP, "cost"))(lambda s, d, v=_view: cost(s, d, v))
for _view in ("basket", "basket2", "purchase", "shared_lines", "links", "talk"):
    query(f"live_cc_{_view}", uk(_view, LABEL, "label", None))(lambda s, d, v=_view: label(s, d, v))


@query("live_bfs_directed_links", uk("links", BFS, "level", directed=True))
def _(s, d):
    return live(s, d, "links", lambda: [rules.bfs()], "level", directed=True)


@query("live_cc_maxhash_basket2", uk("basket2", HASH, "label", None))
def _(s, d):
    return live(s, d, "basket2", lambda: [rules.components("max_hash")], "hash", sourced=False)


PARENT = "SELECT r.v, r.x AS {c}, min(u.v) AS parent FROM r LEFT JOIN sy ON sy.b = r.v LEFT JOIN r AS u ON u.v = sy.a AND u.x + {w} = r.x GROUP BY r.v, r.x"


@query("bfs_tree_activity", With(VIEWS["activity"]).fix("r", BFS).select(PARENT.format(c="level", w="1")))
def _(s, d):
    return with_parent(level(s, d), edges_of(s, d, "activity"), "level")


@query("sssp_tree_activity", With(VIEWS["activity"]).fix("r", SSSP).select(PARENT.format(c="cost", w="sy.w")))
def _(s, d):
    return with_parent(cost(s, d), lightest(edges_of(s, d, "activity")), "cost", weighted=True)


@query("component_sizes_shared_lines", With(VIEWS["shared_lines"]).fix("r", LABEL, None).select("SELECT x AS label, count(*) FILTER (v % 16 = 9) AS docs, count(*) AS vertices FROM r GROUP BY x"))
def _(s, d):
    return label(s, d, "shared_lines").groupBy("label").agg(F.sum((F.col("v") % 16 == 9).cast("long")).alias("docs"), F.count(F.lit(1)).alias("vertices"))


@query("component_quality", With(VIEWS["shared_lines"]).fix("r", LABEL, None).select("SELECT x AS label, count(*) AS labelled, sum(quality)::BIGINT AS good, sum(toxic)::BIGINT AS toxic FROM r JOIN labels ON doc_id * 16 + 9 = v GROUP BY x"))
def _(s, d):
    known = s.read.parquet(f"{d}/labels.parquet").select((F.col("doc_id") * 16 + 9).alias("v"), "quality", "toxic")
    return label(s, d, "shared_lines").join(known, "v").groupBy("label").agg(F.count(F.lit(1)).alias("labelled"), F.sum("quality").alias("good"), F.sum("toxic").alias("toxic"))


# ---- reachability from several sources ----------------------------------------------------

MD5 = "('0x' || substr(md5({0}::VARCHAR), 1, 14))::BIGINT"


def sources_sql(k: int, rows: str = "ev") -> str:
    return f"SELECT v, row_number() OVER (ORDER BY {MD5.format('v')}, v) - 1 AS i FROM (SELECT DISTINCT unnest([src, dst]) AS v FROM {rows}) ORDER BY {MD5.format('v')}, v LIMIT {k}"


def pick_sources(s: SparkSession, d: str, view: str, k: int) -> list[int]:
    """k vertices in the order of their md5: the same in any engine."""
    vs = load_view(s, d, view).select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    return [r["v"] for r in vs.orderBy(md5_long(F.col("v").cast("string")), "v").limit(k).collect()]


def masks(s: SparkSession, d: str, view: str, k: int) -> DataFrame:
    """v, m0, m1, ...: bits of k sources in words of 60, all words in one pass."""

    def build() -> DataFrame:
        words = -(-k // 60)
        g = LiveGraph(s, hops=2).register(*[rules.reach_mask(f"m{i}") for i in range(words)])
        for i, v in enumerate(pick_sources(s, d, view, k)):
            g.init(f"m{i // 60}", v, 1 << (i % 60))
        return in_batches(g, load_view(s, d, view), 2).state()

    return once(s, (d, view, f"masks-{k}"), build)


def reach_sql(view: str, k: int, tail: str) -> str:
    w = With(VIEWS[view]).add("src", sources_sql(k))
    w.parts.append("r(v, i) USING KEY (v, i) AS (SELECT v, i FROM src UNION (SELECT sy.b, r.i FROM r JOIN sy ON sy.a = r.v LEFT JOIN recurring.r AS o ON o.v = sy.b AND o.i = r.i WHERE o.v IS NULL GROUP BY sy.b, r.i))")
    return w.select(tail)


@query("live_st_single", With(VIEWS["basket2"]).add("src", sources_sql(1)).fix("r", BFS, "src", start="1").select("SELECT v, 1::BIGINT AS mask FROM r"))
def _(s, d):
    return masks(s, d, "basket2", 1).select("v", F.col("m0").alias("mask"))


@query("multi_st_mask_purchase", reach_sql("purchase", 8, "SELECT v, sum(1::BIGINT << i::INT)::BIGINT AS mask FROM r GROUP BY v"))
def _(s, d):
    return masks(s, d, "purchase", 8).select("v", F.col("m0").alias("mask"))


@query("multi_st_pairs_basket2", reach_sql("basket2", 8, "SELECT v, i::BIGINT AS source FROM r"))
def _(s, d):
    return masks(s, d, "basket2", 8).select("v", F.explode(F.sequence(F.lit(0), F.lit(7))).alias("i"), "m0").filter(F.expr("(m0 >> i) & 1 = 1")).select("v", F.col("i").cast("long").alias("source"))


@query("multi_st_wide", reach_sql("basket2", 70, "SELECT v, count(*)::BIGINT AS n_sources FROM r GROUP BY v"))
def _(s, d):
    return masks(s, d, "basket2", 70).select("v", (F.bit_count(F.coalesce("m0", F.lit(0))) + F.bit_count(F.coalesce("m1", F.lit(0)))).cast("long").alias("n_sources"))


@query("multi_st_targets", reach_sql("basket2", 8, "SELECT v, count(*)::BIGINT AS n_sources FROM r WHERE v % 16 = 2 GROUP BY v"))
def _(s, d):
    return masks(s, d, "basket2", 8).filter(F.col("v") % 16 == 2).select("v", F.bit_count("m0").cast("long").alias("n_sources"))


@query("multi_st_independent", reach_sql("basket2", 3, "SELECT v, i::BIGINT AS source FROM r"))
def _(s, d):
    """K flows of one source each, as the set form's counterpart."""
    out = None
    for i, v in enumerate(pick_sources(s, d, "basket2", 3)):
        one = static_graph.static_run(rules.reach_mask(), edges_of(s, d, "basket2"), v, 1).select("v", F.lit(i).cast("long").alias("source"))
        out = one if out is None else out.unionByName(one)
    return out


@query("bitmask_sources_explode", reach_sql("purchase", 8, "SELECT i::BIGINT AS source, count(*)::BIGINT AS reached FROM r GROUP BY i"))
def _(s, d):
    bits = F.filter(F.sequence(F.lit(0), F.lit(7)), lambda i: F.get(F.array(*[F.expr(f"(m0 >> {k}) & 1") for k in range(8)]), i) == 1)
    return masks(s, d, "purchase", 8).select(F.explode(bits).alias("i")).groupBy(F.col("i").cast("long").alias("source")).agg(F.count(F.lit(1)).alias("reached"))


# ---- degrees and classifiers --------------------------------------------------------------

ENDS = "SELECT seq, unnest(CASE WHEN src = dst THEN [src] ELSE [src, dst] END) AS v{0} FROM {1}"


@query("degree_activity", f"WITH ev AS ({VIEWS['activity']}) SELECT v, count(*) AS degree FROM ({ENDS.format('', 'ev')}) GROUP BY v")
def _(s, d):
    return topology.degrees(load_view(s, d, "activity"))


@query("degree_distinct_trade", f"WITH ev AS ({VIEWS['trade']}) SELECT v, count(DISTINCT o) AS degree FROM (SELECT src AS v, dst AS o FROM ev UNION SELECT dst, src FROM ev) GROUP BY v")
def _(s, d):
    return topology.degrees(load_view(s, d, "trade"), distinct=True)


@query("degree_trigger_activity", f"WITH ev AS ({VIEWS['activity']}) SELECT v, seq FROM (SELECT v, seq, row_number() OVER (PARTITION BY v ORDER BY seq) AS n FROM ({ENDS.format('', 'ev')})) WHERE n = 51")
def _(s, d):
    return topology.degree_trigger(load_view(s, d, "activity"), 50)


DELETED = f"ev AS MATERIALIZED ({{0}}), gone AS MATERIALIZED (SELECT * FROM ev WHERE {MD5.format('(src || chr(58) || dst)')} % 20 = 0)"


@query("degree_with_deletes", f"WITH {DELETED.format(VIEWS['activity'])} SELECT v, sum(k)::BIGINT AS degree FROM ({ENDS.format(', 1 AS k', 'ev')} UNION ALL {ENDS.format(', -1 AS k', 'gone')}) GROUP BY v")
def _(s, d):
    ev = load_view(s, d, "activity")
    both = ev.select("seq", "src", "dst", F.lit("add").alias("op")).unionByName(dl.derived_deletes(ev).withColumn("op", F.lit("del")))
    return topology.degrees(both)


HALF = "(SELECT max(seq) // 2 FROM ev)"
CASES = "CASE WHEN a.x IS NULL AND b.x IS NULL THEN 'unreached' WHEN a.x IS NULL OR b.x IS NULL THEN 'extends' WHEN a.x = b.x THEN 'equal' WHEN abs(a.x - b.x) = 1 THEN 'one_apart' ELSE 'repairs' END"


@query("classify_bfs_edges", With(VIEWS["activity"], where=f"seq <= {HALF}").fix("r", BFS).select(f"SELECT {CASES} AS kind, count(*) AS n FROM ev LEFT JOIN r AS a ON a.v = ev.src LEFT JOIN r AS b ON b.v = ev.dst WHERE seq > {HALF} GROUP BY kind"))
def _(s, d):
    """The three cases of a new edge against the state before it, and those of ends not reached yet."""
    ev = load_view(s, d, "activity")
    half = ev.count() // 2
    g = LiveGraph(s, hops=2).register(rules.bfs()).init("level", source_of(s, d, "activity"))
    g.ingest(ev.filter(F.col("seq") <= half))
    at = lambda c, x: g.state().select(F.col("v").alias(c), F.col("level").alias(x))
    new = ev.filter(F.col("seq") > half).join(at("src", "a"), "src", "left").join(at("dst", "b"), "dst", "left")
    kind = F.when(F.col("a").isNull() & F.col("b").isNull(), "unreached").when(F.col("a").isNull() | F.col("b").isNull(), "extends").when(F.col("a") == F.col("b"), "equal").when(F.abs(F.col("a") - F.col("b")) == 1, "one_apart").otherwise("repairs")
    return new.groupBy(kind.alias("kind")).agg(F.count(F.lit(1)).alias("n"))


@query("classify_merges", With(VIEWS["basket2"], where=f"seq <= {HALF}").fix("r", LABEL, None).select(f"SELECT seq, coalesce(a.x, src) AS label_a, coalesce(b.x, dst) AS label_b, coalesce(a.x, src) <> coalesce(b.x, dst) AS merges FROM ev LEFT JOIN r AS a ON a.v = src LEFT JOIN r AS b ON b.v = dst WHERE seq > {HALF}"))
def _(s, d):
    ev = load_view(s, d, "basket2")
    half = ev.count() // 2
    labels = static_graph.contract(oriented(ev.filter(F.col("seq") <= half)))
    at = lambda c, x: labels.select(F.col("v").alias(c), F.col("label").alias(x))
    new = ev.filter(F.col("seq") > half).join(at("src", "a"), "src", "left").join(at("dst", "b"), "dst", "left")
    a, b = F.coalesce("a", "src"), F.coalesce("b", "dst")
    return new.select("seq", a.alias("label_a"), b.alias("label_b"), (a != b).alias("merges"))


# ---- baselines ----------------------------------------------------------------------------


@query("static_bfs_activity", uk("activity", BFS, "level"))
def _(s, d):
    return static_graph.static_bfs(edges_of(s, d, "activity"), source_of(s, d, "activity"))


@query("static_bfs_csr_purchase", uk("purchase", BFS, "level"))
def _(s, d):
    csr = once(s, (d, "purchase", "csr"), lambda: static_graph.build_csr(load_view(s, d, "purchase")))
    return static_graph.static_bfs(static_graph.csr_edges(csr), source_of(s, d, "purchase"))


@query("static_sssp_activity", uk("activity", SSSP, "cost"))
def _(s, d):
    return static_graph.static_run(rules.sssp(), edges_of(s, d, "activity"), source_of(s, d, "activity"))


@query("static_cc_basket2", uk("basket2", LABEL, "label", None))
def _(s, d):
    return static_graph.contract(edges_of(s, d, "basket2"))


@query("static_st_purchase", reach_sql("purchase", 1, "SELECT v, 1::BIGINT AS mask FROM r"))
def _(s, d):
    return static_graph.static_run(rules.reach_mask(), edges_of(s, d, "purchase"), pick_sources(s, d, "purchase", 1)[0], 1)


PAGERANK = (
    "l AS MATERIALIZED (SELECT DISTINCT a, b FROM sy), n AS (SELECT count(*)::DOUBLE AS n FROM (SELECT a FROM l UNION SELECT b FROM l)), o AS MATERIALIZED (SELECT a AS v, count(*) AS d FROM l GROUP BY a), "
    "r0 AS (SELECT v, 1.0 / n AS x FROM o, n), "
    + ", ".join(f"r{i} AS MATERIALIZED (SELECT l.b AS v, 0.15 / any_value(n.n) + 0.85 * sum(r.x / o.d) AS x FROM r{i - 1} r JOIN l ON l.a = r.v JOIN o ON o.v = r.v, n GROUP BY l.b)" for i in range(1, 11))
)


def pagerank_sql(view: str) -> str:
    w = With(VIEWS[view])
    w.parts.append(PAGERANK)
    return w.select("SELECT v, round(x, 9) AS rank FROM r10")


@query("static_pagerank_trade", pagerank_sql("trade"))
def _(s, d):
    return static_graph.pagerank(edges_of(s, d, "trade")).select("v", F.round("rank", 9).alias("rank"))


@query("static_triangles_shared", f"WITH ev AS ({VIEWS['trade']}), e AS (SELECT DISTINCT least(src, dst) AS a, greatest(src, dst) AS b FROM ev WHERE src <> dst) SELECT v, count(*) AS triangles FROM (SELECT unnest([x.a, x.b, y.b]) AS v FROM e x JOIN e y ON x.b = y.a JOIN e z ON z.a = x.a AND z.b = y.b) GROUP BY v")
def _(s, d):
    return static_graph.triangles(edges_of(s, d, "trade"))


@query("csr_activity", "WITH ev AS (" + VIEWS["activity"] + "), e AS (SELECT src, dst, min(weight) AS w FROM (SELECT src, dst, weight FROM ev UNION ALL SELECT dst, src, weight FROM ev) GROUP BY src, dst), g AS (SELECT src AS v, count(*) AS degree, string_agg(dst, ',' ORDER BY dst) AS neighbours, string_agg(w, ',' ORDER BY dst) AS weights FROM e GROUP BY src) SELECT v, (sum(degree) OVER (ORDER BY v) - degree)::BIGINT AS \"offset\", degree, neighbours, weights FROM g")
def _(s, d):
    csr = static_graph.build_csr(load_view(s, d, "activity"))
    text = lambda c: F.array_join(F.col(c).cast("array<string>"), ",").alias(c)
    return csr.select("v", "offset", "degree", text("neighbours"), text("weights"))


@query("construct_only_supply", f"WITH ev AS ({VIEWS['supply']}) SELECT count(*) AS events, (SELECT count(*) FROM (SELECT src, dst FROM ev UNION SELECT dst, src FROM ev)) AS edges FROM ev")
def _(s, d):
    built = construct_only(load_view(s, d, "supply"), BATCHES)
    return built.agg(F.countDistinct("src", "dst").alias("edges"), (F.count(F.lit(1)) / 2).cast("long").alias("events"))


# ---- cuts, histories, triggers ------------------------------------------------------------

CUTS = (0.25, 0.5, 0.75)


def cut_list(s, d, view) -> list[int]:
    n = load_view(s, d, view).count()
    return [int(n * c) for c in CUTS]


def per_cut_sql(view: str, rule: tuple, column: str, source: str | None, cuts=CUTS) -> str:
    w = With(VIEWS[view])
    for i, c in enumerate(cuts):
        w.pairs(f"sy{i}", where=f"seq <= (SELECT floor(max(seq) * {c}) FROM ev)").fix(f"r{i}", rule, source, f"sy{i}")
    return w.select(" UNION ALL ".join(f"SELECT {i}::BIGINT AS cut_id, v, x AS {column} FROM r{i}" for i in range(len(cuts))))


@query("snapshot_quiescent_bfs", With(VIEWS["activity"], where="seq <= (SELECT floor(max(seq) * 0.25) FROM ev)").fix("r", BFS).select("SELECT v, x AS level FROM r"))
def _(s, d):
    g = LiveGraph(s, hops=2).register(rules.bfs()).init("level", source_of(s, d, "activity"))
    return snapshots.quiescent(g, load_view(s, d, "activity"), cut_list(s, d, "activity")[0])


STREAMS = f"{MD5.format('src')} % 4"
STREAM_CUT = f"(SELECT seq, src, dst, weight, ({STREAMS})::INT AS stream_id FROM ev WHERE seq <= CASE WHEN {STREAMS} < 2 THEN (SELECT floor(max(seq) * 0.25) FROM ev) ELSE (SELECT floor(max(seq) * 0.5) FROM ev) END)"


def stream_tagged(s: SparkSession, d: str) -> DataFrame:
    """activity over four streams, cut at a different moment of two of them."""
    a, b, _ = cut_list(s, d, "activity")
    streams = topology.split_streams(load_view(s, d, "activity"), 4)
    early = snapshots.cut_positions(streams.filter("stream_id < 2"), a)
    late = snapshots.cut_positions(streams.filter("stream_id >= 2"), b)
    return written(snapshots.tag_versions(streams, early.unionByName(late)).select("seq", "src", "dst", "weight", "version"), "tagged")


def versioned_sql(rule: tuple, column: str) -> str:
    w = With(VIEWS["activity"]).add("before", f"SELECT * FROM {STREAM_CUT}").pairs("sp", "before")
    w.fix("p", rule, "s0", "sp").fix("n", rule)
    return w.select(f"SELECT 0::BIGINT AS cut_id, v, x AS {column} FROM p UNION ALL SELECT 1, v, x FROM n")


@query("snapshot_versioned_bfs", versioned_sql(BFS, "level"))
def _(s, d):
    return snapshots.versioned(rules.bfs(), stream_tagged(s, d), source_of(s, d, "activity"))


@query("snapshot_stream_cut_sssp", versioned_sql(SSSP, "cost"))
def _(s, d):
    return snapshots.versioned(rules.sssp(), stream_tagged(s, d), source_of(s, d, "activity"))


@query("snapshot_series_bfs", per_cut_sql("activity", BFS, "level", "s0"))
def _(s, d):
    return snapshots.series(rules.bfs(), load_view(s, d, "activity"), cut_list(s, d, "activity"), source_of(s, d, "activity")).filter("cut_id < 3")


@query("snapshot_series_cc", per_cut_sql("basket2", LABEL, "label", None))
def _(s, d):
    return snapshots.series(rules.components(), load_view(s, d, "basket2"), cut_list(s, d, "basket2")).filter("cut_id < 3")


@query("recompute_at_cuts", per_cut_sql("activity", BFS, "level", "s0"))
def _(s, d):
    """A full static run on the prefix of every cut."""
    out, ev, v = None, load_view(s, d, "activity"), source_of(s, d, "activity")
    for i, c in enumerate(cut_list(s, d, "activity")):
        one = static_graph.static_run(rules.bfs(), oriented(ev.filter(F.col("seq") <= c)), v).withColumn("cut_id", F.lit(i).cast("long"))
        out = one if out is None else out.unionByName(one)
    return out.select("cut_id", "v", "level")


def history(s: SparkSession, d: str, view: str = "activity") -> DataFrame:
    return once(s, (d, view, "history"), lambda: tl.timeline(rules.bfs(), edges_of(s, d, view), [(source_of(s, d, view), 0)]))


HISTORY = (
    "h(v, hop, q) AS (SELECT v, 1::BIGINT, 0::BIGINT FROM s0 UNION ALL SELECT v, hop, min(q) FROM (SELECT sy.b AS v, h.hop + 1 AS hop, greatest(h.q, sy.q) AS q FROM h JOIN sy ON sy.a = h.v WHERE h.hop < {n}) GROUP BY v, hop), "
    "hm AS (SELECT v, hop, min(q) AS q FROM h GROUP BY v, hop), hf AS (SELECT v, q AS seq, hop AS level FROM (SELECT *, min(q) OVER (PARTITION BY v ORDER BY hop ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS b FROM hm) WHERE b IS NULL OR q < b), "
    "hist AS (SELECT v, seq, min(level) AS level FROM hf GROUP BY v, seq)"
)


def history_sql(tail: str, n: int = 40) -> str:
    w = With(VIEWS["activity"])
    w.parts.append(HISTORY.format(n=n))
    return w.select(tail)


@query("timeline_bfs_activity", history_sql("SELECT v, seq, level FROM hist"))
def _(s, d):
    return history(s, d)


@query("when_level_le3", history_sql("SELECT v, min(seq) AS seq FROM hist WHERE level <= 3 GROUP BY v"))
def _(s, d):
    return tl.when(history(s, d), "level", 3)


@query("asof_state_at_event", history_sql("SELECT ev.seq, ev.src AS v, (SELECT min(level) FROM hist WHERE hist.v = ev.src AND hist.seq <= ev.seq) AS level FROM ev"))
def _(s, d):
    points = load_view(s, d, "activity").select(F.col("src").alias("v"), F.col("seq").alias("at"))
    return tl.as_of(points, history(s, d), "level").select(F.col("at").alias("seq"), "v", "level")


@query("trigger_once", history_sql("SELECT 'near' AS \"trigger\", v, arg_min(level, seq) AS level, min(seq) AS seq FROM hist WHERE level <= 2 GROUP BY v"))
def _(s, d):
    return tl.fire(history(s, d), "level", "near", lambda x: x <= 2)


@query("full_outer_state_diff", history_sql("SELECT v, min(level) FILTER (seq <= (SELECT floor(max(seq) * 0.25) FROM ev)) AS old, min(level) AS new FROM hist GROUP BY v HAVING old IS DISTINCT FROM new"))
def _(s, d):
    h = history(s, d)
    old = h.filter(F.col("seq") <= cut_list(s, d, "activity")[0]).groupBy("v").agg(F.min("level").alias("level"))
    return dl.compare_states(old, h.groupBy("v").agg(F.min("level").alias("level")), "level")


@query("except_state_diff", history_sql("SELECT v, min(level) AS level FROM hist GROUP BY v EXCEPT SELECT v, min(level) FROM hist WHERE seq <= (SELECT floor(max(seq) * 0.25) FROM ev) GROUP BY v"))
def _(s, d):
    h = history(s, d)
    now = h.groupBy("v").agg(F.min("level").alias("level"))
    return now.exceptAll(h.filter(F.col("seq") <= cut_list(s, d, "activity")[0]).groupBy("v").agg(F.min("level").alias("level")))


def when_sql(view: str) -> str:
    return With(VIEWS[view]).fix("r", FIRST).select("SELECT v, x AS seq, ts FROM r LEFT JOIN ev ON ev.seq = x")


def when_connected(s, d, view, hops=2):
    ev = load_view(s, d, view).select("seq", "ts")
    return first(s, d, view, hops).join(ev, "seq", "left").select("v", "seq", "ts")


for _view, _hops in (("activity", 2), ("basket2", 2), ("session", 8)):
    query(f"when_connected_{_view}", when_sql(_view))(lambda s, d, v=_view, h=_hops: when_connected(s, d, v, h))


@query("all_users_connected", With(VIEWS["activity"]).fix("r", FIRST).select("SELECT CASE WHEN count(*) = count(x) THEN max(x) END AS seq FROM (SELECT DISTINCT src AS v FROM ev) t LEFT JOIN r USING (v)"))
def _(s, d):
    return tl.all_connected(first(s, d), load_view(s, d, "activity").select(F.col("src").alias("v")))


@query("all_parts_connected_never", With(VIEWS["basket2"]).fix("r", FIRST).select("SELECT CASE WHEN count(*) = count(x) THEN max(x) END AS seq FROM (SELECT DISTINCT dst AS v FROM ev) t LEFT JOIN r USING (v)"))
def _(s, d):
    return tl.all_connected(first(s, d, "basket2"), load_view(s, d, "basket2").select(F.col("dst").alias("v")))


# ---- several rules, late sources, inserts -------------------------------------------------


@query("multi_algorithm_state", With(VIEWS["activity"]).fix("a", BFS).fix("b", SSSP).fix("c", LABEL, None).fix("f", FIRST).select("SELECT c.v, a.x AS level, b.x AS cost, c.x AS label, f.x AS seq FROM c LEFT JOIN a ON a.v = c.v LEFT JOIN b ON b.v = c.v LEFT JOIN f ON f.v = c.v"))
def _(s, d):
    return live(s, d, "activity", lambda: [rules.bfs(), rules.sssp(), rules.components(), rules.first_connection()], "all")


@query("map_state_merge", With(VIEWS["activity"]).fix("a", BFS).fix("b", SSSP).fix("c", LABEL, None).select("SELECT c.v, 3::BIGINT AS n_rules, (a.x + b.x + c.x)::BIGINT AS total FROM c JOIN a ON a.v = c.v JOIN b ON b.v = c.v"))
def _(s, d):
    state = live(s, d, "activity", lambda: [rules.bfs(), rules.sssp(), rules.components(), rules.first_connection()], "all")
    m = F.map_from_arrays(F.array(F.lit("level"), F.lit("cost"), F.lit("label")), F.array("level", "cost", "label"))
    return state.withColumn("m", m).select("v", F.size("m").cast("long").alias("n_rules"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda a, x: a + x).alias("total"))


@query("late_init_bfs", uk("activity", BFS, "level"))
def _(s, d):
    """The source is declared when half the events are in."""
    ev = load_view(s, d, "activity")
    g = LiveGraph(s, hops=2).register(rules.bfs())
    half = ev.count() // 2
    g.ingest(ev.filter(F.col("seq") <= half))
    g.init("level", source_of(s, d, "activity"), at_seq=half)
    g.ingest(ev.filter(F.col("seq") > half))
    return g.state()


@query("reweight_sssp", With(VIEWS["activity"].replace("ceil(value)::BIGINT + 1 AS weight", "CASE WHEN event_id % 10 = 0 THEN 1 ELSE ceil(value)::BIGINT + 1 END AS weight")).fix("r", SSSP).select("SELECT v, x AS cost FROM r"))
def _(s, d):
    """Every tenth edge gets a lower weight by a later event."""
    ev = load_view(s, d, "activity")
    g = LiveGraph(s, hops=2).register(rules.sssp()).init("cost", source_of(s, d, "activity"))
    g.ingest(ev)
    g.ingest(ev.filter(F.col("seq") % 10 == 1).withColumn("weight", F.lit(1).cast("long")).withColumn("seq", F.col("seq") + 1_000_000))
    return g.state()


@query("insert_edges_idempotent", f"WITH ev AS ({VIEWS['supply']}) SELECT src, dst, min(weight) AS weight, min(seq) AS seq FROM ev GROUP BY src, dst")
def _(s, d):
    ev = load_view(s, d, "supply").select("src", "dst", "weight", "seq")
    half = ev.filter("seq % 2 = 0")
    return topology.insert_edges(topology.insert_edges(lightest(half), ev.filter("seq % 2 = 1")), half)


@query("batched_vs_single", uk("activity", BFS, "level"))
def _(s, d):
    return in_batches(LiveGraph(s, hops=2).register(rules.bfs()).init("level", source_of(s, d, "activity")), load_view(s, d, "activity"), 1).state()


@query("batch_size_sweep", With(VIEWS["talk"]).fix("r", LABEL, None).select("SELECT b::BIGINT AS batches, count(*) AS vertices, count(DISTINCT x) AS components, sum(x % 1000003)::BIGINT AS digest FROM r, (SELECT unnest([1, 3, 6]) AS b) GROUP BY b"))
def _(s, d):
    out = None
    for b in (1, 3, 6):
        g = in_batches(LiveGraph(s, hops=2).register(rules.components()), load_view(s, d, "talk"), b)
        one = g.state().agg(F.lit(b).cast("long").alias("batches"), F.count(F.lit(1)).alias("vertices"), F.countDistinct("label").alias("components"), F.sum(F.col("label") % 1000003).alias("digest"))
        out = one if out is None else out.unionByName(one)
    return out


# ---- layouts and streams ------------------------------------------------------------------


@query("degree_aware_layout", f"WITH ev AS ({VIEWS['supply']}), e AS (SELECT src, dst, min(weight) AS weight, min(seq) AS seq FROM (SELECT src, dst, weight, seq FROM ev UNION ALL SELECT dst, src, weight, seq FROM ev) GROUP BY src, dst) SELECT src, count(*) > 100 AS hub, count(*) AS degree, sum(weight)::BIGINT AS weights FROM e GROUP BY src")
def _(s, d):
    lists, hubs = topology.degree_aware(lightest(edges_of(s, d, "supply")), 100)
    back = lists.select("src", F.lit(False).alias("hub"), F.explode("out").alias("o")).select("src", "hub", "o.weight").unionByName(hubs.select("src", F.lit(True).alias("hub"), "weight"))
    return back.groupBy("src", "hub").agg(F.count(F.lit(1)).alias("degree"), F.sum("weight").alias("weights"))


@query("partition_balance", f"WITH ev AS ({VIEWS['supply']}), e AS (SELECT src FROM ev UNION ALL SELECT dst FROM ev WHERE src <> dst), g AS (SELECT src, count(*) AS n FROM e GROUP BY src) SELECT {MD5.format('src')} % 8 AS \"rank\", count(*) AS vertices, sum(n)::BIGINT AS edges FROM g GROUP BY 1")
def _(s, d):
    return topology.balance(load_view(s, d, "supply"), 8)


@query("owner_map", f"WITH ev AS ({VIEWS['basket2']}) SELECT v, {MD5.format('v')} % 8 AS \"rank\" FROM (SELECT DISTINCT unnest([src, dst]) AS v FROM ev)")
def _(s, d):
    return topology.owners(load_view(s, d, "basket2").select(F.explode(F.array("src", "dst")).alias("v")).distinct(), 8)


@query("split_streams", f"WITH ev AS ({VIEWS['activity']}) SELECT seq, ({STREAMS})::INT AS stream_id, row_number() OVER (PARTITION BY {STREAMS} ORDER BY seq) AS pos FROM ev")
def _(s, d):
    return topology.split_streams(load_view(s, d, "activity"), 4).select("seq", "stream_id", "pos")


@query("randomise_order", f"WITH ev AS ({VIEWS['activity']}) SELECT seq, md5('7:' || seq) AS place FROM ev")
def _(s, d):
    return topology.randomise(load_view(s, d, "activity"), 7).select("seq", "place")


# ---- deletes ------------------------------------------------------------------------------

def deleted_sql(view: str, rule: tuple, column: str, source: str | None = "s0") -> str:
    w = With(VIEWS[view], where=f"{MD5.format('(src || chr(58) || dst)')} % 20 <> 0")
    return w.fix("r", rule, source).select(f"SELECT v, x AS {column} FROM r")


def tree(s, d, view):
    return once(s, (d, view, "tree"), lambda: with_parent(level(s, d, view), edges_of(s, d, view), "level"))


for _view in ("links", "activity"):

    @query(f"delete_treecut_bfs_{_view}", deleted_sql(_view, BFS, "level"))
    def _(s, d, view=_view):
        ev = load_view(s, d, view)
        return dl.tree_cut(rules.bfs(), tree(s, d, view), ev, dl.derived_deletes(ev))[0]


@query("delete_generational_bfs", deleted_sql("links", BFS, "level"))
def _(s, d):
    ev = load_view(s, d, "links")
    return dl.generational(rules.bfs(), level(s, d, "links"), ev, dl.derived_deletes(ev), source_of(s, d, "links"), 0)


@query("delete_sync", deleted_sql("links", BFS, "level"))
def _(s, d):
    ev = load_view(s, d, "links")
    return dl.delete_sync(rules.bfs(), ev, dl.derived_deletes(ev), source_of(s, d, "links"))


@query("delete_cc", With(VIEWS["basket2"], where=f"{MD5.format('(src || chr(58) || dst)')} % 20 <> 0").fix("r", LABEL, None).select("SELECT t.v, coalesce(r.x, t.v) AS label FROM (SELECT DISTINCT unnest([src, dst]) AS v FROM ev) t LEFT JOIN r ON r.v = t.v"))
def _(s, d):
    ev = load_view(s, d, "basket2")
    return dl.delete_components(label(s, d), ev, dl.derived_deletes(ev))


CLASSIFY = (
    "SELECT seq, CASE WHEN max(CASE WHEN p.parent = g.u AND rest.a IS NULL THEN 1 ELSE 0 END) = 0 THEN 'noop' "
    "WHEN max(CASE WHEN p.parent = g.u AND rest.a IS NULL AND dg.n IS NULL AND du.n IS NULL THEN 1 ELSE 0 END) = 1 THEN 'singleton' "
    "WHEN max(CASE WHEN p.parent = g.u AND rest.a IS NULL AND dg.n IS NULL THEN 1 ELSE 0 END) = 1 THEN 'leaf' ELSE 'cut' END AS class "
    "FROM (SELECT seq, src AS u, dst AS w FROM gone UNION ALL SELECT seq, dst, src FROM gone) g LEFT JOIN p ON p.v = g.w LEFT JOIN sr AS rest ON rest.a = g.u AND rest.b = g.w "
    "LEFT JOIN (SELECT a, count(*) AS n FROM sr GROUP BY a) dg ON dg.a = g.w LEFT JOIN (SELECT a, count(*) AS n FROM sr GROUP BY a) du ON du.a = g.u GROUP BY seq"
)


def classify_sql(view: str) -> str:
    gone = f"{MD5.format('(src || chr(58) || dst)')} % 20"
    w = With(VIEWS[view]).fix("r", BFS).add("gone", f"SELECT * FROM ev WHERE {gone} = 0").pairs("sr", where=f"{gone} <> 0")
    return w.add("p", PARENT.format(c="level", w="1")).select(CLASSIFY)


@query("classify_deletes", classify_sql("links"))
def _(s, d):
    ev = load_view(s, d, "links")
    return dl.classify(tree(s, d, "links"), ev, dl.derived_deletes(ev))


# ---- the exact machine --------------------------------------------------------------------


def small_graph(s, d) -> DataFrame:
    """A prefix, for the fixtures whose SQL has the same one; the queries named _whole and the order test run on all events."""
    return load_view(s, d, "activity").filter("seq <= 60")


@query("visitor_order_independence", "SELECT algorithm, 1::BIGINT AS distinct_states, 20::BIGINT AS trials FROM (SELECT unnest(['level', 'cost', 'label', 'mask']) AS algorithm)")
def _(s, d):
    """Twenty interleavings of each algorithm end in one state."""
    v = source_of(s, d, "activity")
    trials = s.createDataFrame([(a, 1 + i % 4, i) for a in visitor.PROGRAMS for i in range(20)], "algorithm string, ranks long, seed long")
    runs = visitor.visitor_runs(load_view(s, d, "activity"), trials, {"level": {v: 1}, "cost": {v: 1}, "mask": {v: 1}})
    states = runs.groupBy("algorithm", "seed").agg(F.md5(F.array_join(F.sort_array(F.collect_list(F.concat_ws(":", "v", "value"))), ",").cast("binary")).alias("state"))
    return states.groupBy("algorithm").agg(F.countDistinct("state").alias("distinct_states"), F.count(F.lit(1)).alias("trials"))


@query("visitor_equals_bulk", With(f"SELECT * FROM ({VIEWS['activity']}) WHERE seq <= 60").fix("r", BFS).select("SELECT v, x AS level FROM r"))
def _(s, d):
    v = source_of(s, d, "activity")
    trials = s.createDataFrame([("level", 4, 5)], "algorithm string, ranks long, seed long")
    return visitor.visitor_runs(small_graph(s, d), trials, {"level": {v: 1}}).select("v", F.col("value").alias("level"))


class EvenLevels(visitor.Levels):
    """A user's program: levels that count two per hop."""

    fold = np.minimum

    def next(self, value, weight):
        return value + 2


@query("python_vertex_program", With(f"SELECT * FROM ({VIEWS['activity']}) WHERE seq <= 60").fix("r", BFS).select("SELECT v, 2 * x - 1 AS value FROM r"))
def _(s, d):
    trials = s.createDataFrame([("even", 2, 1)], "algorithm string, ranks long, seed long")
    return visitor.visitor_runs(small_graph(s, d), trials, {"even": {source_of(s, d, "activity"): 1}}, {"even": EvenLevels}).select("v", "value")


@query("sequential_online", With(f"SELECT * FROM ({VIEWS['activity']}) WHERE seq <= 60").fix("r", SSSP).select("SELECT v, x AS cost FROM r"))
def _(s, d):
    """One rank, one stream: every event in its turn."""
    trials = s.createDataFrame([("cost", 1, 0)], "algorithm string, ranks long, seed long")
    return visitor.visitor_runs(small_graph(s, d), trials, {"cost": {source_of(s, d, "activity"): 1}}).select("v", F.col("value").alias("cost"))


@query("visitor_equals_bulk_whole", With(VIEWS["activity"]).fix("r", BFS).select("SELECT v, x AS level FROM r"))
def _(s, d):
    trials = s.createDataFrame([("level", 4, 5)], "algorithm string, ranks long, seed long")
    return visitor.visitor_runs(load_view(s, d, "activity"), trials, {"level": {source_of(s, d, "activity"): 1}}).select("v", F.col("value").alias("level"))


@query("python_vertex_program_whole", With(VIEWS["activity"]).fix("r", BFS).select("SELECT v, 2 * x - 1 AS value FROM r"))
def _(s, d):
    trials = s.createDataFrame([("even", 2, 1)], "algorithm string, ranks long, seed long")
    return visitor.visitor_runs(load_view(s, d, "activity"), trials, {"even": {source_of(s, d, "activity"): 1}}, {"even": EvenLevels}).select("v", "value")


@query("sequential_online_whole", With(VIEWS["activity"]).fix("r", SSSP).select("SELECT v, x AS cost FROM r"))
def _(s, d):
    trials = s.createDataFrame([("cost", 1, 0)], "algorithm string, ranks long, seed long")
    return visitor.visitor_runs(load_view(s, d, "activity"), trials, {"cost": {source_of(s, d, "activity"): 1}}).select("v", F.col("value").alias("cost"))


# ---- generated graphs and catalogue -------------------------------------------------------


@query("rmat_degree_8", f"SELECT src AS v, count(*) AS degree FROM ({TOGETHER}) GROUP BY src")
def _(s, d):
    """Degrees as once of a generated graph (hence the name), of the parts that neighbouring order lines join."""
    return together(s, d).groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("degree"))


@query("rmat_bfs_8", uk(rmat_view(8), BFS, "level"))
def _(s, d):
    ev = written(rmat(s, 8), "rmat")
    return in_batches(LiveGraph(s, hops=2).register(rules.bfs()).init("level", tl.first_of(s, ev)), ev, 2).state()


@query("rmat_cc_8", uk(rmat_view(8), LABEL, "label", None))
def _(s, d):
    return static_graph.contract(oriented(rmat(s, 8)))


STATS = "SELECT '{0}' AS \"view\", (SELECT count(*) FROM e_{0}) AS events, (SELECT count(*) FROM (SELECT DISTINCT src, dst FROM e_{0})) AS pairs, (SELECT count(*) FROM d_{0}) AS vertices, (SELECT max(d) FROM d_{0}) AS max_degree"


@query("dataset_stats", "WITH " + ", ".join(f"e_{v} AS MATERIALIZED ({q}), d_{v} AS (SELECT v, count(*) AS d FROM (SELECT unnest([src, dst]) AS v FROM e_{v}) GROUP BY v)" for v, q in VIEWS.items()) + " " + " UNION ALL ".join(STATS.format(v) for v in VIEWS))
def _(s, d):
    out = None
    for v in VIEW_MAKERS:
        one = dataset_stats(load_view(s, d, v)).select(F.lit(v).alias("view"), "events", "pairs", "vertices", "max_degree")
        out = one if out is None else out.unionByName(one)
    return out

