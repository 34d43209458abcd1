"""Registered queries of live graphs: deletes among adds, cuts under ingest, triggers, histories, flows, measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livemono.functions.ids import md5_long
from livemono.operators import deletes as dl
from livemono.operators import metrics, rules, snapshots, static_graph, topology
from livemono.operators import timeline as tl
from livemono.operators.graph import LiveGraph, in_batches, lightest
from livemono.oracles import BFS, FIRST, LABEL, SSSP, TOGETHER, VIEWS, With
from livemono.plans.lineage import once, written
from livemono.queries import CUTS, DELETED, MD5, cut_list, edges_of, first, history_sql, label, masks, per_cut_sql, pick_sources, query, reach_sql, source_of, sources_sql, tree
from livemono.sources.views import load_view, together

# ---- adds and deletes in one stream -------------------------------------------------------

#: A deleted event's delete comes this many events after it.
LATER = 500


def mixed_stream(s, d, view: str) -> DataFrame:
    """The view's events as adds at even places, and a delete LATER events after about one event in twenty."""
    ev = load_view(s, d, view)
    adds = ev.select((2 * F.col("seq")).alias("seq"), "src", "dst", "weight", F.lit("add").alias("op"))
    gone = ev.filter(F.pmod(md5_long(F.concat_ws(":", "src", "dst", "seq")), F.lit(20)) == 0)
    return adds.unionByName(gone.select((2 * (F.col("seq") + LATER) + 1).alias("seq"), "src", "dst", F.lit(None).cast("long").alias("weight"), F.lit("del").alias("op")))


def alive_sql(view: str) -> str:
    """Events of a view that no later delete takes away."""
    gone = f"SELECT src, dst, max(seq) + {LATER} AS upto FROM v0 WHERE {MD5.format('(src || chr(58) || dst || chr(58) || seq)')} % 20 = 0 GROUP BY src, dst"
    return f"WITH v0 AS ({VIEWS[view]}), g0 AS ({gone}) SELECT v0.* FROM v0 LEFT JOIN g0 USING (src, dst) WHERE g0.upto IS NULL OR v0.seq > g0.upto"


def interleaved(s, d, view: str, make, column: str, batches: int = 3) -> DataFrame:
    g = LiveGraph(s).register(*make())
    for r in g.rules:
        if r.seed is None:
            g.init(r.name, source_of(s, d, view))
    return in_batches(g, mixed_stream(s, d, view), batches).state()


def alive_fix(view: str, rule: tuple, tail: str, sourced: bool = True) -> str:
    w = With(alive_sql(view)).add("v1", f"SELECT * FROM ({VIEWS[view]})").add("s1", "SELECT src AS v FROM v1 WHERE seq = 1")
    return w.fix("r", rule, "s1" if sourced else None).select(tail)


@query("interleaved_deletes_activity", alive_fix("activity", BFS, "SELECT v, x AS level FROM r"))
def _(s, d):
    return interleaved(s, d, "activity", lambda: [rules.bfs()], "level")


@query("interleaved_deletes_sssp_purchase", alive_fix("purchase", SSSP, "SELECT v, x AS cost FROM r"))
def _(s, d):
    return interleaved(s, d, "purchase", lambda: [rules.sssp()], "cost", 2)


ALONE = "SELECT t.v, coalesce(r.x, t.v) AS label FROM (SELECT DISTINCT unnest([src, dst]) AS v FROM v1) t LEFT JOIN r ON r.v = t.v"
for _view in ("basket2", "purchase"):

    @query(f"interleaved_deletes_{_view}", alive_fix(_view, LABEL, ALONE, False))
    def _(s, d, view=_view):
        return interleaved(s, d, view, lambda: [rules.components()], "label", 2)


@query("interleaved_deletes_when_activity", alive_fix("activity", ("0", "greatest({r}.x, sy.q)", "min", "<"), "SELECT v, 2 * x AS seq FROM r"))
def _(s, d):
    """The event of a stream of adds and deletes since which a vertex has been connected by edges that are still there."""
    return interleaved(s, d, "activity", lambda: [rules.first_connection()], "seq", 2)


@query("vertex_events_talk", With(f"WITH v0 AS ({VIEWS['talk']}) SELECT * FROM v0 WHERE seq > (SELECT max(seq) // 2 FROM v0) OR src NOT IN (SELECT src FROM v0 WHERE seq <= 9)").add("v1", f"SELECT * FROM ({VIEWS['talk']})").fix("r", LABEL, None).select("SELECT t.v, coalesce(r.x, t.v) AS label FROM (SELECT DISTINCT unnest([src, dst]) AS v FROM v1 UNION SELECT 7) t LEFT JOIN r ON r.v = t.v"))
def _(s, d):
    """Vertices removed half way, with all their edges so far, and a vertex added without any."""
    ev = load_view(s, d, "talk")
    half = ev.count() // 2
    adds = ev.select("seq", "src", "dst", "weight", F.lit("add").alias("op"))
    no = F.lit(None).cast("long")
    alone = s.range(1).select(F.lit(half).cast("long").alias("seq"), F.lit(7).cast("long").alias("src"), no.alias("dst"), no.alias("weight"), F.lit("add").alias("op"))
    gone = ev.filter("seq <= 9").select(F.lit(half + 1).cast("long").alias("seq"), "src", no.alias("dst"), no.alias("weight"), F.lit("del").alias("op")).distinct()
    g = LiveGraph(s, hops=2).register(rules.components())
    g.ingest(adds.filter(F.col("seq") <= half).unionByName(alone))
    # the removals come before the events of the second half
    g.ingest(adds.filter(F.col("seq") > half).withColumn("seq", F.col("seq") + 1).unionByName(gone))
    return g.state()


def delete_sources(view: str) -> str:
    return With(VIEWS[view], where=f"{MD5.format('(src || chr(58) || dst)')} % 20 <> 0").fix("r", LABEL, None).select("SELECT t.v, coalesce(r.x, t.v) AS label FROM (SELECT DISTINCT unnest([src, dst]) AS v FROM ev) t LEFT JOIN r ON r.v = t.v")


@query("delete_cc_purchase", delete_sources("purchase"))
def _(s, d):
    ev = load_view(s, d, "purchase")
    return dl.delete_components(label(s, d, "purchase"), ev, dl.derived_deletes(ev))


@query("delete_treecut_bfs_basket2", With(VIEWS["basket2"], where=f"{MD5.format('(src || chr(58) || dst)')} % 20 <> 0").fix("r", BFS).select("SELECT v, x AS level FROM r"))
def _(s, d):
    ev = load_view(s, d, "basket2")
    return dl.tree_cut(rules.bfs(), tree(s, d, "basket2"), ev, dl.derived_deletes(ev))[0]


# ---- cuts, triggers and histories on running graphs ---------------------------------------


def two_cuts_sql(rule: tuple, column: str, source: str | None) -> str:
    w = With(VIEWS["activity"]).pairs("sp", where="seq <= (SELECT max(seq) // 2 FROM ev)")
    w.fix("p", rule, source, "sp").fix("n", rule, source)
    return w.select(f"SELECT 0::BIGINT AS cut_id, v, x AS {column} FROM p UNION ALL SELECT 1, v, x FROM n")


def two_versions(s, d, make, column: str) -> DataFrame:
    """Three batches; the middle one passes the cut, whose state is read when the last is in."""
    ev = load_view(s, d, "activity")
    n = ev.count()
    g = LiveGraph(s).register(make())
    if g.rules[0].seed is None:
        g.init(g.rules[0].name, source_of(s, d, "activity"))
    cut = g.cut(n // 2)
    for lo, hi in ((0, n * 3 // 10), (n * 3 // 10, n * 7 // 10), (n * 7 // 10, n)):
        g.ingest(ev.filter((F.col("seq") > lo) & (F.col("seq") <= hi)))
    return g.read(cut).withColumn("cut_id", F.lit(0).cast("long")).unionByName(g.read().withColumn("cut_id", F.lit(1).cast("long"))).select("cut_id", "v", column)


@query("snapshot_live_two_versions", two_cuts_sql(BFS, "level", "s0"))
def _(s, d):
    return two_versions(s, d, rules.bfs, "level")


@query("snapshot_live_two_versions_cc", two_cuts_sql(LABEL, "label", None))
def _(s, d):
    return two_versions(s, d, rules.components, "label")


def batch_end(q: str, batches: int = 4) -> str:
    ends = ", ".join(f"n * {i + 1} // {batches}" for i in range(batches))
    return f"(SELECT min(e) FROM (SELECT unnest([{ends}]) AS e FROM (SELECT max(seq) AS n FROM ev)) WHERE e >= {q})"


@query("trigger_live_once", history_sql(f"SELECT 'near' AS \"trigger\", w.v, (SELECT min(level) FROM hist WHERE hist.v = w.v AND hist.seq <= w.e) AS value, w.e AS seq FROM (SELECT v, {batch_end('q')} AS e FROM (SELECT v, greatest(min(seq), 1) AS q FROM hist WHERE level <= 3 GROUP BY v)) w"))
def _(s, d):
    """A trigger on a growing graph: its rows come with the batch in which a vertex first meets it, once."""
    g = LiveGraph(s).register(rules.bfs()).init("level", source_of(s, d, "activity")).on(tl.Trigger("near", lambda x: x <= 3), "level")
    return in_batches(g, load_view(s, d, "activity"), 4).fired_rows()


LABEL_HISTORY = (
    "seen AS (SELECT v, min(q) AS q FROM (SELECT a AS v, q FROM sy) GROUP BY v), "
    "h(v, l, q) USING KEY (v, l) AS (SELECT v, v, q FROM seen UNION (SELECT sy.b, h.l, min(greatest(h.q, sy.q)) FROM h JOIN sy ON sy.a = h.v "
    "LEFT JOIN recurring.h AS o ON o.v = sy.b AND o.l = h.l WHERE h.l < sy.b AND (o.q IS NULL OR greatest(h.q, sy.q) < o.q) GROUP BY sy.b, h.l)), "
    "best AS (SELECT v, q AS seq, min(l) AS label FROM h GROUP BY v, q)"
)


def label_history_sql(view: str) -> str:
    w = With(VIEWS[view])
    w.parts.append(LABEL_HISTORY)
    return w.select("SELECT v, seq, label FROM (SELECT *, min(label) OVER (PARTITION BY v ORDER BY seq ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS b FROM best) WHERE b IS NULL OR label < b")


for _view in ("basket2", "talk"):

    @query(f"timeline_cc_{_view}", label_history_sql(_view))
    def _(s, d, view=_view):
        """Every event at which a vertex's component got a smaller least id."""
        return tl.timeline(rules.components(), edges_of(s, d, view), None, hops=2)


def flows_sql(view: str, k: int, rule: str, start: str, tail: str) -> str:
    w = With(VIEWS[view]).add("src", sources_sql(k))
    w.parts.append(f"r(v, i, x) USING KEY (v, i) AS (SELECT v, i, {start}::BIGINT FROM src UNION (SELECT sy.b, r.i, min({rule}) FROM r JOIN sy ON sy.a = r.v LEFT JOIN recurring.r AS o ON o.v = sy.b AND o.i = r.i WHERE o.x IS NULL OR {rule} < o.x GROUP BY sy.b, r.i))")
    return w.select(tail)


@query("timeline_mask_activity", flows_sql("activity", 5, "greatest(r.x, sy.q)", "0", "SELECT v, x AS seq, sum(sum(1::BIGINT << i::INT)) OVER (PARTITION BY v ORDER BY x)::BIGINT AS mask FROM r GROUP BY v, x"))
def _(s, d):
    """Every event at which a vertex's set of sources grew."""
    sources = pick_sources(s, d, "activity", 5)
    return tl.mask_history(tl.flows(rules.first_connection(), edges_of(s, d, "activity"), sources))


@query("multi_st_flows_purchase", flows_sql("purchase", 6, "r.x + 1", "1", "SELECT v, i::BIGINT AS source, x AS level FROM r"))
def _(s, d):
    """Independent flows, one for each source, in one state keyed by source and vertex."""
    return tl.flows(rules.bfs(), edges_of(s, d, "purchase"), pick_sources(s, d, "purchase", 6))


@query("centrality_activity", flows_sql("activity", 8, "r.x + 1", "1", "SELECT v, round(sum(1.0::DOUBLE / (x - 1)) FILTER (x > 1), 9) AS harmonic, count(*) AS reached FROM r GROUP BY v"))
def _(s, d):
    """Harmonic closeness to eight pivots, from their levels."""
    return static_graph.harmonic(tl.flows(rules.bfs(), edges_of(s, d, "activity"), pick_sources(s, d, "activity", 8)))


# ---- layouts, orders and sources ----------------------------------------------------------


@query("live_bfs_bucketed_purchase", With(VIEWS["purchase"]).fix("r", BFS).select("SELECT v, x AS level FROM r"))
def _(s, d):
    """Edges as bucketed tables from the first merge on."""
    g = LiveGraph(s, buckets=8, fanout=2).register(rules.bfs()).init("level", source_of(s, d, "purchase"))
    return in_batches(g, load_view(s, d, "purchase"), 5).state()


@query("interleaved_order_cc", With(VIEWS["activity"]).fix("r", LABEL, None).select("SELECT v, x AS label FROM r"))
def _(s, d):
    """Four streams in another legal order, batch by batch: the same state."""
    streams = topology.split_streams(load_view(s, d, "activity"), 4)
    return in_batches(LiveGraph(s, hops=2).register(rules.components()), topology.interleave(streams, 3), 3).state()


@query("random_order_sssp", With(VIEWS["activity"]).fix("r", SSSP).select("SELECT v, x AS cost FROM r"))
def _(s, d):
    ev = topology.shuffled(load_view(s, d, "activity"), 7)
    return in_batches(LiveGraph(s, hops=2).register(rules.sssp()).init("cost", source_of(s, d, "activity")), ev, 3).state()



@query("largest_component_source", With(VIEWS["session"].replace("event_id AS dst", "event_id AS dst")).fix("r", LABEL, None).add("top", "SELECT x FROM r GROUP BY x ORDER BY count(*) DESC, x LIMIT 1").select(f"SELECT v AS source FROM r WHERE x = (SELECT x FROM top) ORDER BY {MD5.format('v')}, v LIMIT 1"))
def _(s, d):
    return s.createDataFrame([(v,) for v in topology.sources_inside(static_graph.contract(edges_of(s, d, "session")), 1)], "source long")


@query("adversarial_cascade_session", With(VIEWS["session"]).fix("r", LABEL, None).select("SELECT v, x AS label FROM r"))
def _(s, d):
    """The first edge of every path comes last, as deep a cascade as the paths are long."""
    ev = load_view(s, d, "session")
    heads = ev.join(ev.select(F.col("dst").alias("src")), "src", "left_anti").select("seq")
    g = LiveGraph(s, hops=8).register(rules.components())
    g.ingest(ev.join(heads, "seq", "left_anti"))
    g.ingest(ev.join(heads, "seq", "left_semi"))
    return g.state()


# ---- whole order lines, where basket2 holds a part of them --------------------------------


@query("static_cc_purchase", With(VIEWS["purchase"]).fix("r", LABEL, None).select("SELECT v, x AS label FROM r"))
def _(s, d):
    return static_graph.contract(edges_of(s, d, "purchase"))


@query("when_connected_purchase", With(VIEWS["purchase"]).fix("r", FIRST).select("SELECT v, x AS seq FROM r"))
def _(s, d):
    return first(s, d, "purchase")


@query("snapshot_series_cc_purchase", per_cut_sql("purchase", LABEL, "label", None))
def _(s, d):
    return snapshots.series(rules.components(), load_view(s, d, "purchase"), cut_list(s, d, "purchase")).filter("cut_id < 3")


@query("multi_st_pairs_purchase", reach_sql("purchase", 8, "SELECT v, i::BIGINT AS source FROM r"))
def _(s, d):
    return masks(s, d, "purchase", 8).select("v", F.explode(F.sequence(F.lit(0), F.lit(7))).alias("i"), "m0").filter(F.expr("(m0 >> i) & 1 = 1")).select("v", F.col("i").cast("long").alias("source"))


# ---- measures -----------------------------------------------------------------------------


@query("edges_at_cuts", f"WITH ev AS ({VIEWS['activity']}) " + " UNION ALL ".join(f"SELECT {i}::BIGINT AS cut_id, count(*) AS events, count(DISTINCT (src, dst)) AS pairs FROM ev WHERE seq <= (SELECT floor(max(seq) * {c}) FROM ev)" for i, c in enumerate(CUTS)))
def _(s, d):
    return metrics.edges_at(load_view(s, d, "activity"), cut_list(s, d, "activity"))


@query("balance_imbalance", f"WITH ev AS ({VIEWS['supply']}), e AS (SELECT src FROM ev UNION ALL SELECT dst FROM ev WHERE src <> dst), g AS (SELECT src, count(*) AS n FROM e GROUP BY src), p AS (SELECT {MD5.format('src')} % 8 AS k, count(*) AS vertices, sum(n)::BIGINT AS edges FROM g GROUP BY 1) SELECT floor(max(vertices) * 1000 / avg(vertices))::BIGINT AS vertices_imbalance, floor(max(edges) * 1000 / avg(edges))::BIGINT AS edges_imbalance FROM p")
def _(s, d):
    return topology.imbalance(topology.balance(load_view(s, d, "supply"), 8))


@query("sizes_on_disk")
def _(s, d):
    """Bytes of each view's events and of its edges, compressed; no SQL, as sizes belong to the written files."""
    rows = [(v, metrics.disk_bytes(load_view(s, d, v)), metrics.disk_bytes(edges_of(s, d, v))) for v in ("activity", "purchase", "talk")]
    return s.createDataFrame(rows, "view string, event_bytes long, edge_bytes long")


@query("static_triangles_rmat", f"WITH ev AS ({TOGETHER}), e AS (SELECT DISTINCT least(src, dst) AS a, greatest(src, dst) AS b FROM ev WHERE src <> dst) SELECT v, count(*) AS triangles FROM (SELECT unnest([x.a, x.b, y.b]) AS v FROM e x JOIN e y ON x.b = y.a JOIN e z ON z.a = x.a AND z.b = y.b) GROUP BY v")
def _(s, d):
    """Triangles as once of a generated graph (hence the name), of the parts that neighbouring order lines join."""
    return static_graph.triangles(together(s, d))


@query("topology_changes_in_place", f"WITH {DELETED.format(VIEWS['activity'])} SELECT src, dst, min(weight) AS weight FROM (SELECT src, dst, weight FROM ev UNION ALL SELECT dst, src, weight FROM ev) e WHERE NOT EXISTS (SELECT 1 FROM gone g WHERE (g.src = e.src AND g.dst = e.dst) OR (g.src = e.dst AND g.dst = e.src)) GROUP BY src, dst")
def _(s, d):
    """The edges of a graph after deletes: tombstones over parts, before and after these are merged."""
    ev = load_view(s, d, "activity")
    g = LiveGraph(s, fanout=3).register(rules.components())
    dels = dl.derived_deletes(ev).select((F.col("seq") + 10_000_000).alias("seq"), "src", "dst", F.lit(None).cast("long").alias("weight"), F.lit("del").alias("op"))
    in_batches(g, ev, 4)
    g.ingest(dels)
    return lightest(g.edges).select("src", "dst", "weight")


