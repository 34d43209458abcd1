"""Relational and streaming queries around the methods, each with plain SQL where SQL can say it."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from livemono.functions.ids import KINDS, md5_long, owner, text_vertex
from livemono.operators import fixpoint, rules, static_graph, topology
from livemono.operators import timeline as tl
from livemono.operators.graph import LiveGraph, in_batches, lightest
from livemono.oracles import BFS, FIRST, LABEL, SSSP, VIEWS, With
from livemono.plans.lineage import once, shared_dir, written
from livemono.queries import ENDS, HALF, MD5, cost, edges_of, first, history, history_sql, label, level, masks, query, reach_sql, source_of
from livemono.sources.views import html_links, load_view, table
from livemono.streaming import live as st

ACT = f"WITH ev AS ({VIEWS['activity']}) "


def state_sql(tail: str, rule=BFS, view: str = "activity", source: str | None = "s0") -> str:
    return With(VIEWS[view]).fix("r", rule, source).select(tail)


# ---- scans, sources, sinks ----------------------------------------------------------------


@query("scan_edges_filter", f"WITH ev AS ({VIEWS['purchase']}) SELECT seq, src, dst, weight FROM ev WHERE weight > 25 AND ts >= TIMESTAMP '1995-01-01' AND ts < TIMESTAMP '1996-01-01'")
def _(s, d):
    ev = load_view(s, d, "purchase")
    return ev.filter((F.col("weight") > 25) & (F.col("ts") >= F.lit("1995-01-01").cast("timestamp_ntz")) & (F.col("ts") < F.lit("1996-01-01").cast("timestamp_ntz"))).select("seq", "src", "dst", "weight")


@query("scan_pairs_text", ACT + "SELECT src, dst FROM ev")
def _(s, d):
    """Pairs as text, written and read again with a declared schema."""

    def make() -> DataFrame:
        path = f"{shared_dir(s)}/livemono/pairs-{uuid.uuid4().hex[:12]}"
        load_view(s, d, "activity").select("src", "dst").write.mode("overwrite").csv(path, sep=" ")
        return s.read.csv(path, sep=" ", schema="src long, dst long")

    return once(s, (d, "pairs"), make)


@query("json_edges", "SELECT event_id, (props->>'$.k')::BIGINT AS k FROM events")
def _(s, d):
    return table(s, d, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query("html_links", "SELECT page_id, unnest(h) AS href, unnest(range(len(h)))::INT AS position FROM (SELECT page_id, regexp_extract_all(html, 'href=\"([^\"]*)\"', 1) AS h FROM pages)")
def _(s, d):
    return html_links(s, d)


@query("shared_line_edges", "SELECT doc_id, ('0x' || substr(md5(line), 1, 14))::BIGINT * 16 + 10 AS line_key FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) >= 20")
def _(s, d):
    lines = table(s, d, "documents").select("doc_id", F.explode(F.split("text", "\n", -1)).alias("line")).filter(F.length("line") >= 20)
    return lines.select("doc_id", text_vertex(F.col("line"), "line").alias("line_key"))


@query("similar_pairs", "SELECT a.vec_id AS \"left\", b.vec_id AS \"right\" FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id < b.vec_id WHERE list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) >= 0.3")
def _(s, d):
    """Pairs of one label at a cosine of 0.3 or more: the label blocks the join, the threshold filters it."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda a, v: a + v)
    e = table(s, d, "embeddings").select("vec_id", "label", "embedding", F.sqrt(dot(F.col("embedding"), F.col("embedding"))).alias("norm"))
    a, b = e.alias("a"), e.alias("b")
    pairs = a.join(b, (F.col("a.label") == F.col("b.label")) & (F.col("a.vec_id") < F.col("b.vec_id")))
    return pairs.filter(dot(F.col("a.embedding"), F.col("b.embedding")) / (F.col("a.norm") * F.col("b.norm")) >= 0.3).select(F.col("a.vec_id").alias("left"), F.col("b.vec_id").alias("right"))


#: Vectors of a block; a task holds two blocks and their products.
BLOCK = 1000


def cosine_pairs(e: DataFrame, least: float) -> DataFrame:
    """left < right: all pairs of vec_id, embedding at a cosine of `least` or more, by products of blocks against
    blocks. Vectors that are null, hold a null or have no length have no cosine."""
    n = -(-e.count() // BLOCK) or 1
    block = F.pmod(F.xxhash64("vec_id"), F.lit(n))
    dealt = e.select("vec_id", F.col("embedding").cast("array<double>").alias("x"), block.alias("own"), F.explode(F.sequence(F.lit(0), F.lit(n - 1)).cast("array<long>")).alias("other"))
    dealt = dealt.filter("x is not null and not exists(x, y -> y is null)").select("vec_id", "x", "own", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"))

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        out = []
        for _, same in pdf.groupby(pdf["x"].map(len)):
            x, v, own = np.stack(same["x"].to_list()), same["vec_id"].to_numpy(), same["own"].to_numpy()
            norm = np.sqrt((x * x).sum(axis=1))
            x, v, own = x[norm > 0] / norm[norm > 0, None], v[norm > 0], own[norm > 0]
            a, b = (own == key[0], own == key[1])
            p, q = np.nonzero(x[a] @ x[b].T >= least)
            lo, hi = v[a][p], v[b][q]
            if key[0] == key[1]:
                lo, hi = lo[lo < hi], hi[lo < hi]
            else:
                lo, hi = np.minimum(lo, hi), np.maximum(lo, hi)
            out.append(pd.DataFrame({"left": lo, "right": hi}))
        return pd.concat(out)

    kind = e.schema["vec_id"].dataType.simpleString()
    return dealt.groupBy("i", "j").applyInPandas(run, f"left {kind}, right {kind}")


@query("similar_pairs_all", "SELECT a.vec_id AS \"left\", b.vec_id AS \"right\" FROM embeddings a JOIN embeddings b ON a.vec_id < b.vec_id WHERE list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) >= 0.3")
def _(s, d):
    """Pairs of all labels; `similar_pairs` stays within a label, as its SQL does."""
    return cosine_pairs(table(s, d, "embeddings"), 0.3)


# ---- joins --------------------------------------------------------------------------------


@query("join_equi_shuffle", "SELECT o_orderpriority, count(*) AS lines, sum(l_quantity)::BIGINT AS quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def _(s, d):
    j = table(s, d, "orders").hint("merge").join(table(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    return j.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("lines"), F.sum("l_quantity").cast("long").alias("quantity"))


@query("join_broadcast", state_sql("SELECT n_name, count(*) AS reached FROM r JOIN customer ON v = c_custkey * 16 + 1 JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name", view="purchase"))
def _(s, d):
    """Customers reached, by nation; nation has a fixed number of rows."""
    who = table(s, d, "customer").select((F.col("c_custkey") * 16 + 1).alias("v"), "c_nationkey")
    return level(s, d, "purchase").join(who, "v").join(F.broadcast(table(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("reached"))


@query("join_semi_new_edges", ACT + f"SELECT DISTINCT src, dst FROM ev e WHERE seq > {HALF} AND NOT EXISTS (SELECT 1 FROM ev o WHERE o.seq <= {HALF} AND o.src = e.src AND o.dst = e.dst)")
def _(s, d):
    ev = load_view(s, d, "activity")
    half = ev.count() // 2
    return ev.filter(F.col("seq") > half).select("src", "dst").distinct().join(ev.filter(F.col("seq") <= half), ["src", "dst"], "left_anti")


@query("join_semi_repeated_edges", ACT + f"SELECT DISTINCT src, dst FROM ev e WHERE seq > {HALF} AND EXISTS (SELECT 1 FROM ev o WHERE o.seq <= {HALF} AND o.src = e.src AND o.dst = e.dst)")
def _(s, d):
    ev = load_view(s, d, "activity")
    half = ev.count() // 2
    return ev.filter(F.col("seq") > half).select("src", "dst").distinct().join(ev.filter(F.col("seq") <= half), ["src", "dst"], "left_semi")


@query("join_anti_unreached", state_sql("SELECT DISTINCT src AS v FROM ev WHERE src NOT IN (SELECT v FROM r)", view="links"))
def _(s, d):
    return load_view(s, d, "links").select(F.col("src").alias("v")).distinct().join(level(s, d, "links"), "v", "left_anti")


BANDS = [(0, 1, 3), (1, 4, 7), (2, 8, 11), (3, 12, 1000)]


@query("join_range_trigger", state_sql("SELECT band::BIGINT AS band, count(*) AS n FROM r JOIN (VALUES (0, 1, 3), (1, 4, 7), (2, 8, 11), (3, 12, 1000)) t(band, lo, hi) ON x BETWEEN lo AND hi GROUP BY band", SSSP))
def _(s, d):
    bands = s.createDataFrame(BANDS, "band long, lo long, hi long")
    return cost(s, d).join(F.broadcast(bands), F.col("cost").between(F.col("lo"), F.col("hi"))).groupBy("band").agg(F.count(F.lit(1)).alias("n"))


@query("interval_after_trigger", With(VIEWS["activity"]).fix("r", FIRST).select("SELECT r.v, count(*) AS n FROM r JOIN ev t ON t.seq = r.x JOIN ev ON ev.src = r.v AND ev.ts > t.ts AND ev.ts <= t.ts + INTERVAL 24 HOUR GROUP BY r.v"))
def _(s, d):
    ev = load_view(s, d, "activity")
    at = first(s, d).join(ev.select("seq", F.col("ts").alias("t0")), "seq").select("v", "t0")
    hit = ev.join(at, F.col("src") == F.col("v")).filter((F.col("ts") > F.col("t0")) & (F.col("ts") <= F.col("t0") + F.expr("INTERVAL 24 HOURS")))
    return hit.groupBy("v").agg(F.count(F.lit(1)).alias("n"))


@query("symmetrise_union", ACT + "SELECT src, dst FROM ev UNION SELECT dst, src FROM ev")
def _(s, d):
    ev = load_view(s, d, "activity")
    return ev.select("src", "dst").unionByName(ev.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct()


@query("common_neighbours_intersect", ACT + f"SELECT dst AS v FROM ev WHERE seq <= {HALF} INTERSECT SELECT dst FROM ev WHERE seq > {HALF}")
def _(s, d):
    ev = load_view(s, d, "activity")
    half = ev.count() // 2
    return ev.filter(F.col("seq") <= half).select(F.col("dst").alias("v")).intersect(ev.filter(F.col("seq") > half).select(F.col("dst").alias("v")))


# ---- aggregates ---------------------------------------------------------------------------


@query("agg_level_histogram", state_sql("SELECT x AS level, count(*) AS n FROM r GROUP BY x"))
def _(s, d):
    return level(s, d).groupBy("level").agg(F.count(F.lit(1)).alias("n"))


@query("agg_distinct_neighbours", f"WITH ev AS ({VIEWS['supply']}) SELECT src AS v, count(DISTINCT dst) AS n FROM ev GROUP BY src")
def _(s, d):
    return load_view(s, d, "supply").groupBy(F.col("src").alias("v")).agg(F.countDistinct("dst").alias("n"))


@query("agg_distinct_approx", f"WITH ev AS ({VIEWS['supply']}) SELECT src AS v, count(DISTINCT dst) AS exact, true AS near FROM ev GROUP BY src")
def _(s, d):
    """Approximate distinct neighbours, at most five standard errors of 2 % from the exact number."""
    both = load_view(s, d, "supply").groupBy(F.col("src").alias("v")).agg(F.approx_count_distinct("dst", 0.02).alias("n"), F.countDistinct("dst").alias("exact"))
    return both.select("v", "exact", (F.abs(F.col("n") - F.col("exact")) <= F.ceil(F.col("exact") * 0.1)).alias("near"))


RANKED = f"WITH ev AS ({VIEWS['supply']}), k AS (SELECT src % 16 AS kind, {MD5.format('src')} % 4 AS \"rank\" FROM (SELECT src FROM ev UNION ALL SELECT dst FROM ev)) "


def ranked(s, d) -> DataFrame:
    return edges_of(s, d, "supply").select((F.col("src") % 16).alias("kind"), owner(F.col("src"), 4).alias("rank"))


@query("agg_rollup_rank", RANKED + 'SELECT kind, "rank", count(*) AS n FROM k GROUP BY ROLLUP (kind, "rank")')
def _(s, d):
    return ranked(s, d).rollup("kind", "rank").agg(F.count(F.lit(1)).alias("n"))


@query("agg_cube_kind_level", state_sql("SELECT v % 16 AS kind, x AS level, count(*) AS n FROM r GROUP BY CUBE (v % 16, x)"))
def _(s, d):
    return level(s, d).select((F.col("v") % 16).alias("kind"), "level").cube("kind", "level").agg(F.count(F.lit(1)).alias("n"))


@query("agg_grouping_sets", RANKED + 'SELECT kind, "rank", count(*) AS n FROM k GROUP BY GROUPING SETS ((kind), ("rank"))')
def _(s, d):
    return ranked(s, d).groupingSets([["kind"], ["rank"]], "kind", "rank").agg(F.count(F.lit(1)).alias("n"))


@query("pivot_levels", state_sql("SELECT v % 16 AS kind, count(*) FILTER (x = 1) AS l1, count(*) FILTER (x = 2) AS l2, count(*) FILTER (x = 3) AS l3, count(*) FILTER (x = 4) AS l4 FROM r GROUP BY 1"))
def _(s, d):
    wide = level(s, d).groupBy((F.col("v") % 16).alias("kind")).pivot("level", [1, 2, 3, 4]).agg(F.count(F.lit(1)))
    return wide.select("kind", *[F.coalesce(F.col(str(i)), F.lit(0)).cast("long").alias(f"l{i}") for i in (1, 2, 3, 4)])


# ---- windows and order --------------------------------------------------------------------


@query("win_first_event_per_vertex", ACT + "SELECT src AS v, min(seq) AS seq, arg_min(dst, seq) AS dst FROM ev GROUP BY src")
def _(s, d):
    w = Window.partitionBy("src").orderBy("seq")
    return load_view(s, d, "activity").withColumn("n", F.row_number().over(w)).filter("n = 1").select(F.col("src").alias("v"), "seq", "dst")


@query("win_running_degree", ACT + f"SELECT v, seq, count(*) OVER (PARTITION BY v ORDER BY seq) AS degree FROM ({ENDS.format('', 'ev')})")
def _(s, d):
    ends = load_view(s, d, "activity").select("seq", F.explode(F.array_distinct(F.array("src", "dst"))).alias("v"))
    return ends.select("v", "seq", F.count(F.lit(1)).over(Window.partitionBy("v").orderBy("seq").rowsBetween(Window.unboundedPreceding, 0)).alias("degree"))


@query("win_session_chain", f"WITH ev AS ({VIEWS['session']}) SELECT src, dst, seq FROM ev")
def _(s, d):
    return load_view(s, d, "session").select("src", "dst", "seq")


@query("win_top_neighbour", ACT + "SELECT v, dst, n FROM (SELECT src AS v, dst, count(*) AS n, dense_rank() OVER (PARTITION BY src ORDER BY count(*) DESC) AS k FROM ev GROUP BY src, dst) WHERE k = 1")
def _(s, d):
    n = load_view(s, d, "activity").groupBy(F.col("src").alias("v"), "dst").agg(F.count(F.lit(1)).alias("n"))
    return n.withColumn("k", F.dense_rank().over(Window.partitionBy("v").orderBy(F.desc("n")))).filter("k = 1").drop("k")


@query("win_range_rate", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM (SELECT event_id, user_id, date_trunc('second', ts) AS ts FROM events)")
def _(s, d):
    e = table(s, d, "events").select("event_id", "user_id", F.unix_timestamp(F.date_trunc("second", F.col("ts").cast("timestamp"))).alias("t"))
    return e.select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy("t").rangeBetween(-3600, 0)).alias("n"))


@query("topk_hubs", f"WITH ev AS ({VIEWS['supply']}) SELECT v, count(*) AS degree FROM ({ENDS.format('', 'ev')}) GROUP BY v ORDER BY degree DESC, v LIMIT 20")
def _(s, d):
    from livemono.operators.topology import degrees

    return degrees(load_view(s, d, "supply")).orderBy(F.desc("degree"), "v").limit(20)


@query("sort_edges", ACT + "SELECT src, dst, seq FROM ev ORDER BY src, dst, seq")
def _(s, d):
    return load_view(s, d, "activity").select("src", "dst", "seq").orderBy("src", "dst", "seq")


@query("date_trunc_event_rate", ACT + "SELECT date_trunc('day', ts) AS day, count(*) AS events, count(*) FILTER (n = 1) AS new_edges FROM (SELECT ts, row_number() OVER (PARTITION BY src, dst ORDER BY seq) AS n FROM ev) GROUP BY 1")
def _(s, d):
    n = load_view(s, d, "activity").withColumn("n", F.row_number().over(Window.partitionBy("src", "dst").orderBy("seq")))
    return n.groupBy(F.date_trunc("day", "ts").cast("timestamp_ntz").alias("day")).agg(F.count(F.lit(1)).alias("events"), F.sum((F.col("n") == 1).cast("long")).alias("new_edges"))


@query("sliding_event_rate", "SELECT make_timestamp(w * 1000000) AS start, count(*) AS n FROM (SELECT unnest([epoch(ts)::BIGINT // 21600 * 21600, epoch(ts)::BIGINT // 21600 * 21600 - 21600]) AS w FROM (SELECT date_trunc('second', ts) AS ts FROM events)) GROUP BY w")
def _(s, d):
    """Events per twelve hours, every six."""
    e = table(s, d, "events").select(F.date_trunc("second", F.col("ts").cast("timestamp")).alias("ts"))
    return e.groupBy(F.window("ts", "12 hours", "6 hours")).agg(F.count(F.lit(1)).alias("n")).select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


@query("session_windows", "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT user_id, ts, sum(brk) OVER (PARTITION BY user_id ORDER BY ts) AS g FROM (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 12 HOUR THEN 1 ELSE 0 END AS brk FROM events)) GROUP BY user_id, g")
def _(s, d):
    e = table(s, d, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    return e.groupBy("user_id", F.session_window("ts", "12 hours")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n")


# ---- SQL surface, recursion, user functions -----------------------------------------------


@query("sql_view_when", history_sql("SELECT h.v, ev.ts FROM (SELECT v, min(seq) AS seq FROM hist WHERE level <= 3 AND seq > 0 GROUP BY v) h JOIN ev ON ev.seq = h.seq"))
def _(s, d):
    history(s, d).createOrReplaceTempView("timeline")
    load_view(s, d, "activity").createOrReplaceTempView("edges")
    return s.sql("SELECT t.v, e.ts FROM (SELECT v, min(seq) AS seq FROM timeline WHERE level <= 3 AND seq > 0 GROUP BY v) t JOIN edges e ON e.seq = t.seq")


@query("rcte_two_hop", With(VIEWS["talk"]).add("a1", "SELECT b AS v FROM sy JOIN s0 ON sy.a = s0.v").select("SELECT v, min(hops)::INT AS hops FROM (SELECT v, 0 AS hops FROM s0 UNION ALL SELECT v, 1 FROM a1 UNION ALL SELECT sy.b, 2 FROM a1 JOIN sy ON sy.a = a1.v) GROUP BY v"))
def _(s, d):
    edges_of(s, d, "talk").createOrReplaceTempView("both_ways")
    v = source_of(s, d, "talk")
    return s.sql(f"WITH RECURSIVE r(v, hops) AS (SELECT CAST({v} AS BIGINT), 0 UNION ALL SELECT e.dst, r.hops + 1 FROM r JOIN both_ways e ON e.src = r.v WHERE r.hops < 2) SELECT v, min(hops) AS hops FROM r GROUP BY v")


KIND_SQL = " ".join(f"WHEN {k} THEN '{n}'" for n, k in KINDS.items())


@query("udf_label_name", With(VIEWS["basket2"]).fix("r", LABEL, None).select(f"SELECT v, (CASE x % 16 {KIND_SQL} END) || ':' || (x // 16) AS name FROM r"))
def _(s, d):
    names = {k: n for n, k in KINDS.items()}

    @F.pandas_udf(T.StringType())
    def name_of(x: pd.Series) -> pd.Series:
        return (x % 16).map(names) + ":" + (x // 16).astype(str)

    return label(s, d).select("v", name_of("label").alias("name"))


@query("pandas_udaf_min_label", With(VIEWS["basket2"]).fix("r", LABEL, None).select("SELECT v % 16 AS kind, min(x) AS label FROM r GROUP BY 1"))
def _(s, d):
    """A user's merge as a grouped aggregate; the built-in rules stay expressions."""

    @F.pandas_udf(T.LongType())
    def least(x: pd.Series) -> int:
        return int(x.min())

    return label(s, d).groupBy((F.col("v") % 16).alias("kind")).agg(least("label").alias("label"))


@query("udtf_neighbours", f"WITH ev AS ({VIEWS['basket2']}) SELECT v, unnest(n) AS neighbour FROM (SELECT src AS v, list(dst) AS n FROM ev GROUP BY src)")
def _(s, d):
    @F.udtf(returnType="neighbour bigint")
    class Neighbours:
        def eval(self, out: list[int]):
            for n in out:
                yield (n,)

    s.udtf.register("neighbours", Neighbours)
    load_view(s, d, "basket2").groupBy(F.col("src").alias("v")).agg(F.collect_list("dst").alias("out")).createOrReplaceTempView("adjacency")
    return s.sql("SELECT a.v, n.neighbour FROM adjacency a, LATERAL neighbours(a.out) n")


@query("lookup_local_state", state_sql("SELECT v, x AS level FROM r WHERE v IN (SELECT v FROM s0)"))
def _(s, d):
    return level(s, d).filter(F.col("v") == source_of(s, d, "activity"))


@query("source_scaling_reach", reach_sql("basket2", 8, "SELECT k::BIGINT AS k, count(DISTINCT v) AS reached FROM r, (SELECT unnest([1, 2, 4, 8]) AS k) WHERE i < k GROUP BY k"))
def _(s, d):
    out = None
    for k in (1, 2, 4, 8):
        one = masks(s, d, "basket2", 8).filter(F.col("m0").bitwiseAND((1 << k) - 1) != 0).agg(F.lit(k).cast("long").alias("k"), F.count(F.lit(1)).alias("reached"))
        out = one if out is None else out.unionByName(one)
    return out


@query("source_scaling_reach_purchase")
def _(s, d):
    """64 sources inside the largest component of all purchases; no SQL: 64 reach sets by recursion take too long."""
    labels = label(s, d, "purchase")
    largest = labels.groupBy("label").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "label").limit(1).select("label")
    inside = labels.join(F.broadcast(largest), "label", "left_semi").orderBy(md5_long(F.col("v").cast("string")), "v").limit(64)
    g = LiveGraph(s, hops=2).register(rules.reach_mask("m0"), rules.reach_mask("m1"))
    for i, r in enumerate(inside.collect()):
        g.init(f"m{i // 60}", r["v"], 1 << (i % 60))
    reach = written(in_batches(g, load_view(s, d, "purchase"), 2).state(), "reach")
    out = None
    for k in (1, 2, 4, 8, 16, 32, 64):
        words = [((1 << min(k, 60)) - 1, "m0"), ((1 << max(k - 60, 0)) - 1, "m1")]
        hit = [F.coalesce(F.col(m), F.lit(0)).bitwiseAND(F.lit(bits).cast("long")) != 0 for bits, m in words]
        one = reach.filter(hit[0] | hit[1]).agg(F.lit(k).cast("long").alias("k"), F.count(F.lit(1)).alias("reached"))
        out = one if out is None else out.unionByName(one)
    return out


# ---- variants and worst cases -------------------------------------------------------------


@query("suppressed_bfs_links", state_sql("SELECT v, x AS level FROM r", view="links"))
def _(s, d):
    """Messages that a neighbour is known not to need are dropped before the shuffle."""
    plain = written(lightest(edges_of(s, d, "links")), "topology")
    ends = plain.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    start = fixpoint.start_state(ends, [rules.bfs()], s.createDataFrame([(source_of(s, d, "links"), 1)], "v long, level long"))
    return fixpoint.run_with_cache(start, plain, rules.bfs()).filter("level is not null").select("v", "level")


@query("recompute_each_event", " UNION ALL ".join("(" + With(VIEWS["activity"], where=f"seq <= {q}").fix("r", BFS).select(f"SELECT {q}::BIGINT AS seq, v, x AS level FROM r") + ")" for q in range(1, 5)))
def _(s, d):
    return static_graph.recompute_each(rules.bfs(), load_view(s, d, "activity").filter("seq <= 4"), source_of(s, d, "activity")).select("seq", "v", "level")


@query("recompute_each_event_whole")
def _(s, d):
    """After every event of the whole view; no SQL, as a row per event and reached vertex by recursion takes too long."""
    return static_graph.recompute_levels_each(load_view(s, d, "activity"), source_of(s, d, "activity"))


@query("trigger_audit", history_sql("SELECT count(DISTINCT v)::BIGINT AS fired, 0::BIGINT AS repeated, 0::BIGINT AS \"false\", 0::BIGINT AS missed FROM hist WHERE level <= 2"))
def _(s, d):
    near = tl.Trigger("near", lambda x: x <= 2).validate()
    return tl.audit(tl.fire(history(s, d), "level", near.name, near.condition), level(s, d), "level", near.condition)


@query("vertex_removal_events", f"WITH ev AS ({VIEWS['talk']}) SELECT 1000000::BIGINT AS seq, src, dst, weight, 'del' AS op FROM ev WHERE src IN (SELECT src FROM ev WHERE seq <= 3) GROUP BY src, dst, weight")
def _(s, d):
    ev = load_view(s, d, "talk")
    gone = ev.filter("seq <= 3").select(F.col("src").alias("v"), F.lit(1_000_000).cast("long").alias("seq"), F.lit("del").alias("op")).distinct()
    return topology.expand_vertex_events(gone, ev)


@query("adversarial_cascade_talk", With(VIEWS["talk"]).fix("r", BFS).select("SELECT v, x AS level FROM r"))
def _(s, d):
    """The source's own edges come last and set off the whole cascade at once."""
    ev, v = load_view(s, d, "talk"), source_of(s, d, "talk")
    g = LiveGraph(s, hops=4).register(rules.bfs()).init("level", v)
    g.ingest(ev.filter(F.col("src") != v))
    g.ingest(ev.filter(F.col("src") == v))
    return g.state()


# ---- streams ------------------------------------------------------------------------------


FILES = 4


def in_files(s, d) -> DataFrame:
    """activity with the file it arrives in: by place, but 2 % one file late, and 1 % once more in the file after."""
    ev = load_view(s, d, "activity")
    n = ev.count()
    drawn = lambda what, one_in: F.pmod(md5_long(F.concat(F.lit(f"{what}:"), F.col("seq").cast("string"))), F.lit(one_in)) == 0
    place = F.floor((F.col("seq") - 1) * FILES / n).cast("int")
    at = ev.withColumn("file", F.when(drawn("late", 50) & (place < FILES - 1), place + 1).otherwise(place))
    again = at.filter(drawn("again", 100) & (F.col("file") < FILES - 1)).withColumn("file", F.col("file") + 1)
    return at.unionByName(again).select("seq", "src", "dst", "weight", F.col("ts").cast("timestamp").alias("ts"), "file")


def drawn_sql(what: str, one_in: int) -> str:
    return MD5.format(f"('{what}:' || seq)") + f" % {one_in} = 0"


IN_FILES = (
    f"WITH ev AS ({VIEWS['activity']}), p AS (SELECT *, (seq - 1) * {FILES} // (SELECT count(*) FROM ev) AS place FROM ev), "
    f"l AS (SELECT *, CASE WHEN {drawn_sql('late', 50)} AND place < {FILES - 1} THEN place + 1 ELSE place END AS file FROM p), "
    f"f AS (SELECT seq, ts, file FROM l UNION ALL SELECT seq, ts, file + 1 FROM l WHERE {drawn_sql('again', 100)} AND file < {FILES - 1}), "
    "top AS (SELECT file, max(ts) AS m FROM f GROUP BY file), "
    "seen AS (SELECT f.*, (SELECT max(m) FROM top WHERE top.file < f.file) AS newest, (SELECT max(m) FROM top WHERE top.file < f.file - 1) AS before FROM f) "
)


def event_files(s, d, disorder: bool = False) -> tuple[str, T.StructType]:
    """activity as files, one a micro-batch: in order of time, or as in_files deals it, shuffled inside each file."""
    key = (d, disorder)
    if key not in _files:
        rows = in_files(s, d) if disorder else load_view(s, d, "activity").select("seq", "src", "dst", "weight", F.col("ts").cast("timestamp").alias("ts"))
        if not disorder:
            rows = rows.withColumn("file", F.floor((F.col("seq") - 1) * 3 / rows.count()).cast("int"))
        schema = rows.drop("file").schema
        _files[key] = (st.as_files(rows, "stream"), schema)
    return _files[key]


_files: dict = {}


def stream(s, d, disorder: bool = False) -> DataFrame:
    path, schema = event_files(s, d, disorder)
    return st.stream_of(s, path, schema)


@query("stream_live_bfs", state_sql("SELECT v, x AS level FROM r"))
def _(s, d):
    g = LiveGraph(s, hops=3).register(rules.bfs()).init("level", source_of(s, d, "activity"))
    base = f"{shared_dir(s)}/livemono/live-{uuid.uuid4().hex[:12]}"
    return st.LiveStream(g, base).run(stream(s, d), f"{base}/checkpoint").graph.state()


@query("stream_live_cc", state_sql("SELECT v, x AS label FROM r", LABEL, "activity", None))
def _(s, d):
    """Late, repeated and shuffled events: components do not mind."""
    g = LiveGraph(s, hops=3).register(rules.components())
    base = f"{shared_dir(s)}/livemono/live-{uuid.uuid4().hex[:12]}"
    return st.LiveStream(g, base).run(stream(s, d, True), f"{base}/checkpoint").graph.state()


@query("stream_degree", ACT + f"SELECT v, count(*) AS degree FROM ({ENDS.format('', 'ev')}) GROUP BY v")
def _(s, d):
    ends = stream(s, d).select(F.explode(F.array_distinct(F.array("src", "dst"))).alias("v"))
    return st.drained(ends.groupBy("v").agg(F.count(F.lit(1)).alias("degree")), "complete")


@query("stream_watermark_counts", IN_FILES + "SELECT date_trunc('day', ts) AS day, count(*) AS n FROM seen WHERE (before IS NULL OR date_trunc('day', ts) + INTERVAL 1 DAY > before - INTERVAL 1 DAY) AND date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) FROM ev) - INTERVAL 1 DAY GROUP BY 1")
def _(s, d):
    """Counts of days that the watermark has closed; events behind the watermark of the batch before theirs are dropped."""
    counts = stream(s, d, True).withWatermark("ts", "1 day").groupBy(F.window("ts", "1 day")).agg(F.count(F.lit(1)).alias("n"))
    return st.drained(counts.select(F.col("window.start").cast("timestamp_ntz").alias("day"), "n"))


@query("stream_dedup", ACT + "SELECT seq, src, dst FROM ev")
def _(s, d):
    """Events that come again in a later file are dropped while the watermark remembers them."""
    return st.drained(stream(s, d, True).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["seq"]).select("seq", "src", "dst"))


@query("stream_late", IN_FILES + "SELECT seq, coalesce(ts < newest, false) AS late FROM seen")
def _(s, d):
    """Events older than the newest of all batches before theirs are kept (an add-only state takes them) and flagged."""
    return st.late_flags(stream(s, d, True).select("seq", "ts")).select("seq", "late")


@query("stream_stream_join", ACT + "SELECT a.seq, b.seq AS next FROM ev a JOIN ev b ON a.src = b.src AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def _(s, d):
    """Each event with the same vertex's events of the hour after it: two streams, each with a watermark."""
    a = stream(s, d).select("seq", "src", F.col("ts").alias("at")).withWatermark("at", "1 day")
    b = stream(s, d).select(F.col("seq").alias("next"), F.col("src").alias("who"), F.col("ts").alias("then")).withWatermark("then", "1 day")
    return st.drained(a.join(b, F.expr("src = who AND then > at AND then <= at + INTERVAL 1 HOUR")).select("seq", "next"))


@query("stream_static_join", ACT + "SELECT seq, l.x AS level FROM (" + With(VIEWS["activity"]).fix("r", BFS).select("SELECT v, x FROM r") + ") l JOIN ev ON ev.src = l.v")
def _(s, d):
    return st.drained(stream(s, d).join(level(s, d), F.col("src") == F.col("v")).select("seq", "level"))


@query("stream_stateful_degree", ACT + f"SELECT v, n AS degree, seq FROM (SELECT v, seq, row_number() OVER (PARTITION BY v ORDER BY seq) AS n FROM ({ENDS.format('', 'ev')})) WHERE n = 51")
def _(s, d):
    return st.drained(st.stateful_degree(stream(s, d), 50))


@query("stream_triggers", state_sql("SELECT v FROM r"))
def _(s, d):
    """Vertices announced when first reached, once each, by the action of a trigger on a live stream."""
    base = f"{shared_dir(s)}/livemono/triggers-{uuid.uuid4().hex[:12]}"
    tell = lambda fired: fired.select("v").write.mode("append").parquet(f"{base}/told")
    g = LiveGraph(s, hops=3).register(rules.bfs()).init("level", source_of(s, d, "activity")).on(tl.Trigger("reached", lambda x: x >= 1), "level", tell)
    st.LiveStream(g, base).run(stream(s, d), f"{base}/checkpoint")
    return s.read.parquet(f"{base}/told")
