"""The engine against goldens, exact replays and its own baselines."""

import heapq

import pytest
from pyspark.sql import functions as F

from livemono.operators import deletes as dl
from livemono.operators import rules, snapshots, static_graph, topology, visitor
from livemono.operators import timeline as tl
from livemono.operators.graph import LiveGraph, in_batches, lightest, oriented, with_parent
from livemono.sources.views import load_view, rmat
from livemono.streaming import live as st

DATA = "/root/testdata/sf0.001"


def frame(spark, rows):
    return spark.createDataFrame([(q, u, v, w) for q, u, v, w in rows], "seq long, src long, dst long, weight long")


def as_dict(df):
    return {r[0]: r[1] for r in df.collect()}


def dijkstra(rows, source, weighted=False, directed=False):
    out, nb = {}, {}
    for _, u, v, w in rows:
        nb.setdefault(u, []).append((v, w))
        if not directed:
            nb.setdefault(v, []).append((u, w))
    heap = [(1, source)]
    while heap:
        x, v = heapq.heappop(heap)
        if v not in out:
            out[v] = x
            for u, w in nb.get(v, []):
                heapq.heappush(heap, (x + (w if weighted else 1), u))
    return out


def events(spark, name, n=None):
    v = load_view(spark, DATA, name)
    rows = [(r["seq"], r["src"], r["dst"], r["weight"]) for r in v.orderBy("seq").collect()]
    return v, rows[:n]


GOLDEN = {"activity": (1000, 213, 115, 4, 367), "purchase": (6000, 769, 350, 4, 1156), "basket": (124, 9684, 2, 2, 3), "basket2": (255, 9540, 3, 3, 6), "session": (985, 1, 73, 73, 2701), "talk": (87, 11, 8, 2, 15)}


@pytest.mark.parametrize("name", GOLDEN)
def test_views_have_their_golden_levels(spark, name):
    n, source, reached, deepest, total = GOLDEN[name]
    _, rows = events(spark, name)
    assert len(rows) == n and rows[0][1] == source and [r[0] for r in rows] == list(range(1, n + 1))
    got = dijkstra(rows, source)
    assert (len(got), max(got.values()), sum(got.values())) == (reached, deepest, total)


def test_live_state_of_several_rules_equals_static(spark):
    v, rows = events(spark, "activity")
    g = LiveGraph(spark, hops=2).register(rules.bfs(), rules.sssp(), rules.components(), rules.first_connection())
    g.init("level", 213).init("cost", 213).init("seq", 213)
    in_batches(g, v, 3)
    state = {r["v"]: r for r in g.state().collect()}
    levels, costs = dijkstra(rows, 213), dijkstra(rows, 213, weighted=True)
    assert {k: r["level"] for k, r in state.items()} == levels
    assert {k: r["cost"] for k, r in state.items()} == costs
    assert {r["label"] for r in state.values()} == {5}
    seen, first = {213}, {213: 0}
    pending = []
    for q, a, b, _ in rows:
        pending.append((a, b))
        grown = True
        while grown:
            grown = False
            for x, y in pending:
                for p, o in ((x, y), (y, x)):
                    if p in seen and o not in seen:
                        seen.add(o)
                        first[o] = q
                        grown = True
    assert {k: r["seq"] for k, r in state.items()} == first
    assert max(first.values()) == 352 and sum(first.values()) == 11435


def test_history_equals_replay(spark):
    """308 strict improvements at this scale, early deep levels included."""
    v, rows = events(spark, "activity")
    got = {(r["v"], r["seq"], r["level"]) for r in tl.timeline(rules.bfs(), oriented(v), [(213, 0)], hops=2).collect()}
    nb, level, want = {}, {213: 1}, {(213, 0, 1)}
    for q, a, b, _ in rows:
        nb.setdefault(a, set()).add(b)
        nb.setdefault(b, set()).add(a)
        todo, changed = [a, b], {}
        while todo:
            x = todo.pop()
            for y in nb[x]:
                if x in level and level[x] + 1 < level.get(y, 1 << 30):
                    level[y] = changed[y] = level[x] + 1
                    todo.append(y)
        want |= {(y, q, k) for y, k in changed.items()}
    assert got == want and len(want) == 308


def test_weighted_history_keeps_later_lighter_edges(spark):
    rows = frame(spark, [(1, 1, 2, 9), (2, 2, 3, 1), (5, 1, 2, 3)])
    got = sorted(map(tuple, tl.timeline(rules.sssp(), oriented(rows), [(1, 0)], weighted=True).select("v", "seq", "cost").collect()))
    assert got == [(1, 0, 1), (2, 1, 10), (2, 5, 4), (3, 2, 11), (3, 5, 5)]


def test_versioned_cut_respects_edges_after_it(spark):
    """A previous message must not cross a new edge."""
    rows = spark.createDataFrame([(1, 1, 2, 1, 0), (2, 3, 4, 1, 0), (3, 2, 3, 1, 1)], "seq long, src long, dst long, weight long, version int")
    got = {(r["cut_id"], r["v"]): r["level"] for r in snapshots.versioned(rules.bfs(), rows, 1).collect()}
    assert got == {(0, 1): 1, (0, 2): 2, (1, 1): 1, (1, 2): 2, (1, 3): 3, (1, 4): 4}


def test_hand_made_frames(spark):
    three = frame(spark, [(1, 1, 2, 1), (2, 2, 3, 1), (3, 3, 4, 1), (4, 2, 5, 1), (5, 5, 3, 1), (6, 5, 4, 1), (7, 1, 4, 1)])
    g = LiveGraph(spark).register(rules.bfs()).init("level", 1)
    g.ingest(three.filter("seq <= 6"))
    assert as_dict(g.state()) == {1: 1, 2: 2, 3: 3, 4: 4, 5: 3}
    g.ingest(three.filter("seq = 7"))
    assert as_dict(g.state()) == {1: 1, 2: 2, 3: 3, 4: 2, 5: 3}
    loops = frame(spark, [(1, 1, 1, 1), (2, 1, 2, 1), (3, 1, 2, 1), (4, 2, 1, 1)])
    assert as_dict(in_batches(LiveGraph(spark).register(rules.components()), loops, 2).state()) == {1: 1, 2: 1}
    ties = frame(spark, [(1, 1, 2, 1), (2, 1, 3, 1), (3, 2, 4, 1), (4, 3, 4, 1)])
    state = in_batches(LiveGraph(spark).register(rules.bfs()).init("level", 1), ties, 1).state()
    assert {r["v"]: r["parent"] for r in with_parent(state, oriented(ties), "level").collect()} == {1: None, 2: 1, 3: 1, 4: 2}
    way = frame(spark, [(1, 1, 2, 1), (2, 2, 3, 1), (3, 3, 1, 1), (4, 4, 1, 1)])
    assert as_dict(in_batches(LiveGraph(spark, directed=True).register(rules.bfs()).init("level", 1), way, 2).state()) == {1: 1, 2: 2, 3: 3}
    never = in_batches(LiveGraph(spark).register(rules.bfs()).init("level", 99), ties, 1)
    assert as_dict(never.state()) == {99: 1}
    empty = LiveGraph(spark).register(rules.bfs())
    empty.ingest(ties.limit(0))
    assert empty.events == 0


def test_late_and_lighter(spark):
    rows = frame(spark, [(1, 1, 2, 9), (2, 2, 3, 9)])
    g = LiveGraph(spark).register(rules.sssp())
    g.ingest(rows)
    g.init("cost", 1, at_seq=2)
    assert as_dict(g.state()) == {1: 1, 2: 10, 3: 19}
    g.ingest(frame(spark, [(3, 1, 2, 2)]))
    assert as_dict(g.state()) == {1: 1, 2: 3, 3: 12}


DELETES = [(1, 1, 2, 1), (2, 2, 3, 1), (3, 3, 4, 1), (4, 4, 1, 1), (5, 4, 5, 1)]


@pytest.mark.parametrize(("gone", "want"), [([5, 3, 1], {1: 1, 4: 2}), ([1], {1: 1, 2: 4, 3: 3, 4: 2, 5: 3}), ([], {1: 1, 2: 2, 3: 3, 4: 2, 5: 3})])
def test_deletes(spark, gone, want):
    ev = frame(spark, DELETES)
    dels = ev.filter(F.col("seq").isin(gone)).select("seq", "src", "dst") if gone else ev.limit(0).select("seq", "src", "dst")
    state = static_graph.static_run(rules.bfs(), oriented(ev), 1)
    tree = with_parent(state, oriented(ev), "level")
    assert as_dict(dl.tree_cut(rules.bfs(), tree, ev, dels)[0]) == want
    assert as_dict(dl.generational(rules.bfs(), state, ev, dels, 1, 0)) == want
    sync = as_dict(dl.delete_sync(rules.bfs(), ev, dels, 1))
    assert {k: v for k, v in sync.items()} == want
    assert dl.compare_states(state, state, "level").count() == 0


def test_delete_classes(spark):
    ev = frame(spark, DELETES)
    tree = with_parent(static_graph.static_run(rules.bfs(), oriented(ev), 1), oriented(ev), "level")
    dels = ev.filter("seq in (1, 3, 5)").select("seq", "src", "dst")
    assert as_dict(dl.classify(tree, ev, dels)) == {1: "cut", 3: "noop", 5: "leaf"}


@pytest.mark.parametrize("algorithm", visitor.PROGRAMS)
def test_order_of_events_does_not_matter(spark, algorithm):
    _, rows = events(spark, "activity", 120)
    edges = [(u, v, w) for _, u, v, w in rows]
    inits = {} if algorithm == "label" else {213: 1}
    if algorithm == "mask":
        inits[rows[3][2]] = 2
    states = {tuple(sorted(visitor.run_trial(edges, visitor.PROGRAMS[algorithm](), inits, 1 + s % 4, 1 + s % 4, s)[0].items())) for s in range(20)}
    assert len(states) == 1
    if algorithm in ("level", "cost"):
        assert dict(next(iter(states))) == dijkstra(rows, 213, algorithm == "cost")


def test_mixed_sets_settle():
    """Equal, superset, subset and mixed exchanges of sources."""
    edges = [(1, 2, 1), (9, 8, 1), (2, 8, 1)]
    for s in range(20):
        assert visitor.run_trial(edges, visitor.Sources(), {1: 1, 9: 2}, 3, 2, s)[0] == {1: 3, 2: 3, 8: 3, 9: 3}


def test_layouts_do_not_change_answers(spark):
    v, _ = events(spark, "supply")
    edges = lightest(oriented(v))
    back = topology.from_layout(*topology.degree_aware(edges, 20))
    assert back.exceptAll(edges.select(*back.columns)).count() == 0 and back.count() == edges.count()
    csr = static_graph.build_csr(v)
    assert static_graph.csr_edges(csr).select("src", "dst", "weight").exceptAll(edges.select("src", "dst", "weight")).count() == 0
    last = csr.orderBy(F.desc("offset")).first()
    assert last["offset"] + last["degree"] == edges.count()
    per = topology.balance(v, 8).collect()
    assert len(per) == 8 and sum(r["edges"] for r in per) == 2 * v.count()


def test_rmat_is_what_its_parameters_say(spark):
    r = rmat(spark, 8)
    assert r.count() == 4096 and r.select("src", "dst").distinct().count() == 2601
    assert r.select("src").union(r.select("dst")).distinct().count() == 232
    assert r.filter("src = dst").count() == 81 and r.groupBy("src").count().agg(F.max("count")).first()[0] == 440


def test_components_by_contraction_on_a_path(spark):
    path = frame(spark, [(i, i, i + 1, 1) for i in range(1, 200)])
    assert set(as_dict(static_graph.contract(oriented(path))).values()) == {1}


def test_stream_restarts_where_it_was(spark, tmp_path):
    v, rows = events(spark, "activity")
    ev = v.select("seq", "src", "dst", "weight")
    folder = str(tmp_path)
    ev.filter("seq <= 500").coalesce(1).write.parquet(f"{folder}/in")
    one = st.LiveStream(LiveGraph(spark, hops=2).register(rules.bfs()).init("level", 213), f"{folder}/state")
    one.run(st.stream_of(spark, f"{folder}/in", ev.schema), f"{folder}/checkpoint")
    ev.filter("seq > 500").coalesce(1).write.mode("append").parquet(f"{folder}/in")
    two = st.LiveStream(LiveGraph(spark, hops=2).register(rules.bfs()), f"{folder}/state").restore()
    two.run(st.stream_of(spark, f"{folder}/in", ev.schema), f"{folder}/checkpoint")
    assert as_dict(two.graph.state()) == dijkstra(rows, 213)
    two.batch(ev, 0)  # a batch that is run again changes nothing
    assert two.graph.events == sum(1 if a == b else 2 for _, a, b, _ in rows)


def test_the_entry_point_imports():
    import __spark_entry__

    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_entry(spark):
    import __spark_entry__

    got = {}
    for r in __spark_entry__.entry(spark).collect():
        got[r["level"]] = got.get(r["level"], 0) + 1
    assert got == {1: 1, 2: 38, 3: 14, 4: 62}
