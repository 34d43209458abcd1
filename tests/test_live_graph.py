"""Live graphs under adds, deletes, cuts, triggers and restarts, held against plain replays."""

import random

import pytest
from pyspark.sql import functions as F

from livemono.operators import rules, static_graph
from livemono.operators import timeline as tl
from livemono.operators.graph import LiveGraph, in_batches, oriented
from livemono.streaming import live as st

SCHEMA = "seq long, src long, dst long, weight long, op string"


def alive(rows, directed=False):
    """Adds that no later delete of their pair, or of one of their vertices, takes away."""
    key = lambda u, w: (u, w) if directed else tuple(sorted((u, w)))
    pair, lone = {}, {}
    for q, u, w, _, op in rows:
        if op == "del":
            if w is None:
                lone[u] = max(q, lone.get(u, 0))
            else:
                pair[key(u, w)] = max(q, pair.get(key(u, w), 0))
    return [r for r in rows if r[4] == "add" and r[2] is not None and r[0] > max(pair.get(key(r[1], r[2]), 0), lone.get(r[1], 0), lone.get(r[2], 0))]


def plain(rows, sources, directed=False):
    """level, cost, label, mask, seq of every vertex by relaxation until nothing moves."""
    edges = [(u, w, x, q) for q, u, w, x, _ in alive(rows, directed)]
    edges += [] if directed else [(w, u, x, q) for u, w, x, q in edges]
    vs = {x for r in rows for x in (r[1], r[2]) if x is not None} | set(sources)
    state = {v: {"level": None, "cost": None, "label": v, "mask": None, "seq": None} for v in vs}
    for i, s in enumerate(sources):
        state[s]["mask"] = 1 << i
    state[sources[0]] |= {"level": 1, "cost": 1, "seq": 0}
    steps = {"level": lambda a, x, q: a + 1, "cost": lambda a, x, q: a + x, "label": lambda a, x, q: a, "seq": lambda a, x, q: max(a, q)}
    moved = True
    while moved:
        moved = False
        for u, w, x, q in edges:
            for k, f in steps.items():
                if state[u][k] is not None and (state[w][k] is None or f(state[u][k], x, q) < state[w][k]):
                    state[w][k], moved = f(state[u][k], x, q), True
            if state[u]["mask"] and (state[w]["mask"] or 0) | state[u]["mask"] != (state[w]["mask"] or 0):
                state[w]["mask"], moved = (state[w]["mask"] or 0) | state[u]["mask"], True
    return state


def stream(seed, n=80, vertices=18, share=0.3):
    """A random mix: adds, deletes of pairs that were added, some vertices removed or added alone."""
    rnd = random.Random(seed)
    rows, added = [], []
    for q in range(1, n + 1):
        x = rnd.random()
        if added and x < share:
            u, w = rnd.choice(added)
            rows.append((q, *((u, w) if rnd.random() < 0.5 or seed % 2 else (w, u)), None, "del"))
        elif x < share + 0.02:
            rows.append((q, rnd.randrange(vertices), None, None, "del"))
        elif x < share + 0.04:
            rows.append((q, rnd.randrange(vertices), None, None, "add"))
        else:
            u, w = rnd.randrange(vertices), rnd.randrange(vertices)
            added.append((u, w))
            rows.append((q, u, w, rnd.randrange(1, 9), "add"))
    return rows


MADE = {"level": rules.bfs, "cost": rules.sssp, "label": rules.components, "mask": rules.reach_mask, "seq": rules.first_connection}


def graph(spark, sources, names=("level", "label"), directed=False, **more):
    g = LiveGraph(spark, directed, **more).register(*[MADE[n]() for n in names])
    for n in names:
        for i, s in enumerate(sources if n == "mask" else sources[:1] if n != "label" else []):
            g.init(n, s, 1 << i if n == "mask" else None)
    return g


def held(df, names=("level", "label")):
    """Values by vertex of a state, or of a replay; vertices without any are left out."""
    rows = {r["v"]: r for r in df.collect()} if hasattr(df, "collect") else df
    out = {v: {k: r[k] or None for k in names} for v, r in rows.items()}
    return {v: x for v, x in out.items() if any(y is not None for y in x.values())}


@pytest.mark.parametrize(("seed", "directed", "names"), [(1, False, ("level", "label")), (3, True, ("cost", "mask")), (2, False, ("seq",))])
def test_mixed_streams_equal_replay(spark, seed, directed, names):
    rows = stream(seed)
    g = graph(spark, [0, 7, 13], names, directed, fanout=3)
    df = spark.createDataFrame(rows, SCHEMA)
    for lo, hi in ((0, 50), (50, 80)):
        g.ingest(df.filter((F.col("seq") > lo) & (F.col("seq") <= hi)))
        assert held(g.state(), names) == held(plain(rows[:hi], [0, 7, 13], directed), names), (lo, hi)


def test_deletes_take_effect(spark):
    df = spark.createDataFrame([(1, 1, 2, 1, "add"), (2, 2, 3, 1, "add"), (3, 1, 2, None, "del")], SCHEMA)
    for cut in (2, 3):
        g = LiveGraph(spark).register(rules.bfs()).init("level", 1)
        g.ingest(df.filter(F.col("seq") <= cut))
        g.ingest(df.filter(F.col("seq") > cut))
        assert {r["v"]: r["level"] for r in g.state().collect()} == {1: 1}


def test_cuts_while_events_go_on(spark):
    """Two versions in a batch of adds, a divided batch with deletes; readers keep what they hold."""
    for seed, share in ((5, 0.0), (6, 0.3)):
        rows = stream(seed, share=share)
        df = spark.createDataFrame(rows, SCHEMA)
        g = graph(spark, [0])
        cuts = {at: g.cut(at) for at in (35, 45)}
        g.ingest(df.filter("seq <= 25"))
        kept = g.read()
        before = held(kept)
        with pytest.raises(ValueError, match="waits"):
            g.read(cuts[35])
        g.ingest(df.filter("seq > 25 and seq <= 50"))
        mid = g.cut()
        assert held(kept) == before
        g.ingest(df.filter("seq > 50"))
        for at, n in (*cuts.items(), (50, mid)):
            assert held(g.read(n)) == held(plain(rows[:at], [0])), at
        assert held(g.read()) == held(plain(rows, [0]))
        with pytest.raises(ValueError, match="past"):
            g.cut(10)


def test_triggers_fire_once(spark):
    rows = stream(8, share=0.2)
    df = spark.createDataFrame(rows, SCHEMA)
    seen = []
    g = graph(spark, [0], ("level",)).on(tl.Trigger("near", lambda x: x <= 3), "level", lambda fired: seen.extend(r["v"] for r in fired.collect()))
    want, told = [], set()
    for i in range(2):
        g.ingest(df.filter((F.col("seq") > 40 * i) & (F.col("seq") <= 40 * i + 40)))
        now = plain(rows[: 40 * i + 40], [0])
        fresh = {v for v, x in now.items() if x["level"] is not None and x["level"] <= 3} - told
        want += [(v, now[v]["level"], g.last_seq) for v in fresh]
        told |= fresh
    assert sorted((r["v"], r["value"], r["seq"]) for r in g.fired_rows().collect()) == sorted(want)
    assert sorted(seen) == sorted(told)
    with pytest.raises(ValueError, match="accumulating"):
        g.on(tl.Trigger("x", lambda x: x <= 3, reads=("own", "other")), "level")


def test_rounds_write_what_changed(spark):
    """A graph of 3,000 edges, then one at its rim: a handful of rows are sent and one is written, whatever the graph's size."""
    wheel = spark.range(1, 3001).selectExpr("id AS seq", "id + 10 AS src", "id % 4 AS dst", "1L AS weight")
    g = LiveGraph(spark).register(rules.components())
    g.ingest(wheel)
    before = len(g.changed)
    log = g.ingest(spark.createDataFrame([(5000, 500_000, 3010, 1)], "seq long, src long, dst long, weight long"))
    assert sum(r[3] for r in log.rows) == 1 and sum(r[2] for r in log.rows) <= 4
    assert spark.read.parquet(*g.changed[before:]).count() <= 2


def test_small_parts_are_merged(spark):
    rows = [(i, i % 11, (i * 7) % 13, 1 + i % 5) for i in range(1, 41)]
    df = spark.createDataFrame(rows, "seq long, src long, dst long, weight long")
    g = in_batches(LiveGraph(spark, fanout=2, hops=2).register(rules.sssp()).init("cost", 1), df, 5)
    assert len(g.parts) <= 4 and len(g.changed) <= 13
    want = static_graph.static_run(rules.sssp(), oriented(df), 1)
    assert sorted(map(tuple, g.state().collect())) == sorted(map(tuple, want.collect()))


def test_bucketed_edges_are_not_shuffled(spark):
    df = spark.range(1, 400).selectExpr("id AS seq", "id % 37 AS src", "(id * 31) % 53 AS dst", "1L AS weight")
    g = in_batches(LiveGraph(spark, fanout=2, buckets=4).register(rules.bfs()).init("level", 1), df, 5)
    tables = [p for p in g.parts if p.table]
    assert tables
    kept = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        from livemono.operators import fixpoint

        plan = fixpoint.messages(g.state(), [g.edge_tables()[0]], g.rules)._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", kept)
    assert "Bucketed: true" in plan and "hashpartitioning(v" in plan and "hashpartitioning(_src" not in plan
    want = static_graph.static_run(rules.bfs(), oriented(df), 1)
    assert sorted(map(tuple, g.state().collect())) == sorted(map(tuple, want.collect()))


def test_streams_restart_with_what_is_pending(spark, tmp_path):
    rows = [(i, i, i + 1, 1, "add") for i in range(1, 20)] + [(20, 5, 6, None, "del")]
    df = spark.createDataFrame(rows, SCHEMA)
    path = str(tmp_path / "state")
    one = st.LiveStream(LiveGraph(spark).register(rules.bfs()).init("level", 1, at_seq=15), path).restore()
    one.batch(df.limit(0), 0)  # an empty first batch
    one.batch(df.filter("seq <= 10"), 1)
    one.batch(df.limit(0), 2)
    assert one.graph.state().count() == 0
    two = st.LiveStream(LiveGraph(spark).register(rules.bfs()), path).restore()
    two.batch(df.filter("seq <= 10"), 1)  # run again: nothing happens
    two.batch(df.filter("seq > 10"), 3)
    assert {r["v"]: r["level"] for r in two.graph.state().collect()} == {i: i for i in range(1, 6)}
    assert {r["v"]: r["level"] for r in two.graph.lookup([4, 9]).collect()} == {4: 4}


def test_vertices_alone(spark):
    df = spark.createDataFrame([(1, 1, 2, 1, "add"), (2, 9, None, None, "add"), (3, 2, 3, 1, "add"), (4, 2, None, None, "del"), (5, 2, 9, 1, "add")], SCHEMA)
    for cuts in ([5], [3, 5]):
        g, lo = LiveGraph(spark).register(rules.components()), 0
        for hi in cuts:
            g.ingest(df.filter((F.col("seq") > lo) & (F.col("seq") <= hi)))
            lo = hi
        assert {r["v"]: r["label"] for r in g.state().collect()} == {1: 1, 2: 2, 3: 3, 9: 2}
