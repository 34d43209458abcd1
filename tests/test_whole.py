"""Queries on whole inputs, where a prefix or a block once left rows out."""

from livemono import queries as graph
from livemono import support  # noqa: F401
from livemono.operators import visitor
from livemono.sources.views import load_view

DATA = "/root/testdata/sf0.001"


def test_machine_takes_all_events(spark, monkeypatch):
    n, seen = load_view(spark, DATA, "activity").count(), []
    whole = visitor.visitor_runs
    monkeypatch.setattr(visitor, "visitor_runs", lambda events, *a: seen.append(events.count()) or whole(events, *a))
    names = ["visitor_order_independence", "visitor_equals_bulk_whole", "python_vertex_program_whole", "sequential_online_whole"]
    out = {name: graph.QUERIES[name](spark, DATA).collect() for name in names}
    assert seen == [n] * 4
    assert {r["distinct_states"] for r in out[names[0]]} == {1}
    level = {r["v"]: r["level"] for r in graph.level(spark, DATA).filter("level is not null").collect()}
    assert {r["v"]: r["level"] for r in out[names[1]]} == level
    assert {r["v"]: r["value"] for r in out[names[2]]} == {v: 2 * x - 1 for v, x in level.items()}
    assert {r["v"]: r["cost"] for r in out[names[3]]} == {r["v"]: r["cost"] for r in graph.cost(spark, DATA).filter("cost is not null").collect()}


def test_recomputed_after_every_event(spark):
    n = load_view(spark, DATA, "activity").count()
    got = {}
    for r in graph.QUERIES["recompute_each_event_whole"](spark, DATA).collect():
        got.setdefault(r["seq"], {})[r["v"]] = r["level"]
    assert sorted(got) == list(range(1, n + 1))
    assert got[n] == {r["v"]: r["level"] for r in graph.level(spark, DATA).filter("level is not null").collect()}
    first = {}
    for r in graph.QUERIES["recompute_each_event"](spark, DATA).collect():
        first.setdefault(r["seq"], {})[r["v"]] = r["level"]
    assert first == {q: got[q] for q in first}


def test_similar_pairs_of_all_labels(spark, monkeypatch):
    import numpy as np

    monkeypatch.setattr(support, "BLOCK", 150)
    rows = spark.read.parquet(f"{DATA}/embeddings.parquet").orderBy("vec_id").collect()
    x = np.array([r["embedding"] for r in rows], float)
    x /= np.linalg.norm(x, axis=1)[:, None]
    i, j = np.nonzero(np.triu(x @ x.T >= 0.3, 1))
    want = {(rows[a]["vec_id"], rows[b]["vec_id"]) for a, b in zip(i.tolist(), j.tolist(), strict=True)}
    got = [tuple(r) for r in graph.QUERIES["similar_pairs_all"](spark, DATA).collect()]
    assert len(got) == len(set(got)) and set(got) == want
    same = {tuple(r) for r in graph.QUERIES["similar_pairs"](spark, DATA).collect()}
    assert same < want


def test_components_and_sources_on_all_purchases(spark):
    sizes = {}
    for r in graph.QUERIES["live_cc_purchase"](spark, DATA).collect():
        sizes[r["label"]] = sizes.get(r["label"], 0) + 1
    ends = load_view(spark, DATA, "purchase").selectExpr("explode(array(src, dst)) AS v").distinct().count()
    assert sum(sizes.values()) == ends
    got = {r["k"]: r["reached"] for r in graph.QUERIES["source_scaling_reach_purchase"](spark, DATA).collect()}
    assert got == dict.fromkeys((1, 2, 4, 8, 16, 32, 64), max(sizes.values()))
