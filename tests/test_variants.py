"""Variants that must not change answers, and refusals."""

import pytest
from pyspark.sql import functions as F

from livemono.operators import fixpoint, rules, static_graph
from livemono.operators import timeline as tl
from livemono.operators.fixpoint import RunLog
from livemono.operators.graph import lightest, oriented
from livemono.sources.views import load_view

DATA = "/root/testdata/sf0.001"


def test_cache_drops_messages_but_no_answer(spark):
    edges = lightest(oriented(load_view(spark, DATA, "talk")))
    ends = edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    source = spark.createDataFrame([(11, 1)], "v long, level long")
    logs, states = [], []
    for run in (lambda s, e, log: fixpoint.run(s, e, [rules.bfs()], log), lambda s, e, log: fixpoint.run_with_cache(s, e, rules.bfs(), log)):
        log = RunLog()
        out = run(fixpoint.start_state(ends, [rules.bfs()], source), edges, log)
        states.append({tuple(r) for r in out.filter("level is not null").select("v", "level").collect()})
        logs.append(log)
    assert states[0] == states[1] and len(states[0]) == 8
    assert logs[1].messages <= logs[0].messages


def test_a_trigger_on_other_vertices_is_refused():
    with pytest.raises(ValueError, match="all_connected"):
        tl.Trigger("everyone", lambda x: x > 0, ("own", "neighbours")).validate()


def test_triangles_and_ranks(spark):
    rows = [(1, 1, 2, 1), (2, 2, 3, 1), (3, 3, 1, 1), (4, 3, 4, 1)]
    edges = oriented(spark.createDataFrame(rows, "seq long, src long, dst long, weight long"))
    assert {r["v"]: r["triangles"] for r in static_graph.triangles(edges).collect()} == {1: 1, 2: 1, 3: 1}
    ranks = {r["v"]: r["rank"] for r in static_graph.pagerank(edges, 5).collect()}
    assert abs(sum(ranks.values()) - 1) < 1e-9 and max(ranks, key=ranks.get) == 3
