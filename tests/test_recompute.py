"""Levels after every event, held against a search of each prefix."""

import numpy as np

from livemono.operators import static_graph


def test_every_prefix_is_searched(spark, monkeypatch):
    monkeypatch.setattr(static_graph, "STRIDE", 3)
    rng = np.random.default_rng(4)
    ends = [(0, 1), *[tuple(map(int, rng.integers(0, 14, 2))) for _ in range(40)]]
    want, near = set(), {}
    for q, (u, w) in enumerate(ends, 1):
        near.setdefault(u, set()).add(w)
        near.setdefault(w, set()).add(u)
        level, front = {0: 1}, {0}
        while front:
            front = {x for f in front for x in near.get(f, ()) if x not in level}
            level |= dict.fromkeys(front, max(level.values()) + 1)
        want |= {(q, v, x) for v, x in level.items()}
    events = spark.createDataFrame([(q, u, w, 1) for q, (u, w) in enumerate(ends, 1)], "seq long, src long, dst long, weight long")
    got = [tuple(r) for r in static_graph.recompute_levels_each(events, 0).collect()]
    assert len(got) == len(set(got)) and set(got) == want


def test_rows_are_laid_out_without_python(spark):
    """A row for each event and vertex comes from Spark's own expressions; tasks in Python took too long at size."""
    events = spark.createDataFrame([(1, 1, 2, 1), (2, 2, 3, 1)], "seq long, src long, dst long, weight long")
    plan = static_graph.recompute_levels_each(events, 1)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "MapIn" not in plan


def searched(ends):
    """seq, v, level by a search of each prefix from vertex 0."""
    want, near = set(), {}
    for q, (u, w) in enumerate(ends, 1):
        near.setdefault(u, set()).add(w)
        near.setdefault(w, set()).add(u)
        level, front = {0: 1}, {0}
        while front:
            front = {x for f in front for x in near.get(f, ()) if x not in level}
            level |= dict.fromkeys(front, max(level.values()) + 1)
        want |= {(q, v, x) for v, x in level.items()}
    return want


def streamed(spark, ends):
    return spark.createDataFrame([(q, u, w, 1) for q, (u, w) in enumerate(ends, 1)], "seq long, src long, dst long, weight long")


def test_groups_and_stretches_give_every_row_once(spark, monkeypatch):
    """Many groups, each cut into stretches whose last run is short; loops, repeated pairs and a part never reached."""
    rng = np.random.default_rng(11)
    ends = [(3, 3), (20, 21), (0, 0), *[tuple(map(int, rng.integers(0, 12, 2))) for _ in range(60)], (1, 0), (0, 1), (21, 20)]
    for stride, group in ((1, 1), (3, 2), (5, 1000), (1000, 2)):
        monkeypatch.setattr(static_graph, "STRIDE", stride)
        monkeypatch.setattr(static_graph, "GROUP", group, raising=False)
        got = [tuple(r) for r in static_graph.recompute_levels_each(streamed(spark, ends), 0).collect()]
        assert len(got) == len(set(got)) and set(got) == searched(ends), (stride, group)
    assert static_graph.recompute_levels_each(streamed(spark, ends).limit(0), 0).count() == 0


def test_only_intervals_are_dealt_out(spark, monkeypatch):
    """What is shuffled for the rows does not grow with a stream that brings nothing new; pieces of rows filled the disk at size."""
    monkeypatch.setattr(static_graph, "STRIDE", 8)
    kind, dealt = type(spark.range(0)), []
    plain = kind.repartition
    monkeypatch.setattr(kind, "repartition", lambda self, n, *cols: dealt.append((self.count(), n)) or plain(self, n, *cols))
    for again in (20, 2000):
        rows = static_graph.recompute_levels_each(streamed(spark, [(0, v) for v in range(1, 31)] + [(0, 1)] * again), 0)
        assert rows.count() == 31 * (30 + again) - sum(range(30))
    assert [n <= 4 * parts + 1 for n, parts in dealt] == [True, True], dealt


def test_written_rows_take_little_room(spark, tmp_path):
    """Rows of one run lie together, so that places repeat in a file: 0.15 bytes a row at sf0.1, 3.8 before."""
    rows = static_graph.recompute_levels_each(streamed(spark, [(0, v) for v in range(1, 201)] + [(0, 1)] * 9800), 0)
    rows.write.parquet(f"{tmp_path}/rows")
    n = spark.read.parquet(f"{tmp_path}/rows").count()
    assert n == 201 * 10000 - sum(range(200))
    assert sum(p.stat().st_size for p in tmp_path.rglob("*.parquet")) < n
