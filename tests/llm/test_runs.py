"""A bucket folded in many runs."""

import numpy as np

from livemono.llm import substrings


def windows(rng, n, kinds):
    h = rng.integers(0, kinds, n).astype(np.uint64)
    doc = rng.integers(0, 50, n).astype(np.int64)
    return h, h * np.uint64(3), doc, np.arange(n, dtype=np.int64), doc.copy()


def test_runs_lose_what_one_fold_loses():
    rng = np.random.default_rng(5)
    for kinds in (30, 5000):
        parts = [windows(rng, n, kinds) for n in (400, 1, 350, 20, 800, 3, 90, 400, 400)]
        runs, lost = substrings.Runs(), []
        for p in parts:
            lost += runs.add([p])
        lost += runs.add([], True)
        one = substrings.fold(parts)
        key = lambda xs: sorted(zip(*(np.concatenate(c).tolist() for c in zip(*xs, strict=True)), strict=True))
        assert key(lost) == key([one[1]]) and len(runs.runs) == 1


def test_work_stays_linear(monkeypatch):
    """Ten blocks of distinct windows: each is folded a few times, never all again for every block."""
    seen = []
    real = substrings.fold
    monkeypatch.setattr(substrings, "fold", lambda parts: (seen.append(sum(len(p[0]) for p in parts)), real(parts))[1])
    runs = substrings.Runs()
    for i in range(10):
        h = np.arange(i * 10_000, (i + 1) * 10_000, dtype=np.uint64)
        assert runs.add([(h, h, h.astype(np.int64), h.astype(np.int64), h.astype(np.int64))]) == []
    runs.add([], True)
    assert sum(seen) <= 6 * 100_000 and len(runs.runs[0][0]) == 100_000
