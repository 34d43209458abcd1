"""Near duplicates whose links lie in crowded regions of the forest, held against exact joins."""

import os
import random

import numpy as np
import pytest

from livemono.llm import neardup
from livemono.llm.components import local_roots
from livemono.llm.neardup import Limits


def template_with_pairs():
    """Pages of one template about 0.6 alike, among them pairs at the threshold that are each other's only link."""
    rnd = random.Random(7)
    word = lambda: f"w{rnd.randrange(10**9)}"
    template, rows, pairs = [word() for _ in range(310)], [], []
    for i in range(150):
        own = [word() for _ in range(100)]
        rows.append((2 * i, " ".join(template + own)))
        if i % 3 == 0:
            pairs.append((2 * i, 2 * i + 1))
            rows.append((2 * i + 1, " ".join(template + own[:50] + [word() for _ in range(50)])))
    return rows, pairs


def family(n, seed=9):
    """Texts of 240 words, three to eight of them replaced by words of their own: links around the threshold everywhere."""
    rnd = random.Random(seed)
    base = [f"b{i}" for i in range(240)]
    rows = []
    for i in range(n):
        words = list(base)
        for at in rnd.sample(range(240), rnd.randrange(3, 9)):
            words[at] = f"o{i}x{at}"
        rows.append((i, " ".join(words)))
    return rows


def exact_classes(rows):
    """Least doc_id reachable, from all pairs' intersections (shingles of one text alone link nothing)."""
    sets = [{tuple(w[k : k + 5]) for k in range(len(w) - 4)} for _, t in rows for w in [t.split()]]
    count: dict = {}
    for s in sets:
        for x in s:
            count[x] = count.get(x, 0) + 1
    name = {x: i for i, x in enumerate(x for x, c in count.items() if c > 1)}
    hit = np.zeros((len(rows), len(name)), np.float32)
    for i, s in enumerate(sets):
        hit[i, [name[x] for x in s if x in name]] = 1
    size, ids = np.array([len(s) for s in sets]), np.array([i for i, _ in rows])
    a, b = [ids], [ids]
    for lo in range(0, len(rows), 1000):
        both = (hit[lo : lo + 1000] @ hit.T).astype(np.int64)
        i, j = np.nonzero(100 * both >= 75 * (size[lo : lo + 1000, None] + size[None, :] - both))
        a.append(ids[lo + i])
        b.append(ids[j])
    return dict(zip(*(x.tolist() for x in local_roots(np.concatenate(a), np.concatenate(b))), strict=True))


def found(spark, rows, limits=Limits()):  # noqa: B008
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    return {r["doc_id"]: r["component_id"] for r in neardup.near_duplicates(df, limits).collect()}


@pytest.mark.parametrize("limits", [Limits(), Limits(small=4, near=1, region=30, block=(16, 32), weight=4000)])
def test_pairs_of_a_crowded_template(spark, limits):
    rows, pairs = template_with_pairs()
    want = exact_classes(rows)
    assert all(want[a] == want[b] for a, b in pairs) and want[0] != want[4]
    assert found(spark, rows, limits) == want


def test_small_limits_change_nothing(spark):
    rows = family(700)
    assert found(spark, rows, Limits(small=3, near=1, region=25, block=(20, 40), weight=9000)) == exact_classes(rows)


#: The larger family takes minutes; it runs where LIVEMONO_LONG is set.
SIZES = [6000, 20000] if os.environ.get("LIVEMONO_LONG") else [6000]


@pytest.mark.parametrize("n", SIZES)
def test_family_around_the_threshold(spark, n):
    rows = family(n)
    got, want = found(spark, rows), exact_classes(rows)
    lost = sum(got[i] != want[i] for i, _ in rows)
    print(f"{n} documents: {len(set(want.values()))} classes, {lost} documents placed differently, recall {1 - lost / n}")
    assert got == want


def test_neighbours_follow_the_order():
    """A wide region gives neighbours in the tree's order, so another order gives other pairs."""
    rng = np.random.default_rng(1)
    sketch = np.where(rng.random((200, neardup.HASHES)) < 0.2, rng.integers(0, 256, (200, neardup.HASHES)), 7).astype(np.uint8)
    i, j, _ = neardup.neighbours(sketch, Limits())
    assert set((j - i).tolist()) == {1, 2, 3, 4}
    order = rng.permutation(200)
    k, m, _ = neardup.neighbours(sketch[order], Limits())
    assert {frozenset(x) for x in zip(i.tolist(), j.tolist(), strict=True)} != {frozenset((int(order[x]), int(order[y]))) for x, y in zip(k, m, strict=True)}


def test_intersections():
    rng = np.random.default_rng(2)
    make = lambda k: [np.unique(rng.zipf(1.3, 60) % 500).astype(np.uint64) for _ in range(k)]
    x, y = make(40), make(55)
    assert neardup.intersections(x, y).astype(int).tolist() == [[len(np.intersect1d(a, b)) for b in y] for a in x]
    x, y = [np.arange(i, i + 3, dtype=np.uint64) for i in range(300)], [np.arange(i, i + 2, dtype=np.uint64) for i in range(300)]
    assert neardup.intersections(x, y).astype(int).tolist() == [[len(np.intersect1d(a, b)) for b in y] for a in x]
