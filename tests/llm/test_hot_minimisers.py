"""Minimisers that hold a large share of all windows are split; nothing else changes."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from livemono.llm import substrings

W = substrings.WINDOW


def removed_by(docs):
    first = {}
    for i, text in sorted(docs):
        words = text.split()
        for k in range(len(words) - W + 1):
            first.setdefault(tuple(words[k : k + W]), i)
    out = {}
    for i, text in docs:
        words = text.split()
        gone = set()
        for k in range(len(words) - W + 1):
            if first[tuple(words[k : k + W])] < i:
                gone.update(range(k, k + W))
        out[i] = len(gone)
    return out


def family(n):
    """Texts of which a third of the words stand around one phrase, each with words of its own; some passages and texts repeat."""
    rng = np.random.default_rng(3)
    word = lambda k: [f"w{x}" for x in rng.integers(0, 100_000, k)]
    docs = []
    for i in range(n):
        words = []
        for _ in range(6):
            words += [*word(5), "one", "phrase", "here", *word(5), *word(20)]
        docs.append(words)
    for i in range(10, n, 7):
        docs[i][30:60] = docs[i - 9][10:40]
        docs[i][90:] = docs[i - 10][90:]
    return [(i, " ".join(x)) for i, x in enumerate(docs)] + [(n, docs[0][0] + " a" * 60), (n + 1, "a " * 40), (n + 2, "")]


@pytest.mark.parametrize("share", [0, 0.001, substrings.HOT])
def test_split_minimisers_lose_no_repeat(spark, monkeypatch, share):
    monkeypatch.setattr(substrings, "HOT", share)
    docs = family(120)
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(5)
    assert {r["doc_id"]: r["n_removed"] for r in substrings.drop_repeats(df).collect()} == removed_by(docs)


def test_windows_of_a_hot_minimiser_are_spread(spark):
    text = " ".join(f"x{i} y{i} z{i} one two three four five six seven eight nine ten eleven u{i}" for i in range(4000))
    buckets = 64
    df = spark.createDataFrame([(0, text)], "doc_id long, text string")
    hot = substrings.hot_minimisers(df, buckets)
    assert 0 < len(hot) <= 2 * buckets / substrings.HOT
    data = np.frombuffer(text.encode(), np.uint8)
    largest = []
    for minimisers in (substrings.NONE, hot):
        k = substrings.SuperKmers(data, np.array([0, len(data)]), buckets, minimisers)
        largest.append(np.bincount(k.bucket, k.n_windows, buckets).max() / k.n_windows.sum())
    assert largest[0] > 0.2 and largest[1] < substrings.HOT / buckets, largest


def test_no_windows_no_hot_minimisers(spark):
    df = spark.createDataFrame([(1, ""), (2, "a b")], "doc_id long, text string")
    assert len(substrings.hot_minimisers(df, 16)) == len(substrings.hot_minimisers(df.filter(F.lit(False)), 16)) == 0
