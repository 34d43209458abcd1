"""Blocks of super-k-mers: small, and every window comes out of them as it went in."""

import numpy as np
import zstandard
from conftest import DATA
from pyspark.sql import functions as F

from livemono.llm import substrings
from livemono.llm.textkit import Words, window_hashes


def test_windows_of_a_block():
    rng = np.random.default_rng(7)
    texts = [" ".join(f"w{x}" for x in rng.integers(0, 500, n)).encode() for n in (13, 40, 300, 3, 0, 90)]
    data, off = np.frombuffer(b"".join(texts), np.uint8), np.concatenate(([0], np.cumsum([len(t) for t in texts])))
    doc = np.array([5, -(1 << 63), 7, 8, 9, substrings.LAST])
    row = rng.integers(-(1 << 62), 1 << 62, len(texts))
    w = Words(data, off)
    h, g = (window_hashes(w.hashes(p), substrings.WINDOW, seed) for p, seed in substrings.HASHES)
    want = sorted((h[a + i], g[a + i], doc[t], i, row[t]) for t, (a, b) in enumerate(zip(w.first[:-1], w.first[1:], strict=True)) for i in range(b - a - substrings.WINDOW + 1))
    least = np.sort(substrings.minimisers(w, np.repeat(np.arange(len(texts)), np.diff(w.first)))[1])
    press, opened = zstandard.ZstdCompressor().compress, zstandard.ZstdDecompressor().decompress
    for hot in (substrings.NONE, least):  # with the second, all windows travel alone
        k = substrings.SuperKmers(data, off, 4, hot)
        assert (k.n_windows == 1).any() and (k.n_windows > 1).any() == (not len(hot))
        cut = np.searchsorted(k.bucket, range(5)).tolist()
        got = []
        for a, b in zip(cut[:-1], cut[1:], strict=True):
            owner, *rest = k.part(a, b)
            got += zip(*substrings.windows_of(opened, substrings.block_of(press, doc[owner], row[owner], *rest)), strict=True)
        assert sorted(got) == want


def sent(docs, hot=substrings.NONE):
    """Bytes of the blocks of docs, as a multiple of their text."""
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), F.xxhash64("text").alias("row"))
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0]
    return substrings.super_kmers(rows.coalesce(1), 64, hot).agg(F.sum(F.octet_length("block"))).first()[0] / size


def test_blocks_are_small(spark):
    docs = spark.read.parquet(f"{DATA.removesuffix('sf0.001')}sf0.01/documents.parquet").limit(400)
    least = []
    for (text,) in docs.filter("text is not null").select("text").collect():
        data = np.frombuffer(text.encode(), np.uint8)
        w = Words(data, np.array([0, len(data)]))
        least.append(substrings.minimisers(w, np.zeros(len(w.start), np.int64))[1])
    together, alone = sent(docs), sent(docs, np.unique(np.concatenate(least)))
    assert together < 1.5 and alone < 4, (together, alone)  # 1.71 and 6.25 with words for every window, in one frame
