"""Substring dedup by super-k-mer partitioning.

A window is WINDOW consecutive words of one text. Its minimiser is the least hash of the runs
of MER words in it. Consecutive windows that share a minimiser form one super-k-mer: its words
travel once, as one packed string, to the minimiser's bucket, where equal windows must meet; of one
with a single window only the hash travels, which is smaller. Super-k-mers of a task go out per bucket
in blocks: numbers by their byte places and words are compressed apart. In a bucket all windows are
sorted by 128 bits of hash; a window also found in a text with a smaller doc_id is removed.

Buckets follow from the bytes of all texts, so a bucket stays the same size however large the
table is. It is folded run by run: of each window only the occurrences in the least doc_id of a run
stay, all others are reported as they lose; runs of like size are folded together, so each window is
sorted a number of times that is logarithmic in the bucket. A passage that a third of all texts repeat
thus needs memory for its distinct windows only. A minimiser around which there are more windows than
HOT mean buckets hold is split: its windows travel one by one, each to the bucket of its own hash.
Such minimisers are counted over all texts beforehand; a slice of texts reports those that hold at
least half of that share of it, so no hot one is missed, and there are at most 2 / HOT of them for each
bucket (a byte for each MB of text). Reported windows go back as word ranges per doc_id.

Defined results: null or empty text has no words and nothing removed; texts under WINDOW words
lose nothing; within one doc_id repeats are kept, among its rows too, and every row's ranges hold
for its own text; a null doc_id counts as larger than all others, and null-id rows of different
texts are documents of their own, in the order of a digest of the text; an empty table gives an
empty result; other columns are kept by `drop_repeats`.
"""

from __future__ import annotations

import hashlib
import struct
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livemono.llm.common import lean, stored, table, text_of
from livemono.llm.textkit import P1, P2, Words, mix, text_slices, window_hashes

WINDOW, MER = 13, 3
#: Bytes of super-k-mers that are gathered before they are sent: 33 MB of text, or 8 MB where all windows travel alone.
GATHER = 60 << 20
#: Bytes of blocks sent at once, and zstandard's level for them.
SEND, LEVEL = 4 << 20, 5
#: Windows of a bucket sorted at once.
FOLD = 1_000_000
#: Bytes of text for which there is a partition of buckets, at least; and buckets of a partition.
PART_BYTES = 4 << 20
BUCKETS_PER_PARTITION = 2
#: Windows around a minimiser, in mean buckets, from which on it is split.
HOT = 8
LAST = (1 << 63) - 1
NONE = np.zeros(0, np.uint64)
#: Powers and seed of a window's two hashes.
HASHES = ((P1, 21), (P2, 22))


def joined(data: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Words, each followed by one space, and where each begins (n + 1)."""
    size = end - start + 1
    off = np.concatenate(([0], np.cumsum(size)))
    shift = np.repeat(start - off[:-1], size)
    shift += np.arange(off[-1])
    np.minimum(shift, max(0, len(data) - 1), out=shift)
    out = data[shift] if len(data) else np.zeros(0, np.uint8)
    out[off[1:] - 1] = 32
    return out, off


def least_of_runs(g: np.ndarray, n: int) -> np.ndarray:
    """Least of each n consecutive values, by doubling."""
    span, out = 1, g
    while 2 * span <= n:
        out = np.minimum(out[:-span], out[span:])
        span *= 2
    rest = n - span
    return np.minimum(out[: len(out) - rest], out[rest:]) if rest else out


def minimisers(w: Words, owner: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First word and minimiser of every window; owner: the text of each word."""
    n = len(w.start)
    at = np.flatnonzero(owner[: n - WINDOW + 1] == owner[WINDOW - 1 :]) if n >= WINDOW else np.zeros(0, np.int64)
    return at, least_of_runs(window_hashes(w.hashes(), MER, 3), WINDOW - MER + 1)[at] if len(at) else NONE


def runs_of(key: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where runs of consecutive windows of one key begin, and how many windows each has."""
    new = np.ones(len(at), bool)
    new[1:] = (key[1:] != key[:-1]) | (at[1:] != at[:-1] + 1)
    first = np.flatnonzero(new)
    return first, np.diff(np.append(first, len(at)))


class SuperKmers:
    """Super-k-mers of one run of texts, in bucket order: bucket, text number, first word, windows, and the bytes of `text`, the
    run's words, that each spans. Neighbours overlap by WINDOW - 1 words, so strings are cut out of `text` only when they are sent.

    one: both hashes of the windows of those that have a single one, and whose string is empty. hot: minimisers, sorted, whose
    windows go by their own hashes."""

    def __init__(self, data: np.ndarray, off: np.ndarray, buckets: int, hot: np.ndarray = NONE):
        w = Words(data, off)
        owner = np.repeat(np.arange(len(off) - 1, dtype=np.uint32), np.diff(w.first))
        at, key = minimisers(w, owner)
        if not len(at):
            self.bucket = np.zeros(0, np.int32)
            return
        if len(hot):
            far = hot[np.minimum(np.searchsorted(hot, key), len(hot) - 1)] == key
            if far.any():
                key[far] = window_hashes(w.hashes(HASHES[0][0]), WINDOW, HASHES[0][1])[at[far]]
        first, n_windows = runs_of(key, at)
        word, bucket = at[first], (mix(key[first]) % np.uint64(buckets)).astype(np.int32)
        del at, key
        order = np.argsort(bucket, kind="stable")
        word, n_windows, self.bucket = word[order], n_windows[order], bucket[order]
        self.owner, self.n_windows = owner[word], n_windows.astype(np.uint32)
        self.pos = (word - w.first[self.owner]).astype(np.uint32)
        single = n_windows == 1
        self.one = np.stack([window_hashes(w.hashes(p), WINDOW, seed)[word[single]] for p, seed in HASHES], 1)
        self.ones = np.concatenate(([0], np.cumsum(single))).astype(np.uint32)
        self.text, at = joined(data, w.start, w.end)
        kind = np.min_scalar_type(len(self.text))
        self.lo, self.hi = at[word].astype(kind), at[np.where(single, word, word + n_windows + WINDOW - 1)].astype(kind)

    def part(self, a: int, b: int) -> tuple[np.ndarray, ...]:
        """Text number, first word, windows, string and hashes of the super-k-mers from a to b."""
        text = memoryview(self.text)
        cut = b"".join([text[lo:hi] for lo, hi in zip(self.lo[a:b].tolist(), self.hi[a:b].tolist(), strict=True)])
        return self.owner[a:b], self.pos[a:b], self.n_windows[a:b], np.frombuffer(cut, np.uint8), self.one[self.ones[a] : self.ones[b]]

    def nbytes(self) -> int:
        """Bytes held until they are sent."""
        return sum(x.nbytes for x in vars(self).values())


def places(x: np.ndarray) -> bytes:
    """Numbers as bytes: the first byte of each, then the second of each, and so on."""
    return np.ascontiguousarray(x.view(np.uint8).reshape(len(x), -1).T).tobytes()


def numbers(raw: bytes, kind: str, n: int, at: int) -> np.ndarray:
    """The n numbers whose `places` begin at a byte of raw."""
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8, n * size, at).reshape(size, n).T).view(kind).reshape(n)


def block_of(press: Callable[[bytes], bytes], doc: np.ndarray, row: np.ndarray, pos: np.ndarray, n: np.ndarray, text: np.ndarray, one: np.ndarray) -> bytes:
    """A bucket's super-k-mers as bytes; doc_ids, which mostly rise, as their steps."""
    head = press(places(np.diff(doc.astype("<i8"), prepend=np.int64(0))) + row.astype("<i8").tobytes() + places(pos.astype("<u4")) + places(n.astype("<u4")))
    return struct.pack("<QQ", len(doc), len(head)) + head + one.astype("<u8").tobytes() + press(text.tobytes())


def hot_minimisers(docs: DataFrame, buckets: int) -> np.ndarray:
    """text → minimisers with more than HOT times a bucket's share of all windows (and some of above half of it), sorted."""
    share = HOT / 2 / buckets

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for _, _, data, off in text_slices(batch, "text"):
                w = Words(data, off)
                at, least = minimisers(w, np.repeat(np.arange(len(off) - 1), np.diff(w.first)))
                first, size = runs_of(least, at)
                kinds, back = np.unique(least[first], return_inverse=True)
                n = np.bincount(back, size, len(kinds)).astype(np.int64)
                many = n >= share * len(at)
                # the null row carries the slice's windows
                yield pa.RecordBatch.from_pydict({"least": pa.array([None, *kinds[many].view(np.int64).tolist()], pa.int64()), "n": pa.array([len(at), *n[many].tolist()], pa.int64())})

    counts = stored(docs.select("text").mapInArrow(lean(run), "least long, n long").groupBy("least").agg(F.sum("n").alias("n")), "minimisers")
    total = counts.filter("least is null").agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    hot = counts.filter(F.col("least").isNotNull() & (F.col("n") >= share * total)).select("least").toPandas()["least"]
    return np.sort(hot.to_numpy(np.int64).view(np.uint64))


def super_kmers(docs: DataFrame, buckets: int, hot: np.ndarray = NONE) -> DataFrame:
    """doc_id, row, text → bucket, block: the bucket's share of a task's super-k-mers, compressed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        held: list[tuple[SuperKmers, np.ndarray, np.ndarray]] = []
        press, seen = zstandard.ZstdCompressor(level=LEVEL).compress, 0

        def send() -> Iterator[pa.RecordBatch]:
            names = np.unique(np.concatenate([k.bucket for k, _, _ in held]))
            edges = [(np.searchsorted(k.bucket, names).tolist(), np.searchsorted(k.bucket, names, "right").tolist()) for k, _, _ in held]
            own, blocks, size = [], [], 0
            for i, b in enumerate(names.tolist()):
                parts = []
                for (k, doc, row), (first, end) in zip(held, edges, strict=True):
                    if first[i] < end[i]:
                        owner, *rest = k.part(first[i], end[i])
                        parts.append((doc[owner], row[owner], *rest))
                own.append(b)
                blocks.append(block_of(press, *(np.concatenate(x) for x in zip(*parts, strict=True))))
                size += len(blocks[-1])
                if size >= SEND or i == len(names) - 1:
                    yield pa.RecordBatch.from_pydict({"bucket": pa.array(own, pa.int64()), "block": pa.array(blocks, pa.binary())})
                    own, blocks, size = [], [], 0
            held.clear()

        for batch in batches:
            ids, rows = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("doc_id", "row"))
            for lo, hi, data, off in text_slices(batch, "text"):
                k = SuperKmers(data, off, buckets, hot)
                if len(k.bucket):
                    held.append((k, ids[lo:hi].copy(), rows[lo:hi].copy()))
                    seen += k.nbytes()
                if seen >= GATHER:
                    yield from send()
                    seen = 0
        if held:
            yield from send()

    return docs.mapInArrow(lean(run), "bucket long, block binary")


def windows_of(opened: Callable[[bytes], bytes], block: bytes) -> tuple[np.ndarray, ...]:
    """Two hashes, doc, first word and row of every window of a block."""
    k, size = struct.unpack_from("<QQ", block)
    head = opened(block[16 : 16 + size])
    doc, row = np.cumsum(numbers(head, "<i8", k, 0)), np.frombuffer(head, "<i8", k, 8 * k)
    pos, n = numbers(head, "<u4", k, 16 * k), numbers(head, "<u4", k, 20 * k)
    single = n == 1
    one = np.frombuffer(block, "<u8", 2 * int(single.sum()), 16 + size).reshape(-1, 2)
    text = np.frombuffer(opened(block[16 + size + one.nbytes :]), np.uint8)
    order = np.concatenate((np.flatnonzero(~single), np.flatnonzero(single)))
    doc, row, pos, n = doc[order], row[order], pos[order], n[order]
    many = n[: len(n) - len(one)]
    w = Words(text, np.array([0, len(text)]))
    words = many.astype(np.int64) + WINDOW - 1
    begin = np.cumsum(words) - words
    within = np.arange(int(n.sum())) - np.repeat(np.cumsum(n, dtype=np.int64) - n, n)
    at = np.repeat(begin, many) + within[: int(many.sum())]
    h = [np.concatenate((window_hashes(w.hashes(p), WINDOW, seed)[at], one[:, j])) for j, (p, seed) in enumerate(HASHES)]
    return h[0], h[1], np.repeat(doc, n), np.repeat(pos, n).astype(np.int64) + within, np.repeat(row, n)


def fold(parts: list[tuple[np.ndarray, ...]]) -> tuple[tuple[np.ndarray, ...], tuple[np.ndarray, ...]]:
    """Windows → those in the least doc_id of their kind, and (doc, first word, row) of all others. Among
    null ids (LAST) the least row counts as the least doc_id; without rows they are one document."""
    h, g, doc, pos, *row = (np.concatenate(x) for x in zip(*parts, strict=True))
    order = np.argsort(h)
    same = h[order[1:]] == h[order[:-1]]
    many = np.zeros(len(h), bool)
    many[order[1:]] |= same
    many[order[:-1]] |= same
    at = np.flatnonzero(many)
    at = at[np.lexsort((*(x[at] for x in row), doc[at], g[at], h[at]))]
    lost = np.zeros(len(h), bool)
    if len(at):
        new = np.ones(len(at), bool)
        new[1:] = (h[at[1:]] != h[at[:-1]]) | (g[at[1:]] != g[at[:-1]])
        least = at[np.flatnonzero(new)][np.cumsum(new) - 1]
        lost[at[doc[at] > doc[least]]] = True
        for x in row:
            lost[at[(doc[at] == LAST) & (x[at] > x[least])]] = True
    kept = ~lost
    return tuple(x[kept] for x in (h, g, doc, pos, *row)), tuple(x[lost] for x in (doc, pos, *row))


def ranges(doc: np.ndarray, pos: np.ndarray, row: np.ndarray) -> pa.RecordBatch:
    """Windows → doc_id, row, start, stop: runs of words they cover."""
    order = np.lexsort((pos, row, doc))
    doc, pos, row = doc[order], pos[order], row[order]
    new = np.ones(len(doc), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (row[1:] != row[:-1]) | (pos[1:] > pos[:-1] + WINDOW)
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(doc)) - 1
    return pa.RecordBatch.from_pydict({"doc_id": pa.array(doc[first]), "row": pa.array(row[first]), "start": pa.array(pos[first]), "stop": pa.array(pos[last] + WINDOW)})


class Runs:
    """A bucket's windows so far, as runs without repeats, each less than half as large as the one before it."""

    def __init__(self):
        self.runs: list[tuple[np.ndarray, ...]] = []

    def add(self, parts: list[tuple[np.ndarray, ...]], last: bool = False) -> list[tuple[np.ndarray, ...]]:
        """Fold parts in; → the windows that lose. last: no more will come."""
        lost = []
        if parts:
            kept, gone = fold(parts)
            self.runs.append(kept)
            lost.append(gone)
        while len(self.runs) > 1 and (last or 2 * len(self.runs[-1][0]) >= len(self.runs[-2][0])):
            pair = [self.runs.pop(), self.runs.pop()]
            kept, gone = fold(pair)
            self.runs.append(kept)
            lost.append(gone)
        return [x for x in lost if len(x[0])]


def repeated_ranges(blocks: DataFrame, parts: int) -> DataFrame:
    """bucket, block → doc_id, row, start, stop of repeated words, by folding each bucket."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zstandard

        opened, bucket, runs, held, n = zstandard.ZstdDecompressor().decompress, None, Runs(), [], 0
        for batch in batches:
            for b, block in zip(batch.column("bucket").to_pylist(), batch.column("block"), strict=True):
                if held and (b != bucket or n >= FOLD):
                    yield from (ranges(*x) for x in runs.add(held, b != bucket))
                    held, n = [], 0
                if b != bucket:
                    yield from (ranges(*x) for x in runs.add([], True))
                    bucket, runs = b, Runs()
                held.append(windows_of(opened, block.as_py()))
                n += len(held[-1][0])
        yield from (ranges(*x) for x in runs.add(held, True))

    return blocks.repartition(parts, "bucket").sortWithinPartitions("bucket").mapInArrow(lean(run), "doc_id long, row long, start long, stop long")


def drop_repeats(docs: DataFrame, digest: bool = False) -> DataFrame:
    """docs with n_words, n_removed and the kept words as text (kept_sha256 with digest, where text and other columns go).

    A text that loses nothing stays as it is; of others the kept words are joined by one space.
    """
    size = docs.agg(F.coalesce(F.sum(F.octet_length(text_of(docs))), F.lit(0))).first()[0]
    parts = max(int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-size // PART_BYTES))
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST)).alias("doc_id"), text_of(docs).alias("text"), F.xxhash64(text_of(docs)).alias("row"))
    buckets = BUCKETS_PER_PARTITION * parts
    found = repeated_ranges(super_kmers(rows, buckets, hot_minimisers(rows, buckets)), parts).withColumn("r", F.struct("start", "stop"))
    found = stored(found.groupBy(F.col("doc_id").alias("__lm_id"), F.col("row").alias("__lm_row")).agg(F.collect_list("r").alias("__lm_cut")), "repeats")
    keep = [c for c in docs.columns if c not in ("n_words", "n_removed")]
    base = docs.select("doc_id", "text") if digest else docs.select(*keep)
    same = (F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST)) == F.col("__lm_id")) & (F.xxhash64(text_of(base)) == F.col("__lm_row"))
    both = base.join(found, same, "left").withColumn("text", text_of(base))
    names = base.columns
    both = both.select(*names, F.col("__lm_cut.start").alias("__lm_start"), F.col("__lm_cut.stop").alias("__lm_stop"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            starts, stops = batch.column("__lm_start"), batch.column("__lm_stop")
            for lo, hi, data, off in text_slices(batch, "text"):
                w = Words(data, off)
                edge = np.zeros(len(w.start) + 1, np.int64)
                for i in range(lo, hi):
                    if starts[i].is_valid:
                        begin = w.first[i - lo]
                        np.add.at(edge, begin + starts.slice(i, 1).flatten().to_numpy(), 1)
                        np.add.at(edge, begin + stops.slice(i, 1).flatten().to_numpy(), -1)
                stay = np.cumsum(edge[:-1]) == 0
                text, at = joined(data, w.start[stay], w.end[stay])
                first = np.concatenate(([0], np.cumsum(stay)))[w.first]
                n, kept = np.diff(w.first), np.diff(first)
                own = [text[at[a] : max(at[a], at[b] - 1)].tobytes() for a, b in zip(first[:-1], first[1:], strict=True)]
                counts = {"n_words": pa.array(n), "n_removed": pa.array(n - kept)}
                part = batch.slice(lo, hi - lo)
                if digest:
                    yield pa.RecordBatch.from_pydict({"doc_id": part.column("doc_id"), **counts, "kept_sha256": pa.array([hashlib.sha256(t).hexdigest() for t in own], pa.string())})
                else:
                    whole = [data[off[i] : off[i + 1]].tobytes() if n[i] == kept[i] else own[i] for i in range(hi - lo)]
                    yield pa.RecordBatch.from_pydict({**{c: pa.array(whole, pa.binary()).cast(pa.string()) if c == "text" else part.column(c) for c in names}, **counts})

    kinds = "doc_id long, n_words long, n_removed long, kept_sha256 string" if digest else ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in both.schema.fields[: len(names)]), "n_words long, n_removed long"])
    if digest:
        both = both.withColumn("doc_id", F.col("doc_id").cast("long"))
    return both.mapInArrow(lean(run), kinds)


def op2_super_kmers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document without the words that an earlier document's windows hold."""
    return drop_repeats(table(spark, sf_dir, "documents"), digest=True)
