"""Best-fit packing by patterns of few documents, fitted by non-negative least squares.

Documents become pieces of at most `capacity` ids (only longer ones are cut; the first piece is
the short one). The histogram of piece lengths, at most `capacity` numbers however many
documents there are, goes to the driver. There, patterns of one to three lengths that fill a
sequence (nearly) are enumerated, non-negative least squares fits how often each is used, the
counts are rounded down, and what is left is packed by best fit, decreasing, on groups of equal
patterns. The plan, a table of at most a few thousand intervals, says for the k-th piece of a
length where it goes; a piece's k is its rank in its task plus the tasks' running counts. So no
document meets another, and a length that a third of all pieces share is dealt like any other.

Defined results: null text is empty, a piece of the end id alone; every row has pieces, repeated
rows too, a null doc_id stays null; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from livemono.llm.bpe import runs
from livemono.llm.common import lean, stored, table, text_of
from livemono.llm.tokens import TOKENIZER, fast_encoder, tokenizer_path

CAPACITY, END_ID = 1024, 2
#: Ids that a pattern of two may leave free, and splits tried for patterns of three.
SLACK, SPLITS = 3, 2
BROADCAST_COUNTS = 200_000


def patterns(lengths: list[int], capacity: int) -> list[tuple[int, ...]]:
    """Patterns of one, two and three of the given lengths that fill capacity, up to a small slack."""
    have, out = set(lengths), {(n,) for n in lengths if n >= capacity - SLACK}
    for a in lengths:
        for rest in range(capacity - a, capacity - a - SLACK - 1, -1):
            if rest in have and rest <= a:
                out.add((a, rest))
        rest = capacity - a
        for k in range(1, SPLITS + 1):
            b = rest * k // (2 * SPLITS)
            for c in (rest - b, rest - b - 1):
                if b > 0 and b in have and c in have:
                    out.add(tuple(sorted((a, b, c), reverse=True)))
    return sorted(out, reverse=True)


def nnls(A: np.ndarray, h: np.ndarray, steps: int = 300) -> np.ndarray:
    """x >= 0 that makes ||A x - h|| small: accelerated projected gradients with restarts."""
    v = np.ones(A.shape[1])
    for _ in range(20):
        v = A.T @ (A @ v)
        v /= np.linalg.norm(v)
    rate = 1.0 / max(1e-12, 1.05 * float(v @ (A.T @ (A @ v))))
    x = np.zeros(A.shape[1])
    y, t = x.copy(), 1.0
    for _ in range(steps):
        new = np.maximum(0.0, y - rate * (A.T @ (A @ y - h)))
        s = (1 + np.sqrt(1 + 4 * t * t)) / 2
        if (y - new) @ (new - x) > 0:
            y, t = new.copy(), 1.0
        else:
            y, t = new + (t - 1) / s * (new - x), s
        x = new
    return x


def plan(hist: dict[int, int], capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Histogram of lengths → (pattern, how many sequences), covering every piece exactly once."""
    left = {n: c for n, c in hist.items() if c > 0}
    groups: list[tuple[tuple[int, ...], int]] = []
    if capacity in left:
        groups.append(((capacity,), left.pop(capacity)))
    lengths = sorted(left, reverse=True)
    tried = patterns(lengths, capacity)
    if tried:
        row = {n: i for i, n in enumerate(lengths)}
        A = np.zeros((len(lengths), len(tried)))
        for j, p in enumerate(tried):
            for n in p:
                A[row[n], j] += 1
        x = np.floor(nnls(A, np.array([left[n] for n in lengths], float)) + 1e-6).astype(np.int64)
        for j in np.argsort(-x, kind="stable"):
            p = tried[j]
            most = min([int(x[j]), *(left[n] // p.count(n) for n in set(p))])
            if most > 0:
                groups.append((p, most))
                for n in p:
                    left[n] -= most
    return best_fit(groups, left, capacity)


def best_fit(groups: list[tuple[tuple[int, ...], int]], left: dict[int, int], capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Place what is left, longest first, each into the fullest sequence that has room; equal sequences move as one group."""
    open_: dict[int, dict[tuple[int, ...], int]] = defaultdict(lambda: defaultdict(int))
    for p, c in groups:
        open_[capacity - sum(p)][p] += c
    for n in sorted((n for n, c in left.items() if c > 0), reverse=True):
        need = left[n]
        while need:
            room = next((r for r in range(n, capacity) if open_.get(r)), None)
            if room is None:
                fit = max(1, capacity // n)
                whole, part = divmod(need, fit)
                if whole:
                    open_[capacity - n * fit][(n,) * fit] += whole
                if part:
                    open_[capacity - n * part][(n,) * part] += 1
                break
            p, c = next(iter(open_[room].items()))
            take = min(c, need)
            open_[room][p] -= take
            if not open_[room][p]:
                del open_[room][p]
            open_[room - n][(*p, n)] += take
            need -= take
    return [(p, c) for ps in open_.values() for p, c in ps.items() if c]


def intervals(made: list[tuple[tuple[int, ...], int]]) -> dict[str, np.ndarray]:
    """The plan by length: pieces of rank `from` on go to sequence seq + (rank - from), at offset. Sorted by (length, from)."""
    used: dict[int, int] = defaultdict(int)
    rows, seq = [], 0
    for p, c in made:
        at = 0
        for n in p:
            rows.append((n, used[n], seq, at))
            used[n] += c
            at += n
        seq += c
    rows.sort()
    cols = list(zip(*rows, strict=True)) if rows else [(), (), (), ()]
    return {k: np.array(v, np.int64) for k, v in zip(("length", "from", "seq", "offset"), cols, strict=True)}


def cut_pieces(docs: DataFrame, capacity: int = CAPACITY, tokenizer: str = TOKENIZER, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 (and ids), with the task and the piece's rank among the task's pieces of its length."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder, task = fast_encoder(tokenizer_path(tokenizer)), TaskContext.get().partitionId()
        seen = np.zeros(capacity + 1, np.int64)
        for doc_id, ids, first in runs(batches, encoder):
            size = np.diff(first) + 1
            whole = np.full(len(ids) + len(size), end_id, "<u4")
            spot = np.ones(len(whole), bool)
            ends = np.cumsum(size)
            spot[ends - 1] = False
            whole[spot] = ids
            n = -(-size // capacity)
            owner = np.repeat(np.arange(len(size)), n)
            piece = np.arange(len(owner)) - np.repeat(np.cumsum(n) - n, n)
            short = size - (n - 1) * capacity  # the first piece's length
            start = np.where(piece == 0, 0, short[owner] + (piece - 1) * capacity)
            length = np.where(piece == 0, short[owner], capacity)
            at = (ends - size)[owner] + start
            order = np.argsort(length, kind="stable")
            held = np.bincount(length, minlength=capacity + 1)
            rank = np.empty(len(length), np.int64)
            rank[order] = np.arange(len(length)) - np.repeat(np.cumsum(held) - held, held)
            rank += seen[length]
            seen += held
            crc = [zlib.crc32(whole[a : a + k]) for a, k in zip(at.tolist(), length.tolist(), strict=True)]
            columns = {"doc_id": doc_id.take(pa.array(owner)), "piece": pa.array(piece, pa.int32()), "start": pa.array(start), "length": pa.array(length), "ids_crc32": pa.array(crc, pa.int64()), "task": pa.array(np.full(len(piece), task, np.int64)), "rank": pa.array(rank)}
            if with_ids:
                columns["ids"] = pa.ListArray.from_arrays(np.concatenate((at, [len(whole)])).astype(np.int32), whole.astype(np.int32))
            yield pa.RecordBatch.from_pydict(columns)

    kinds = "doc_id long, piece int, start long, length long, ids_crc32 long, task long, rank long" + ", ids array<int>" * with_ids
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of(docs).alias("text")).mapInArrow(lean(run, encodes=True), kinds)


def pack(docs: DataFrame, capacity: int = CAPACITY, tokenizer: str = TOKENIZER, end_id: int = END_ID, with_ids: bool = False) -> DataFrame:
    """Every piece of every document with its sequence_id and its offset there."""
    pieces = stored(cut_pieces(docs, capacity, tokenizer, end_id, with_ids), "pieces")
    counts = stored(pieces.groupBy("task", "length").agg(F.count(F.lit(1)).alias("n")), "piece-counts")
    hist = {r["length"]: r["n"] for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most `capacity` rows
    to = intervals(plan(hist, capacity))
    before = Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select(F.col("task").alias("_task"), F.col("length").alias("_length"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("_base"))
    if counts.count() <= BROADCAST_COUNTS:
        base = F.broadcast(base)
    ranked = pieces.join(base, (F.col("task") == F.col("_task")) & (F.col("length") == F.col("_length"))).withColumn("rank", F.col("rank") + F.col("_base")).drop("task", "_task", "_length", "_base")
    keep = [c for c in ranked.columns if c != "rank"]
    spots = to["length"] << 44 | to["from"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, rank = batch.column("length").to_numpy(), batch.column("rank").to_numpy()
            i = np.searchsorted(spots, length << 44 | rank, "right") - 1
            yield pa.RecordBatch.from_pydict({**{c: batch.column(c) for c in keep}, "sequence_id": pa.array(to["seq"][i] + rank - to["from"][i]), "offset": pa.array(to["offset"][i])})

    kinds = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in ranked.schema if f.name != "rank")
    return ranked.mapInArrow(lean(run, encodes=True), kinds + ", sequence_id long, offset long")


def op9_pattern_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents packed into sequences of at most 1024 ids."""
    return pack(table(spark, sf_dir, "documents"))
