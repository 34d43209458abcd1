"""Token ids in files, by a static range asymmetric numeral system.

A file holds segments; a segment holds whole documents in ascending doc_id, one frequency table
shared by its blocks, and independent blocks of up to BLOCK ids. A block interleaves LANES coder
states: id i belongs to lane i mod LANES, so numpy steps through LANES ids at a time, and the
renormalisation words of all lanes share one stream in lane order. The segment's header is its
list of checkpoints: for every block the byte place, the first id's index and a CRC-32 of its
ids; any block decodes alone. The state keeps 20 to 52 bits, with 18 bits of probability and
words of 32 bits, so at most one word leaves per id and a double division is exact.

Each task writes one file of a name of its own; only files named in the manifest (a table
written by Spark's commit protocol) are read, so a task that is run again leaves no trace in
results. Documents come in ascending order by a range partition, so no task holds more than its
range, and a segment is cut at the first document end after SEGMENT ids.

Defined results: null text is empty: its ids are the end id alone; a null doc_id comes first and is
read back as null (the least long stands for it); equal doc_ids keep all their rows, ordered by text; an empty table gives no file and no rows; other columns are ignored.
"""

from __future__ import annotations

import json
import struct
import uuid
import zlib
from collections.abc import Iterator
from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from livemono.llm.bpe import runs
from livemono.llm.common import NO_ID, fresh_dir, id_of, stored, table, text_of
from livemono.llm.files import open_new, read_range, retried
from livemono.llm.tokens import TOKENIZER, fast_encoder, tokenizer_path

# Fixed values of the format.
MAGIC = b"LMRANS01"
BITS, LOW_BITS, WORD = 18, 20, 32
LOW, STATE = 1 << LOW_BITS, 7
LANES, BLOCK, SEGMENT = 4096, 1 << 20, 3 << 20
END_ID = 2


def scaled(counts: np.ndarray) -> np.ndarray:
    """Counts of the symbols present to frequencies of at least 1 that add up to 2**BITS."""
    whole = 1 << BITS
    if len(counts) > whole:
        raise ValueError("more symbols than probability steps")
    f = np.maximum(1, np.floor(counts * (whole / counts.sum())).astype(np.int64))
    gap = whole - int(f.sum())
    order = np.argsort(-counts, kind="stable")
    if gap > 0:
        f[order[0]] += gap
    while gap < 0:
        give = np.minimum(f[order] - 1, np.maximum(1, (f[order] * -gap) // whole))
        give = np.minimum(give, np.maximum(0, -gap - (np.cumsum(give) - give)))
        f[order] -= give
        gap += int(give.sum())
    return f


class Table:
    """Frequencies of a segment's symbols."""

    def __init__(self, symbols: np.ndarray, freq: np.ndarray):
        self.symbols, self.freq = symbols.astype(np.uint32), freq.astype(np.uint64)
        self.before = np.cumsum(self.freq) - self.freq

    def slots(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.symbols), dtype=np.uint32), self.freq.astype(np.int64))


def encode_block(table: Table, index: np.ndarray) -> bytes:
    """index: places of the ids in table.symbols."""
    n = len(index)
    lanes = min(LANES, n)
    x = np.full(lanes, LOW, np.uint64)
    words: list[np.ndarray] = []
    limit = table.freq << np.uint64(LOW_BITS - BITS + WORD)
    real = table.freq.astype(np.float64)
    for t in range((n - 1) // lanes, -1, -1):
        s = index[t * lanes : (t + 1) * lanes]
        y = x[: len(s)]
        over = y >= limit[s]
        words.append((y[over] & np.uint64(0xFFFFFFFF)).astype("<u4"))
        y = np.where(over, y >> np.uint64(WORD), y)
        q = (y / real[s]).astype(np.uint64)
        x[: len(s)] = (q << np.uint64(BITS)) + (y - q * table.freq[s]) + table.before[s]
    states = x.astype("<u8").view(np.uint8).reshape(lanes, 8)[:, :STATE].tobytes()
    return states + b"".join(w.tobytes() for w in reversed(words))


def decode_block(table: Table, slots: np.ndarray, data: bytes, n: int) -> np.ndarray:
    """The n ids' places in table.symbols."""
    lanes = min(LANES, n)
    x = np.zeros((lanes, 8), np.uint8)
    x[:, :STATE] = np.frombuffer(data, np.uint8, lanes * STATE).reshape(lanes, STATE)
    x = x.view("<u8").reshape(lanes).astype(np.uint64)
    words, at = np.frombuffer(data, "<u4", offset=lanes * STATE).astype(np.uint64), 0
    out = np.empty(n, np.uint32)
    mask = np.uint64((1 << BITS) - 1)
    for lo in range(0, n, lanes):
        y = x[: n - lo]
        slot = y & mask
        s = slots[slot]
        out[lo : lo + len(y)] = s
        y = table.freq[s] * (y >> np.uint64(BITS)) + slot - table.before[s]
        less = np.flatnonzero(y < LOW)
        y[less] = (y[less] << np.uint64(WORD)) | words[at : at + len(less)]
        at += len(less)
        x[: len(y)] = y
    if at != len(words) or (x != LOW).any():
        raise ValueError("a block does not end where it began")
    return out


def encode_segment(doc_ids: np.ndarray, sizes: np.ndarray, ids: np.ndarray) -> bytes:
    counts = np.bincount(ids)
    symbols = np.flatnonzero(counts)
    t = Table(symbols, scaled(counts[symbols].astype(np.float64)))
    spot = np.zeros(len(counts), np.int64)
    spot[symbols] = np.arange(len(symbols))
    index = spot[ids]
    blocks, marks = [], []
    for lo in range(0, len(ids), BLOCK):
        part = index[lo : lo + BLOCK]
        data = encode_block(t, part)
        marks.append([len(data), len(part), zlib.crc32(np.ascontiguousarray(ids[lo : lo + BLOCK], "<u4"))])
        blocks.append(data)
    side = [zlib.compress(a.tobytes(), 1) for a in (symbols.astype("<u4"), t.freq.astype("<u4"), doc_ids.astype("<i8"), sizes.astype("<u8"))]
    head = json.dumps({"side": [len(b) for b in side], "blocks": marks, "lanes": LANES, "bits": BITS}).encode()
    body = struct.pack("<8sI", MAGIC, len(head)) + head + b"".join(side)
    return body + struct.pack("<I", zlib.crc32(body)) + b"".join(blocks)


def decode_segment(raw: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """doc_ids, sizes, ids."""
    magic, size = struct.unpack_from("<8sI", raw)
    if magic != MAGIC:
        raise ValueError("not a segment")
    head = json.loads(raw[12 : 12 + size])
    at, side = 12 + size, []
    for n in head["side"]:
        side.append(zlib.decompress(raw[at : at + n]))
        at += n
    if zlib.crc32(raw[:at]) != struct.unpack_from("<I", raw, at)[0]:
        raise ValueError("the segment's header is damaged")
    at += 4
    symbols, freq, doc_ids, sizes = (np.frombuffer(b, k) for b, k in zip(side, ("<u4", "<u4", "<i8", "<u8"), strict=True))
    t = Table(symbols, freq)
    slots, out = t.slots(), []
    for n_bytes, n, crc in head["blocks"]:
        ids = t.symbols[decode_block(t, slots, raw[at : at + n_bytes], n)]
        if zlib.crc32(ids.astype("<u4")) != crc:
            raise ValueError("a block's checksum differs")
        out.append(ids)
        at += n_bytes
    return doc_ids, sizes.astype(np.int64), np.concatenate(out)


def write_ids(docs: DataFrame, folder: str, tokenizer: str = TOKENIZER, end_id: int = END_ID) -> DataFrame:
    """Write all documents' ids; returns the manifest (path, at, n_bytes, n_docs, n_tokens, first_doc, seg), stored."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = fast_encoder(tokenizer_path(tokenizer))
        path, out, at, made = f"{folder}/ids-{uuid.uuid4().hex}.rans", None, 0, []
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []

        def flush() -> None:
            nonlocal out, at
            doc, size, ids = (np.concatenate(x) for x in zip(*held, strict=True))
            held.clear()
            out = out or open_new(path)
            data = encode_segment(doc, size, ids)
            out.write(data)
            made.append((path, at, len(data), len(doc), len(ids), int(doc[0]), len(made)))
            at += len(data)

        total = 0
        for doc_id, ids, first in runs(batches, encoder):
            size = np.diff(first) + 1
            whole = np.full(len(ids) + len(size), end_id, np.uint32)
            spot = np.ones(len(whole), bool)
            spot[np.cumsum(size) - 1] = False
            whole[spot] = ids
            doc, lo, begin = doc_id.to_numpy(zero_copy_only=False), 0, 0
            ends = np.cumsum(size)
            while lo < len(doc):
                hi = min(len(doc), int(np.searchsorted(ends, begin + SEGMENT - total)) + 1)
                held.append((doc[lo:hi], size[lo:hi], whole[begin : ends[hi - 1]]))
                total += int(ends[hi - 1]) - begin
                lo, begin = hi, int(ends[hi - 1])
                if total >= SEGMENT:
                    flush()
                    total = 0
        if held:
            flush()
        if out:
            out.close()
        names = ("path", "at", "n_bytes", "n_docs", "n_tokens", "first_doc", "seg")
        kinds = (pa.string(), *[pa.int64()] * 6)
        yield pa.RecordBatch.from_arrays([pa.array([m[i] for m in made], k) for i, k in enumerate(kinds)], names=list(names))

    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = docs.select(id_of(docs).alias("doc_id"), text_of(docs).alias("text"))
    ordered = rows.repartitionByRange(parts, "doc_id").sortWithinPartitions("doc_id", "text")
    return stored(ordered.mapInArrow(run, "path string, at long, n_bytes long, n_docs long, n_tokens long, first_doc long, seg long"), "manifest")


def read_ids(manifest: DataFrame, digest: bool = False) -> DataFrame:
    """doc_id, start, n_tokens and ids (or ids_crc32), decoded segment by segment in parallel."""
    # files are in the order of their documents: one row a file is summed up, and segments inside their file
    files = manifest.groupBy("path").agg(F.min(F.struct("first_doc", "path")).alias("o"), F.sum("n_tokens").alias("n"))
    begin = F.coalesce(F.sum("n").over(Window.orderBy("o").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    inside = F.coalesce(F.sum("n_tokens").over(Window.partitionBy("path").orderBy("seg").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    placed = manifest.withColumn("inside", inside).join(files.select("path", begin.alias("begin")), "path").withColumn("base", F.col("begin") + F.col("inside"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                doc, size, ids = retried(lambda r=row: decode_segment(read_range(r["path"], r["at"], r["n_bytes"])))
                stop = np.concatenate(([0], np.cumsum(size)))
                part = {"doc_id": pa.array(doc, mask=doc == NO_ID), "start": pa.array(stop[:-1] + row["base"]), "n_tokens": pa.array(size)}
                if digest:
                    part["ids_crc32"] = pa.array([zlib.crc32(ids[a:b]) for a, b in pairwise(stop.tolist())], pa.int64())
                else:
                    part["ids"] = pa.ListArray.from_arrays(stop.astype(np.int32), ids.astype(np.int32))
                yield pa.RecordBatch.from_pydict(part)

    parts = int(manifest.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    last = "ids_crc32 long" if digest else "ids array<int>"
    return placed.repartition(parts).mapInArrow(run, f"doc_id long, start long, n_tokens long, {last}")


def op6_rans_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's ids, written in ascending doc_id order and read back from the files."""
    return read_ids(write_ids(table(spark, sf_dir, "documents"), fresh_dir(spark, "rans")), digest=True)
