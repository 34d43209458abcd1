"""Media columns: archives of members behind a Spark data source.

An archive file is members one after the other and an index of them (id, offset, size, CRC-32)
at its end; a manifest, written when Spark commits the write, lists the archives. The reader
plans byte ranges over them: a partition reads the members that begin in its range, streams them
in Arrow batches of bounded bytes, and tries each member again on its own, by offset, when its
read fails or its checksum differs. Member bytes never pass through the driver.

The lossless form of a payload is a PNG image of 8-bit grey samples, WIDTH in a row.

Defined results: null text is empty: one row of padding; a null doc_id is read back as null (the
least long stands for it in the archive); equal texts give equal values; repeated
rows stay; an empty table gives an empty archive directory and no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import json
import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, InputPartition, WriterCommitMessage

from livemono.llm.common import NO_ID, fresh_dir, id_of, table, text_of
from livemono.llm.files import open_new, place, read_all, read_range, retried

# Fixed values of the formats.
WIDTH, PAD = 576, 255
PNG = b"\x89PNG\r\n\x1a\n"
MAGIC, ENTRY = b"LMARCH01", np.dtype([("id", "<i8"), ("at", "<u8"), ("size", "<u8"), ("crc", "<u4")])
RANGE, BATCH = 16 << 20, 4 << 20
MANIFEST = "_archives.json"


# ---- the stored form ----------------------------------------------------------------------


def padded(raw: bytes) -> bytes:
    return raw + bytes([PAD]) * (max(1, -(-len(raw) // WIDTH)) * WIDTH - len(raw))


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def to_png(payload: bytes) -> bytes:
    """A multiple of WIDTH bytes as grey samples; the filter of every row is none."""
    rows = np.zeros((len(payload) // WIDTH, WIDTH + 1), np.uint8)
    rows[:, 1:] = np.frombuffer(payload, np.uint8).reshape(-1, WIDTH)
    head = struct.pack(">IIBBBBB", WIDTH, len(rows), 8, 0, 0, 0, 0)
    return PNG + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(rows.tobytes(), 2)) + _chunk(b"IEND", b"")


def from_png(media: bytes) -> np.ndarray:
    """Samples (rows x width) of an image that to_png wrote; every chunk's checksum is held."""
    if media[:8] != PNG:
        raise ValueError("not a PNG")
    at, data, width = 8, b"", 0
    while at < len(media):
        n, kind = struct.unpack_from(">I4s", media, at)
        body = media[at + 8 : at + 8 + n]
        if zlib.crc32(kind + body) != struct.unpack_from(">I", media, at + 8 + n)[0]:
            raise ValueError(f"the {kind.decode()} chunk is damaged")
        if kind == b"IHDR":
            width = struct.unpack_from(">I", body)[0]
        data += body if kind == b"IDAT" else b""
        at += 12 + n
    rows = np.frombuffer(zlib.decompress(data), np.uint8).reshape(-1, width + 1)
    if rows[:, 0].any():
        raise ValueError("a filter this reader does not know")
    return rows[:, 1:]


def features(samples: np.ndarray) -> str:
    """Rows, mean level (in thousandths) and eight bins of levels."""
    flat = samples.ravel()
    bins = np.bincount(flat >> 5, minlength=8)
    return f"{len(samples)}x{samples.shape[1]};mean={int(flat.sum(dtype=np.int64)) * 1000 // flat.size};bins={','.join(map(str, bins.tolist()))}"


# ---- the data source ----------------------------------------------------------------------


class Range(InputPartition):
    def __init__(self, uri: str, lo: int, hi: int, size: int):
        self.uri, self.lo, self.hi, self.size = uri, lo, hi, size


class Written(WriterCommitMessage):
    def __init__(self, uri: str | None, size: int, members: int):
        self.uri, self.size, self.members = uri, size, members


class MediaArchive(DataSource):
    """format("media_archive"), option path (a directory), option range_bytes for reading.

    Columns: id long, at long (the member's offset), media binary; writing takes id and media."""

    @classmethod
    def name(cls) -> str:
        return "media_archive"

    def schema(self) -> str:
        return "id long, at long, media binary"

    def reader(self, schema) -> ArchiveReader:
        return ArchiveReader(self.options)

    def writer(self, schema, overwrite: bool) -> ArchiveWriter:
        return ArchiveWriter(self.options)


def index_of(uri: str, size: int) -> np.ndarray:
    """The archive's members, from its end."""
    n, magic = struct.unpack("<I8s", retried(lambda: read_range(uri, size - 12, 12)))
    if magic != MAGIC:
        raise ValueError(f"{uri} is not an archive")
    return np.frombuffer(zlib.decompress(retried(lambda: read_range(uri, size - 12 - n, n))), ENTRY)


def member(uri: str, at: int, size: int, crc: int) -> bytes:
    """One member, tried again by itself."""

    def once() -> bytes:
        data = read_range(uri, at, size)
        if zlib.crc32(data) != crc:
            raise ValueError(f"{uri}: the member at {at} is damaged")
        return data

    return retried(once)


class ArchiveReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.step = options["path"], int(options.get("range_bytes", RANGE))

    def partitions(self) -> list[Range]:
        archives = json.loads(read_all(f"{self.path}/{MANIFEST}"))
        return [Range(a["uri"], lo, lo + self.step, a["size"]) for a in archives for lo in range(0, a["size"], self.step)] or [Range("", 0, 0, 0)]

    def read(self, part: Range) -> Iterator[pa.RecordBatch]:
        if not part.size:
            return
        index = index_of(part.uri, part.size)
        index = index[(index["at"] >= part.lo) & (index["at"] < part.hi)]
        ends = np.cumsum(index["size"].astype(np.int64))
        lo = 0
        while lo < len(index):
            # members lie one after the other: a batch of them is one request
            before = int(ends[lo - 1]) if lo else 0
            hi = max(lo + 1, int(np.searchsorted(ends, before + BATCH, "right")))
            run = index[lo:hi].tolist()
            begin, size = run[0][1], run[-1][1] + run[-1][2] - run[0][1]
            try:
                whole = retried(lambda b=begin, n=size: read_range(part.uri, b, n))
            except OSError:
                whole = b""
            held = []
            for _, at, n, crc in run:
                data = whole[at - begin : at - begin + n]
                # a member that did not come, or came damaged, is fetched again by its offset, alone
                held.append(data if len(data) == n and zlib.crc32(data) == crc else member(part.uri, at, n, crc))
            yield self._batch([e[0] for e in run], [e[1] for e in run], held)
            lo = hi

    @staticmethod
    def _batch(ids: list[int], ats: list[int], held: list[bytes]) -> pa.RecordBatch:
        return pa.RecordBatch.from_pydict({"id": pa.array(ids, pa.int64()), "at": pa.array(ats, pa.int64()), "media": pa.array(held, pa.binary())})


class ArchiveWriter(DataSourceArrowWriter):
    def __init__(self, options):
        self.path = options["path"]

    def write(self, batches: Iterator[pa.RecordBatch]) -> Written:
        uri, out, at, index = f"{self.path}/{uuid.uuid4().hex}.arc", None, 0, []
        for batch in batches:
            for i, media in zip(batch.column("id").to_pylist(), batch.column("media"), strict=True):
                data = media.as_py()
                out = out or open_new(uri)
                out.write(data)
                index.append((i, at, len(data), zlib.crc32(data)))
                at += len(data)
        if out is None:
            return Written(None, 0, 0)
        tail = zlib.compress(np.array(index, ENTRY).tobytes(), 1)
        out.write(tail + struct.pack("<I8s", len(tail), MAGIC))
        out.close()
        return Written(uri, at + len(tail) + 12, len(index))

    def commit(self, messages: list[Written | None]) -> None:
        made = sorted((m for m in messages if m and m.uri), key=lambda m: m.uri)
        with open_new(f"{self.path}/{MANIFEST}") as f:
            f.write(json.dumps([{"uri": m.uri, "size": m.size, "members": m.members} for m in made]).encode())

    def abort(self, messages: list[Written | None]) -> None:
        for m in messages:
            if m and m.uri:
                system, path = place(m.uri)
                system.delete_file(path)


# ---- the columns --------------------------------------------------------------------------


def encode_media(docs: DataFrame) -> DataFrame:
    """doc_id, text → id, media."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, len(batch), 512):
                part = batch.slice(lo, 512)
                media = [to_png(padded(t.as_py().encode())) for t in part.column("text")]
                yield pa.RecordBatch.from_pydict({"id": part.column("doc_id"), "media": pa.array(media, pa.binary())})

    return docs.select(id_of(docs).alias("doc_id"), text_of(docs).alias("text")).mapInArrow(run, "id long, media binary")


def media_features(media: DataFrame) -> DataFrame:
    """id, media → the payload read back, measured."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = {"n_bytes": pa.int64(), "payload_bytes": pa.int64(), "payload_sha256": pa.string(), "tail_crc32": pa.int64(), "media_bytes": pa.int64(), "media_sha256": pa.string(), "feature": pa.string()}
        for batch in batches:
            rows = []
            for m in batch.column("media"):
                stored_form = m.as_py()
                samples = from_png(stored_form)
                payload = samples.tobytes()
                rows.append((len(payload.rstrip(bytes([PAD]))), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-32:]), len(stored_form), hashlib.sha256(stored_form).hexdigest(), features(samples)))
            ids = batch.column("id").to_numpy()
            yield pa.RecordBatch.from_pydict({"doc_id": pa.array(ids, mask=ids == NO_ID), **{k: pa.array([r[i] for r in rows], t) for i, (k, t) in enumerate(kinds.items())}})

    return media.select("id", "media").mapInArrow(run, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string")


def write_archives(media: DataFrame, folder: str) -> None:
    spark = media.sparkSession
    spark.dataSource.register(MediaArchive)
    media.select("id", "media").write.format("media_archive").option("path", folder).mode("append").save()


def read_archives(spark: SparkSession, folder: str, range_bytes: int = RANGE) -> DataFrame:
    spark.dataSource.register(MediaArchive)
    return spark.read.format("media_archive").option("path", folder).option("range_bytes", range_bytes).load()


def op3_archive_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's text as a stored image, read back and measured."""
    folder = fresh_dir(spark, "archives")
    write_archives(encode_media(table(spark, sf_dir, "documents")), folder)
    return media_features(read_archives(spark, folder))
