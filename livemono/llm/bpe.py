"""BPE encoding by backtracking over Aho-Corasick matches, decoding by an offset table.

A word's token matches at all places come from one pass of an Aho-Corasick automaton. From each
place the longest match is tried first and kept only if it is compatible with the token before:
two neighbours are compatible if plain merging of their joint bytes would leave them as they
are. A place from which nothing fits is marked and never tried again, so the work is linear in
the word. Since a text's prefix has exactly one BPE encoding, the first chain that reaches the
end is the exact result of merging.

Defined results: null text is empty and gives no ids; every row has a result, repeated rows
alike, a null doc_id stays null; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache
from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livemono.llm.common import table, text_of
from livemono.llm.textkit import buffers, slices
from livemono.llm.tokens import RUN_BYTES, TOKENIZER, TextEncoder, Vocabulary, tokenizer_path, vocabulary


#: Entries of the pair-compatibility table before it is begun anew.
PAIRS = 500_000


class Backtracker:
    def __init__(self, vocab: Vocabulary):
        import ahocorasick

        self.vocab = vocab
        self.matches = ahocorasick.Automaton()
        for b, i in vocab.id_of.items():
            self.matches.add_word(b.decode("latin-1"), (len(b) - 1, i))
        self.matches.make_automaton()
        self.size = [len(b) for b in vocab.bytes_of]
        self.shorter = [-1] * vocab.size  # the longest token that begins a token and is not it
        for b, i in vocab.id_of.items():
            self.shorter[i] = next((vocab.id_of[b[:n]] for n in range(len(b) - 1, 0, -1) if b[:n] in vocab.id_of), -1)
        never = 1 << 60
        self.made = [vocab.rank[h][0] if (h := vocab.halves.get(i)) else -1 for i in range(vocab.size)]  # when a token comes into being
        self.joint = {pair: r for pair, (r, _) in vocab.rank.items()}
        self.never, self.known = never, {}

    def compatible(self, a: int, b: int) -> bool:
        """Would merging leave a, b side by side? The later-made of the two is taken apart again and again;
        a merge across the seam that comes before the one just undone would have come first."""
        seen = self.known.get(a << 32 | b)
        if seen is not None:
            return seen
        made, halves, joint = self.made, self.vocab.halves, self.joint
        x, y, before = a, b, self.never
        good = True
        while True:
            r = joint.get((x, y))
            if r is not None and r < before:
                good = False
                break
            if made[x] < 0 and made[y] < 0:
                break
            if made[x] > made[y]:  # of equal merges the left one comes first
                before, x = made[x], halves[x][1]
            else:
                before, y = made[y] + 1, halves[y][0]
        if len(self.known) >= PAIRS:
            self.known.clear()
        self.known[a << 32 | b] = good
        return good

    def ids(self, word: bytes) -> list[int]:
        whole = self.vocab.id_of.get(word)
        if whole is not None:
            return [whole]
        n, size, shorter, known = len(word), self.size, self.shorter, self.known
        longest, dead = [-1] * n, bytearray(n + 1)
        for end, (back, i) in self.matches.iter(word.decode("latin-1")):
            longest[end - back] = i  # later ends are longer matches
        chain: list[int] = []
        p, i, last = 0, longest[0], -1
        while True:
            while i >= 0:
                if not dead[p + size[i]]:
                    if last < 0:
                        break
                    fits = known.get(last << 32 | i)
                    if self.compatible(last, i) if fits is None else fits:
                        break
                i = shorter[i]
            if i >= 0:
                chain.append(i)
                p += size[i]
                if p == n:
                    return chain
                last, i = i, longest[p]
            else:
                dead[p] = 1
                if not chain:
                    raise ValueError("the vocabulary does not cover this word")
                i = chain.pop()
                p -= size[i]
                i, last = shorter[i], chain[-1] if chain else -1


class OffsetTable:
    """All tokens' bytes in one array with offsets: ids to bytes without a loop."""

    def __init__(self, vocab: Vocabulary):
        self.size = np.array([len(b) for b in vocab.bytes_of], np.int64)
        self.start = np.concatenate(([0], np.cumsum(self.size)[:-1]))
        self.data = np.frombuffer(b"".join(vocab.bytes_of), np.uint8)

    def decode(self, ids: np.ndarray) -> bytes:
        size = self.size[ids]
        end = np.cumsum(size)
        total = int(end[-1]) if len(ids) else 0
        shift = np.repeat(self.start[ids] - (end - size), size)
        shift += np.arange(total)
        return self.data[shift].tobytes()


@lru_cache(2)
def backtracking_encoder(path: str) -> TextEncoder:
    vocab = vocabulary(path)
    back = Backtracker(vocab)
    return TextEncoder(vocab, lambda word: back.ids(word.encode()))


@lru_cache(2)
def offset_table(path: str) -> OffsetTable:
    return OffsetTable(vocabulary(path))


@lru_cache(2)
def decimals(path: str) -> list[str]:
    return [str(i) for i in range(vocabulary(path).size)]


def runs(batches: Iterator[pa.RecordBatch], encoder: TextEncoder) -> Iterator[tuple[pa.Array, np.ndarray, np.ndarray]]:
    """doc_id, ids and places of each run of whole texts."""
    for batch in batches:
        data, off = buffers(batch.column("text"))
        for lo, hi in slices(data, off, RUN_BYTES):
            yield batch.column("doc_id")[lo:hi], *encoder.encode(data[off[lo] : off[hi]], off[lo : hi + 1] - off[lo])


def encode_column(docs: DataFrame, tokenizer: str = TOKENIZER) -> DataFrame:
    """doc_id, ids (array<int>), decoded (string): the operator's own results."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        path = tokenizer_path(tokenizer)
        back = offset_table(path)
        for doc_id, ids, first in runs(batches, backtracking_encoder(path)):
            decoded = [back.decode(ids[a:b]).decode("utf-8", "replace") for a, b in pairwise(first.tolist())]
            yield pa.RecordBatch.from_pydict({"doc_id": doc_id, "ids": pa.ListArray.from_arrays(first.astype(np.int32), ids.astype(np.int32)), "decoded": pa.array(decoded, pa.string())})

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of(docs).alias("text")).mapInArrow(run, "doc_id long, ids array<int>, decoded string")


def encode_digests(docs: DataFrame, tokenizer: str = TOKENIZER) -> DataFrame:
    """As encode_column, with digests in place of ids and text, so that neither leaves the worker."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        path = tokenizer_path(tokenizer)
        back, names = offset_table(path), decimals(path)
        for doc_id, ids, first in runs(batches, backtracking_encoder(path)):
            a, b = [], []
            for lo, hi in pairwise(first.tolist()):
                own = ids[lo:hi]
                a.append(hashlib.sha256(",".join(map(names.__getitem__, own.tolist())).encode()).hexdigest())
                b.append(hashlib.sha256(back.decode(own).decode("utf-8", "replace").encode()).hexdigest())
            yield pa.RecordBatch.from_pydict({"doc_id": doc_id, "n_tokens": pa.array(np.diff(first)), "ids_sha256": pa.array(a, pa.string()), "decoded_sha256": pa.array(b, pa.string())})

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of(docs).alias("text")).mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")


def op8_backtracking_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document encoded and decoded."""
    return encode_digests(table(spark, sf_dir, "documents"))
