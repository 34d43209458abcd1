"""Byte-level BPE ids of whole texts, by the tokenizers library or by a backtracking encoder.

Texts are cut before spaces, where the pre-tokeniser's pattern provably cuts too: a cut is safe
if the character before the space is not white space (the run starts there) or the one after it
is not (the space belongs to the next word). Equal pieces of a run of texts are found by hash,
compared byte by byte, and encoded once; pieces and words are remembered in two generations of
bounded size, so only unknown words reach the encoder. Ids equal those of the whole text.
"""

from __future__ import annotations

import json
from collections.abc import Callable
from functools import lru_cache

import numpy as np

from livemono.llm.common import give_back
from livemono.llm.textkit import span_hashes

TOKENIZER = "byte_bpe_50k.json"
#: Entries of each of two generations of the piece and of the word memory.
MEMORY = 100_000
#: Pieces of more bytes are encoded but not remembered.
LONGEST = 64
#: Bytes of text encoded together. Arrays and keys of a run take many times as much in each worker.
RUN_BYTES = 2 << 20
STOPS = frozenset(".,;:!?")


def tokenizer_path(name: str = TOKENIZER) -> str:
    """Where this machine keeps a public vocabulary file; an absolute path is taken as it is."""
    if name.startswith("/"):
        return name
    from livemono import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def byte_letters() -> list[str]:
    """The letter that a byte-level vocabulary writes for each byte: printable Latin-1 for itself, the rest from 256 on."""
    own = {*range(33, 127), *range(161, 173), *range(174, 256)}
    rest = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(rest)) for b in range(256)]


class Vocabulary:
    """Tokens as bytes, merges, special tokens and the pre-tokeniser's pattern of a byte-level BPE file."""

    def __init__(self, path: str):
        from livemono import _tokenizer_assets
        import regex

        with open(path, encoding="utf-8") as f:
            held = json.load(f)
        letter = byte_letters()
        byte = {c: b for b, c in enumerate(letter)}
        self.letters = {b: c for b, c in enumerate(letter)}
        self.special = {x["content"]: x["id"] for x in held["added_tokens"]}
        names = held["model"]["vocab"]
        self.size = max([*names.values(), *self.special.values()]) + 1
        self.bytes_of: list[bytes] = [b""] * self.size
        for s, i in names.items():
            self.bytes_of[i] = s.encode() if s in self.special else bytes(byte[c] for c in s)
        for s, i in self.special.items():
            self.bytes_of[i] = s.encode()
        self.id_of = {b: i for i, b in enumerate(self.bytes_of) if b and b.decode("utf-8", "replace") not in self.special}
        self.halves: dict[int, tuple[int, int]] = {}
        self.rank = {}
        for r, m in enumerate(held["model"]["merges"]):
            a, b = m.split(" ") if isinstance(m, str) else m
            merged = names[a + b]
            self.halves.setdefault(merged, (names[a], names[b]))
            self.rank[names[a], names[b]] = (r, merged)
        self.sizes = np.array([len(b) for b in self.bytes_of], np.int64)
        self.pattern = regex.compile(_tokenizer_assets.PATTERN)
        self.special_pattern = regex.compile("(" + "|".join(map(regex.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None


    def slim(self) -> None:
        """Drop the tables by token and pair, which an encoder that has its own needs no longer."""
        del self.bytes_of, self.id_of, self.halves, self.rank, self.letters


@lru_cache(4)
def vocabulary(path: str) -> Vocabulary:
    return Vocabulary(path)


class Memory:
    """A map of two generations: what was asked for since the last turn survives the next."""

    def __init__(self, most: int = MEMORY):
        self.most, self.new, self.old = most, {}, {}

    def get(self, key):
        v = self.new.get(key)
        if v is None and (v := self.old.get(key)) is not None:
            self.put(key, v)
        return v

    def put(self, key, value) -> None:
        if len(self.new) >= self.most:
            self.new, self.old = {}, self.new
        self.new[key] = value


#: Bytes that are surely not white space, alone or as part of a character (the multi-byte white space is marked apart).
SOLID = np.ones(256, bool)
SOLID[[*range(9, 14), *range(28, 33)]] = False


def solid_bytes(data: np.ndarray) -> np.ndarray:
    """False for every byte of white space, U+0085, U+00A0, U+1680, U+2000-200A, U+2028-2029, U+202F, U+205F and U+3000 included."""
    out = SOLID[data]
    for lead, tails in ((0xC2, ((0x85,), (0xA0,))), (0xE1, ((0x9A, 0x80),)), (0xE2, (*((0x80, x) for x in (*range(0x80, 0x8B), 0xA8, 0xA9, 0xAF)), (0x81, 0x9F))), (0xE3, ((0x80, 0x80),))):
        at = np.flatnonzero(data == lead)
        at = at[at + len(tails[0]) < len(data)]
        if len(at):
            hit = np.zeros(len(at), bool)
            for t in tails:
                hit |= np.logical_and.reduce([data[at + 1 + j] == b for j, b in enumerate(t)])
            for j in range(len(tails[0]) + 1):
                out[at[hit] + j] = False
    return out


class TextEncoder:
    """Runs of whole texts to ids; word_ids encodes one pre-token."""

    def __init__(self, vocab: Vocabulary, word_ids: Callable[[str], list[int]], most: int = MEMORY, bulk: Callable[[str], list[int]] | None = None):
        self.vocab, self.word_ids, self.bulk = vocab, word_ids, bulk
        self.pieces, self.words = Memory(most), Memory(most)

    def _word(self, word: str) -> bytes:
        v = self.words.get(word)
        if v is None:
            v = np.array(self.word_ids(word), "<u4").tobytes()
            if len(word) <= LONGEST:
                self.words.put(word, v)
        return v

    def _plain(self, text: str) -> bytes:
        if text[1:].isalpha() and text[0] == " ":
            return self._word(text)
        if text[-1] in STOPS and text[1:-1].isalpha() and text[0] == " ":
            return self._word(text[:-1]) + self._word(text[-1])
        return b"".join(map(self._word, self.vocab.pattern.findall(text)))

    def piece(self, text: str) -> bytes:
        special = self.vocab.special
        if "<" not in text or not any(s in text for s in special):
            return self._plain(text) if text else b""
        return b"".join(np.uint32(special[x]).tobytes() if x in special else self._plain(x) for x in self.vocab.special_pattern.split(text) if x)

    def encode(self, data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Texts as bytes and offsets from 0 → all ids (uint32), and the n + 1 places where each text's begin."""
        if not len(data):
            return np.zeros(0, np.uint32), np.zeros(len(off), np.int64)
        solid = solid_bytes(data)
        at = np.flatnonzero(data == 32)
        edge = np.zeros(len(data) + 1, bool)  # where a text begins or ends
        edge[off] = True
        before = solid[np.maximum(at - 1, 0)] & ~edge[at]
        after = solid[np.minimum(at + 1, len(data) - 1)] & ~edge[at + 1]
        edge[at[before | after]] = True
        cuts = np.flatnonzero(edge)
        start, end = cuts[:-1], cuts[1:]
        h = span_hashes(data, start, end)
        order = np.argsort(h)
        fresh = np.ones(len(h), bool)
        fresh[1:] = h[order[1:]] != h[order[:-1]]
        group = np.empty(len(h), np.int64)
        group[order] = np.cumsum(fresh) - 1
        first = order[fresh]
        if not self._same(data, start, end, first[group]):
            raise ValueError("two pieces have one hash")  # of 2**64; never seen
        raw, memory = data.tobytes(), self.pieces
        keys = [raw[s:e] for s, e in zip(start[first].tolist(), end[first].tolist(), strict=True)]
        values = list(map(memory.new.get, keys))
        missing = [i for i, v in enumerate(values) if v is None]
        known = self._in_bulk([keys[i] for i in missing]) if self.bulk else {}
        for i in missing:
            key = keys[i]
            v = memory.get(key)
            if v is None and (v := known.get(key)) is not None:
                memory.put(key, v)
            elif v is None:
                v = self.piece(key.decode())
                if len(key) <= LONGEST:
                    memory.put(key, v)
            values[i] = v
        flat = np.frombuffer(b"".join(values), "<u4")
        size = np.fromiter(map(len, values), np.int64, len(values)) >> 2
        base = (np.cumsum(size) - size)[group]
        size = size[group]
        stop = np.concatenate(([0], np.cumsum(size)))
        take = np.repeat(base - stop[:-1], size)
        take += np.arange(stop[-1])
        return flat[take], stop[np.searchsorted(start, off)]

    def _in_bulk(self, keys: list[bytes]) -> dict[bytes, bytes]:
        """Ids of the pieces unknown to memory that are a space and more: they stand side by side in one text, whose
        pre-tokens they cut as safely as in their own."""
        old, special = self.pieces.old, [s.encode() for s in self.vocab.special]
        keys = [k for k in keys if len(k) > 1 and k[0] == 32 and (65 <= k[1] <= 90 or 97 <= k[1] <= 122 or 195 <= k[1] <= 223) and k not in old and not (b"<" in k and any(s in k for s in special))]
        if not keys:
            return {}
        ids = np.array(self.bulk(b"".join(keys).decode()), "<u4")
        ends = np.cumsum(self.vocab.sizes[ids])
        cut = (np.searchsorted(ends, np.cumsum(np.fromiter(map(len, keys), np.int64, len(keys)))) + 1).tolist()
        raw = ids.tobytes()
        return {k: raw[4 * a : 4 * b] for k, a, b in zip(keys, [0, *cut[:-1]], cut, strict=True)}

    @staticmethod
    def _same(data: np.ndarray, start: np.ndarray, end: np.ndarray, other: np.ndarray) -> bool:
        size = end - start
        if not np.array_equal(size, (end - start)[other]):
            return False
        for lo in range(0, len(start), 1 << 17):
            s, e, part = start[lo : lo + (1 << 17)], end[lo : lo + (1 << 17)], slice(lo, lo + (1 << 17))
            shift = np.repeat(start[other[part]] - s, size[part])
            shift += np.arange(s[0], e[-1])
            if not np.array_equal(data[shift], data[s[0] : e[-1]]):
                return False
        return True

    def text_ids(self, text: str) -> np.ndarray:
        raw = np.frombuffer(text.encode(), np.uint8)
        return self.encode(raw, np.array([0, len(raw)]))[0]


@lru_cache(2)
def library_encoder(path: str) -> TextEncoder:
    """By the tokenizers library: each unknown word goes through the model of Tokenizer.from_file(path)."""
    from tokenizers import Tokenizer

    vocab, letters = vocabulary(path), byte_letters()
    kept = Tokenizer.from_file(path)
    tokenize = kept.model.tokenize
    trans = str.maketrans({chr(b): c for b, c in enumerate(letters)})

    def word_ids(word: str) -> list[int]:
        return [t.id for t in tokenize(word.encode().decode("latin-1").translate(trans))]

    return TextEncoder(vocab, word_ids)


@lru_cache(2)
def fast_encoder(path: str) -> TextEncoder:
    """As library_encoder, ids alike, with unknown words encoded side by side by tiktoken from the file's own vocabulary:
    four to ten times as fast. Needs ids in the order of merges; another file gets library_encoder."""
    from livemono import _tokenizer_assets
    import tiktoken

    vocab = Vocabulary(path)  # its own, as it keeps little of it
    made = [vocab.rank[vocab.halves[i]][0] for i in sorted(vocab.halves)]
    if made != sorted(made):
        return library_encoder(path)
    enc = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=vocab.id_of, special_tokens={})
    vocab.slim()
    give_back()
    return TextEncoder(vocab, enc.encode_ordinary, bulk=enc.encode_ordinary)
