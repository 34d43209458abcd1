"""Every operator that SQL cannot express, against a plain version, an exact round trip or held-out accuracy."""

import hashlib
import re
import string
import zlib
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
from tokenizers import Tokenizer

from livemono.llm import bpe, components, media, neardup, packing, quality, rans, substrings, toxicity
from livemono.llm.tokens import fast_encoder, library_encoder, tokenizer_path

DATA = "/root/testdata/sf0.001"
WORD = re.compile("[^\x20\x09-\x0d]+")


@pytest.fixture(scope="module")
def texts():
    return dict(duckdb.sql(f"SELECT doc_id, coalesce(text, '') FROM '{DATA}/documents.parquet'").fetchall())


@pytest.fixture(scope="module")
def tokenizer():
    return Tokenizer.from_file(tokenizer_path())


def shingles(text):
    w = WORD.findall(text.translate(str.maketrans(string.ascii_uppercase, string.ascii_lowercase)))
    return {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()


def union_find(n):
    root = {i: i for i in n}

    def find(x):
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    return root, find


def near_classes(texts):
    sets = {i: shingles(t) for i, t in texts.items()}
    root, find = union_find(sets)
    held = defaultdict(list)
    for i, s in sets.items():
        for x in s:
            held[x].append(i)
    pairs = {(a, b) for l in held.values() for a in l[:200] for b in l if a < b} | {(l[0], b) for l in held.values() for b in l[1:]}
    for a, b in pairs:
        both = len(sets[a] & sets[b])
        if 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    return sets, {i: find(i) for i in sets}


def test_near_duplicates(spark, texts):
    sets, want = near_classes(texts)
    for r in neardup.op1_lsh_forest(spark, DATA).collect():
        assert (r["n_shingles"], r["component_id"], r["kept"]) == (len(sets[r["doc_id"]]), want[r["doc_id"]], want[r["doc_id"]] == r["doc_id"])


def test_near_duplicates_of_families(spark):
    """Chains of small edits, a large family of near copies, and copies."""
    rng = np.random.default_rng(4)
    base = [" ".join(f"w{x}" for x in rng.integers(0, 5000, 120)) for _ in range(30)]
    rows = {}
    for i, b in enumerate(base):
        w = b.split()
        for _ in range(60 if i == 0 else 5):
            w = w.copy()
            w[rng.integers(0, 120)] = f"x{rng.integers(0, 10**6)}"
            rows[len(rows)] = " ".join(w if rng.random() < 0.8 else b.split())
    _, want = near_classes(rows)
    df = spark.createDataFrame(list(rows.items()), "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in neardup.near_duplicates(df).collect()}
    assert got == want


def test_crowded_regions(spark, monkeypatch):
    """Regions over the limit go deeper, and at the last depth are dealt in salted parts."""
    rows = [(i, "a b c d e f g h i j k l m n o p q r s t u v w x y z " * 3 + f"t{i}") for i in range(40)]
    monkeypatch.setattr(neardup, "REGION", 8)
    got = neardup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r["component_id"] for r in got} == {0}


def test_members_apart_give_all_their_candidates(spark, monkeypatch):
    """A crowd whose pairs lie around the threshold: with one nearest candidate first, the passes find every class."""
    rng = np.random.default_rng(5)
    base = [f"w{k}" for k in range(240)]
    texts = {}
    for i in range(120):
        w = list(base)
        for k in rng.choice(240, int(rng.integers(3, 9)), replace=False):
            w[k] = f"x{i}_{k}"
        texts[i] = " ".join(w)
    for name, value in (("SMALL", 4), ("NEAR", 1), ("WIDER", (2, 4, None))):
        monkeypatch.setattr(neardup, name, value)
    got = neardup.near_duplicates(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()
    assert {r["doc_id"]: r["component_id"] for r in got} == near_classes(texts)[1]


def test_salted_parts_meet_again(spark, monkeypatch):
    """Regions that stay crowded at the last depth are dealt to parts over several levels."""
    monkeypatch.setattr(neardup, "REGION", 8)
    monkeypatch.setattr(neardup, "PART", 4)
    words = [f"w{k}" for k in range(4000)]
    rows = [(i, " ".join([*words, f"end{i}"])) for i in range(60)]
    got = neardup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r["component_id"] for r in got} == {0}


def test_components_meet(spark, monkeypatch):
    monkeypatch.setattr(components, "LOCAL", 50)
    rng = np.random.default_rng(0)
    links = [(int(a), int(b)) for a, b in rng.integers(0, 300, (260, 2)) if a != b]
    root, find = union_find(range(300))
    for a, b in links:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    got = {r["id"]: r["component"] for r in components.components(spark.createDataFrame(links, "a long, b long").repartition(6)).collect()}
    assert got == {i: find(i) for l in links for i in l}


@pytest.mark.parametrize("fold", [None, 40])
def test_substrings(spark, texts, fold, monkeypatch):
    if fold:
        monkeypatch.setattr(substrings, "FOLD", fold)
    words = {i: WORD.findall(t) for i, t in texts.items()}
    first = {}
    for i in sorted(words):
        for k in range(len(words[i]) - 12):
            first.setdefault(tuple(words[i][k : k + 13]), i)
    for r in substrings.op2_super_kmers(spark, DATA).collect():
        w = words[r["doc_id"]]
        cut = [False] * len(w)
        for k in range(len(w) - 12):
            if first[tuple(w[k : k + 13])] < r["doc_id"]:
                cut[k : k + 13] = [True] * 13
        kept = [x for x, c in zip(w, cut, strict=True) if not c]
        assert (r["n_words"], r["n_removed"], r["kept_sha256"]) == (len(w), len(w) - len(kept), hashlib.sha256(" ".join(kept).encode()).hexdigest())


def test_fold_keeps_the_least():
    """Blocks in any order give the same losers as one sort."""
    rng = np.random.default_rng(1)
    h, doc, pos = rng.integers(0, 40, 500).astype(np.uint64), rng.integers(0, 9, 500), np.arange(500)
    least = {x: doc[h == x].min() for x in set(h.tolist())}
    kept, lost = [], []
    for lo in range(0, 500, 70):
        part = tuple(a[lo : lo + 70] for a in (h, h, doc, pos))
        k, gone = substrings.fold([*kept, part])
        kept = [k]
        lost += gone[1].tolist()
    assert sorted(lost) == [i for i in range(500) if doc[i] > least[int(h[i])]]


def test_media_round_trip(spark, texts):
    for r in media.op3_archive_media(spark, DATA).collect():
        raw = texts[r["doc_id"]].encode()
        p = media.padded(raw)
        assert len(p) % 576 == 0 and len(p) > 0
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-32:]))
        assert r["media_sha256"] == hashlib.sha256(media.to_png(p)).hexdigest()


def test_member_is_tried_again(monkeypatch):
    data, calls = b"payload", []

    def flaky(uri, at, size):
        calls.append(at)
        if len(calls) < 3:
            raise OSError("gone")
        return data

    monkeypatch.setattr(media, "read_range", flaky)
    assert media.member("x", 7, 7, zlib.crc32(data)) == data and calls == [7, 7, 7]
    with pytest.raises(ValueError):
        media.member("x", 7, 7, 1)


def test_quality(spark, texts):
    symbols = set("#*$%&|<>")
    for r in quality.op4_repetition_coverage(spark, DATA).collect():
        t = texts[r["doc_id"]]
        w = WORD.findall(t)
        seen, dup = set(), 0
        for line in t.split("\n"):
            if WORD.search(line):
                dup += line in seen
                seen.add(line)
        runs = Counter(tuple(w[k : k + 8]) for k in range(len(w) - 7))
        inside = [False] * len(w)
        for k in range(len(w) - 7):
            if runs[tuple(w[k : k + 8])] > 1:
                inside[k : k + 8] = [True] * 8
        failed = len(w) < 20 or 100 * sum(inside) > 30 * len(w)
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) == (len(w), sum(map(len, w)), sum(c in symbols for c in t), dup, sum(inside), failed)
        assert not (failed and r["kept"])


ODD = ["", "  ", " ", "a", "a  b", "a   b", "\n\n a", "a \n b", " \n", " a ", "a\n\n  \n b", "foo<|endoftext|>bar baz<|endoftext|>", "<|endoftext|> <|endoftext|>  x", "it's we'll I'M 's", "日本語 テスト　全角", "  x   y", "a  b", "naïve 😀😀 👩‍👩‍👧", "a" * 500, "\x00\x01\x1c \x1c x", "\x85 y \x85", "a\tb \t c"]


def test_encoders_equal_the_library(tokenizer, texts):
    rng = np.random.default_rng(3)
    letters = list(" \n\t ab'sé9.,<|>日")
    odd = ODD + ["".join(rng.choice(letters, rng.integers(0, 60))) for _ in range(800)] + list(texts.values())[:60]
    path = tokenizer_path()
    for make in (library_encoder, fast_encoder, bpe.backtracking_encoder):
        e = make(path)
        for t in odd:
            assert e.text_ids(t).tolist() == tokenizer.encode(t, add_special_tokens=False).ids, (make, t)


def test_every_token_backtracks(tokenizer):
    """Each vocabulary entry, doubled, merges as the library merges it."""
    back = bpe.backtracking_encoder(tokenizer_path())
    for b in list(back.vocab.id_of)[::37]:
        word = (b + b).decode("utf-8", "ignore")
        assert back.text_ids(word).tolist() == tokenizer.encode(word, add_special_tokens=False).ids


def test_bpe_query(spark, texts, tokenizer):
    for r in bpe.op8_backtracking_bpe(spark, DATA).collect():
        ids = tokenizer.encode(texts[r["doc_id"]], add_special_tokens=False).ids
        assert (r["n_tokens"], r["ids_sha256"]) == (len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest())
        assert r["decoded_sha256"] == hashlib.sha256(tokenizer.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_token_files(spark, texts, tokenizer):
    got, at = {r["doc_id"]: r for r in rans.op6_rans_token_files(spark, DATA).collect()}, 0
    for i in sorted(texts):
        ids = np.array([*tokenizer.encode(texts[i], add_special_tokens=False).ids, 2], "<u4")
        assert (got[i]["start"], got[i]["n_tokens"], got[i]["ids_crc32"]) == (at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)


@pytest.mark.parametrize("n", [1, 5, 4096, 4097, 30_000])
@pytest.mark.parametrize("skew", [1.05, 3.0])
def test_rans_round_trip(n, skew):
    ids = (np.random.default_rng(n).zipf(skew, n) % 50_000).astype(np.uint32)
    raw = rans.encode_segment(np.array([9]), np.array([n]), ids)
    doc, size, out = rans.decode_segment(raw)
    assert doc.tolist() == [9] and size.tolist() == [n] and np.array_equal(out, ids)
    spoilt = raw[:-3] + bytes([raw[-3] ^ 1]) + raw[-2:]
    if n > 5:
        with pytest.raises((ValueError, IndexError)):
            rans.decode_segment(spoilt)


@pytest.mark.parametrize("n", [0, 1, 50, 3000])
def test_plan_places_every_length(n):
    rng = np.random.default_rng(n)
    lengths = np.minimum(1024, rng.lognormal(6, 1, n).astype(int) + 1)
    hist = Counter(lengths.tolist())
    made, used = packing.plan(hist, 1024), Counter()
    for p, c in made:
        assert sum(p) <= 1024 and c > 0
        for x in p:
            used[x] += c
    assert used == hist
    assert sum(c for _, c in made) <= -(-int(lengths.sum()) // 1024) * 1.02 + 1


def test_packing(spark, texts, tokenizer):
    rows = packing.op9_pattern_packing(spark, DATA).collect()
    by_seq, by_doc = defaultdict(list), defaultdict(list)
    for r in rows:
        by_seq[r["sequence_id"]].append((r["offset"], r["length"]))
        by_doc[r["doc_id"]].append(r)
    for spans in by_seq.values():
        at = 0
        for o, n in sorted(spans):
            assert o == at
            at += n
        assert at <= 1024
    assert len(by_seq) <= 1.02 * sum(r["length"] for r in rows) / 1024 + 1
    for i, t in texts.items():
        ids, at = np.array([*tokenizer.encode(t, add_special_tokens=False).ids, 2], "<u4"), 0
        for r in sorted(by_doc[i], key=lambda r: r["piece"]):
            assert r["start"] == at and (r["piece"] == 0 or r["length"] == 1024)
            assert r["ids_crc32"] == zlib.crc32(ids[at : at + r["length"]].tobytes())
            at += r["length"]
        assert at == len(ids)


def test_toxicity_held_out(spark):
    data = "/root/testdata/sf0.01"
    marks = dict(duckdb.sql(f"SELECT doc_id, toxic FROM '{data}/labels.parquet'").fetchall())
    rows = [r for r in toxicity.op7_nb_char_ngrams(spark, data).collect() if r["doc_id"] in marks]
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in rows)
    held = [(r["score"], marks[r["doc_id"]]) for r in rows if r["held_out"]]
    pos, neg = [s for s, y in held if y], [s for s, y in held if not y]
    auc = sum((p > n) + 0.5 * (p == n) for p in pos for n in neg) / (len(pos) * len(neg))
    assert auc > 0.8 and all(0 <= s <= 1 for s, _ in held)
