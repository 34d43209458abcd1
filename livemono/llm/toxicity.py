"""Toxicity by a character n-gram linear classifier scaled by naive Bayes log-count ratios.

Features are the runs of 3 to 6 characters of the lower-cased text with white space folded,
hashed to 2**BITS places. A place's log-count ratio r compares the share of toxic and of clean
training texts that hold it; the FEATURES places whose shares differ most (by z value) are kept.
A text's value at a place is r log(1 + its occurrences per 2000 characters), and a logistic
regression with ridge penalty learns the weights.

Labels come from at most SAMPLE labelled rows, those with the least hash of doc_id (a documented
bound: fitting costs the same at any size of the corpus); every document is scored whole.
Counts by place come from the sample's tasks as dense blocks; only the chosen places and the
sample's values there reach the driver.

Defined results: null or empty text scores as a text without features; with one class or none in
the training labels every score is the smoothed share of toxic rows; repeated rows score alike; rows
without doc_id are scored, never learned from, and not held out;
other columns are never read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livemono.llm.common import lean, stored, table, text_of

BITS, SIZES = 21, (3, 4, 5, 6)
SAMPLE, FEATURES, LEAST_TEXTS = 12_000, 4096, 4
PER, FLOOR = 2000, 200
BLOCKS, STEPS, RIDGE = 64, 150, 1e-4
CHUNK = 1 << 18


def gram_places(text: str) -> tuple[Iterator[np.ndarray], int]:
    """Hashed places of all n-grams, in chunks of a long text, and the folded text's length."""
    c = np.frombuffer(f" {' '.join(text.lower().split())} ".encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)

    def chunks() -> Iterator[np.ndarray]:
        for lo in range(0, len(c), CHUNK):
            part = c[lo : lo + CHUNK + SIZES[-1] - 1]
            h = part.copy()
            for n in range(2, SIZES[-1] + 1):
                if len(h) < 2 or len(part) < n:
                    break
                h = h[:-1] * np.uint64(0x9E3779B97F4A7C15) + part[n - 1 :]
                if n >= SIZES[0]:
                    g = (h[:CHUNK] + np.uint64(n)) * np.uint64(0xD6E8FEB86659FD93)
                    g ^= g >> np.uint64(32)
                    g *= np.uint64(0xBF58476D1CE4E5B9)
                    yield (g >> np.uint64(64 - BITS)).astype(np.int64)

    return chunks(), len(c)


@dataclass(frozen=True)
class Model:
    places: np.ndarray
    weights: np.ndarray  # log-count ratio times the learnt weight
    bias: float

    def finder(self) -> np.ndarray:
        at = np.full(1 << BITS, -1, np.int16)
        at[self.places] = np.arange(len(self.places))
        return at


def values(text: str, finder: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Chosen places in a text (by number) and log(1 + density) at each."""
    chunks, n = gram_places(text)
    found = [x[x >= 0] for x in (finder[g] for g in chunks)]
    at, count = np.unique(np.concatenate(found), return_counts=True) if found else (np.zeros(0, np.int16), np.zeros(0))
    return at, np.log1p(count * (PER / max(FLOOR, n)))


def place_counts(train: DataFrame) -> DataFrame:
    """block, pos, neg: per task and block of places, how many toxic and clean texts hold each place."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros((2, 1 << BITS), np.int32)
        for batch in batches:
            for text, toxic in zip(batch.column("text"), batch.column("toxic").to_pylist(), strict=True):
                for g in [np.unique(np.concatenate([*gram_places(text.as_py())[0], np.zeros(0, np.int64)]))]:
                    counts[toxic, g] += 1
        step = (1 << BITS) // BLOCKS
        part = [[zlib.compress(counts[k, b * step : (b + 1) * step].tobytes(), 1) for b in range(BLOCKS)] for k in (1, 0)]
        yield pa.RecordBatch.from_pydict({"block": pa.array(range(BLOCKS), pa.int64()), "pos": pa.array(part[0], pa.binary()), "neg": pa.array(part[1], pa.binary())})

    return train.mapInArrow(lean(run), "block long, pos binary, neg binary")


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, features: int = FEATURES) -> Model:
    """labels: doc_id, toxic. Rows whose crc32(doc_id as text) mod 5 is 0 are never learnt from."""
    known = labels.filter("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    chosen = known.filter(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 != 0).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    rows = docs.select(F.col("doc_id"), text_of(docs).alias("text")).join(F.broadcast(chosen), "doc_id").select((F.col("toxic") > 0).cast("int").alias("toxic"), "text")
    train = stored(rows.repartition(8), "toxicity-sample")
    held = {r["toxic"]: r["n"] for r in train.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    n_pos, n_neg = held.get(1, 0), held.get(0, 0)
    if not n_pos or not n_neg:
        return Model(np.zeros(0, np.int64), np.zeros(0), float(np.log((n_pos + 1) / (n_neg + 1))))
    step = (1 << BITS) // BLOCKS

    def strongest(pdf: pd.DataFrame) -> pd.DataFrame:
        pos, neg = (sum(np.frombuffer(zlib.decompress(b), np.int32).astype(np.int64) for b in pdf[k]) for k in ("pos", "neg"))
        texts = pos + neg
        share = texts / (n_pos + n_neg)
        z = np.abs(pos / n_pos - neg / n_neg) / np.sqrt(np.maximum(share * (1 - share), 1e-9) * (1 / n_pos + 1 / n_neg))
        z[texts < LEAST_TEXTS] = 0
        top = np.argsort(-z, kind="stable")[:features]
        top = top[z[top] > 0]
        r = np.log((pos[top] + 1) / (n_pos + 2)) - np.log((neg[top] + 1) / (n_neg + 2))
        return pd.DataFrame({"place": top + int(pdf["block"].iloc[0]) * step, "z": z[top], "r": r})

    best = place_counts(train).groupBy("block").applyInPandas(strongest, "place long, z double, r double").orderBy(F.desc("z"), "place").limit(features).collect()
    places, ratio = np.array([b["place"] for b in best], np.int64), np.array([b["r"] for b in best])
    finder = Model(places, ratio, 0.0).finder()

    def sparse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at, v = zip(*[values(t.as_py(), finder, len(places)) for t in batch.column("text")], strict=True) if len(batch) else ((), ())
            yield pa.RecordBatch.from_pydict({"toxic": batch.column("toxic"), "at": pa.array([x.astype("<i2").tobytes() for x in at], pa.binary()), "v": pa.array([x.astype("<f4").tobytes() for x in v], pa.binary())})

    got = train.mapInArrow(lean(sparse), "toxic int, at binary, v binary").collect()  # at most `sample` rows, at most `features` values each
    got.sort(key=lambda g: (bytes(g["at"]), bytes(g["v"]), g["toxic"]))  # the order of rows must not matter
    y = np.array([g["toxic"] for g in got], float)
    at = [np.frombuffer(g["at"], "<i2").astype(np.int64) for g in got]
    row, col = np.repeat(np.arange(len(y)), [len(a) for a in at]), np.concatenate(at)
    val = np.concatenate([np.frombuffer(g["v"], "<f4") for g in got]).astype(float) * ratio[col]
    return Model(places, *_logistic(row, col, val, y, ratio))


def _logistic(row: np.ndarray, col: np.ndarray, val: np.ndarray, y: np.ndarray, ratio: np.ndarray) -> tuple[np.ndarray, float]:
    """Weights (times the ratios) and bias, by gradient steps scaled per coordinate."""
    k, n = len(ratio), len(y)
    x = np.zeros(k + 1)
    x[-1] = np.log((y.sum() + 1) / (n - y.sum() + 1))
    first, second = np.zeros(k + 1), np.zeros(k + 1)
    for t in range(1, STEPS + 1):
        p = 1 / (1 + np.exp(-(np.bincount(row, val * x[col], n) + x[-1])))
        e = (p - y) / n
        g = np.append(np.bincount(col, val * e[row], k) + RIDGE * x[:-1], e.sum())
        first, second = 0.9 * first + 0.1 * g, 0.99 * second + 0.01 * g * g
        x -= (0.05 if t < 100 else 0.015) * (first / (1 - 0.9**t)) / (np.sqrt(second / (1 - 0.99**t)) + 1e-8)
    return ratio * x[:-1], float(x[-1])


def score(docs: DataFrame, model: Model, keep: list[str] | None = None, names: tuple[str, str] = ("score", "predicted")) -> DataFrame:
    """The columns kept (doc_id), score and predicted of every row of docs; columns of those names give way."""
    keep = [c for c in keep or ["doc_id"] if c not in names]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        finder = model.finder()
        for batch in batches:
            out = np.empty(len(batch))
            for i, text in enumerate(batch.column("__lm_text")):
                at, v = values(text.as_py(), finder, len(model.places))
                out[i] = model.bias + float(v @ model.weights[at])
            p = 1 / (1 + np.exp(-np.clip(out, -700, 700)))
            yield pa.RecordBatch.from_pydict({**{c: batch.column(c) for c in keep}, names[0]: pa.array(p), names[1]: pa.array((p >= 0.5).astype(np.int32))})

    kinds = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)
    return docs.select(*keep, text_of(docs).alias("__lm_text")).mapInArrow(lean(run), kinds + f", {names[0]} double, {names[1]} int")


def op7_nb_char_ngrams(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity of every document."""
    docs = table(spark, sf_dir, "documents").withColumn("doc_id", F.col("doc_id").cast("long"))
    out = score(docs, fit(docs, table(spark, sf_dir, "labels")))
    return out.select("doc_id", (F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % 5 == 0).alias("held_out"), "score", "predicted")
