"""Quality rules by repetition coverage.

Per text, 64-bit hashes of every run of n words (n = 2 ... 10) are taken in numpy; runs found
twice or more cover words, and the characters of covered words over all word characters is the
n-gram's coverage. For the short lengths (2 to 4) the share of the single most frequent n-gram
counts; for the long ones every repeat after the first. Duplicate lines count likewise.

Defined results: null or empty text has zeros everywhere and fails the base rule (fewer than 20
words). Of several n-grams that are the most frequent, the first in the text counts. A null doc_id stays
null. Repeated rows give repeated results; other columns are ignored. One text is held whole;
memory is in proportion to the longest text and 2 MB slices of the others.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livemono.llm.common import table, text_of
from livemono.llm.textkit import Words, span_hashes, text_slices, window_hashes

SYMBOLS = np.zeros(256, bool)
SYMBOLS[list(b"#*$%&|<>")] = True


@dataclass(frozen=True)
class RepetitionRules:
    """Largest shares of characters that may lie in repeats. The thresholds of the published
    repetition filters for web text."""

    top: dict[int, float] = field(default_factory=lambda: {2: 0.20, 3: 0.18, 4: 0.16})
    coverage: dict[int, float] = field(default_factory=lambda: {5: 0.15, 6: 0.14, 7: 0.13, 8: 0.12, 9: 0.11, 10: 0.10})
    lines: float = 0.30
    line_chars: float = 0.20


SCHEMA = (
    "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, "
    "dup_line_share double, dup_line_chars double, top_share double, coverage double, worst_rule string, repetitive boolean"
)


def repeated(h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each hash: is it found twice or more; is it a repeat after the first."""
    order = np.argsort(h, kind="stable")
    s = h[order]
    same = s[1:] == s[:-1]
    twice, later = np.zeros(len(h), bool), np.zeros(len(h), bool)
    later[order[1:]] = same
    twice[order[1:]] = same
    twice[order[:-1]] |= same
    return twice, later


def cover(flags: np.ndarray, n: int, words: int) -> np.ndarray:
    """Words inside flagged windows of n."""
    edge = np.zeros(words + 1, np.int64)
    at = np.flatnonzero(flags)
    edge[at] += 1
    np.subtract.at(edge, at + n, 1)
    return np.cumsum(edge[:-1]) > 0


def measure(data: np.ndarray, off: np.ndarray, rules: RepetitionRules) -> dict[str, list]:
    w = Words(data, off)
    hashes = w.hashes()
    lead = np.concatenate(([0], np.cumsum((data & 0xC0) != 0x80)))  # code points before each byte
    chars = lead[w.end] - lead[w.start]
    symbols = np.concatenate(([0], np.cumsum(SYMBOLS[data])))
    breaks = np.flatnonzero(data == 10)
    out: dict[str, list] = {k.split()[0]: [] for k in SCHEMA.split(", ")[1:]}
    for i in range(len(off) - 1):
        lo, hi = w.first[i], w.first[i + 1]
        h, c, n = hashes[lo:hi], chars[lo:hi], int(hi - lo)
        total = int(c.sum())
        cut = breaks[np.searchsorted(breaks, off[i]) : np.searchsorted(breaks, off[i + 1])]
        starts, ends = np.concatenate(([off[i]], cut + 1)), np.concatenate((cut, [off[i + 1]]))
        inside = np.searchsorted(w.start[lo:hi], starts) != np.searchsorted(w.start[lo:hi], ends)
        starts, ends = starts[inside], ends[inside]
        dup = repeated(span_hashes(data, starts, ends))[1] if len(starts) > 1 else np.zeros(len(starts), bool)
        line_chars = lead[ends] - lead[starts]
        eight = repeated(window_hashes(h, 8))[0]
        found = {
            "lines": (len(dup) and dup.mean(), rules.lines),
            "line_chars": (line_chars[dup].sum() / line_chars.sum() if len(dup) else 0.0, rules.line_chars),
        }
        top = coverage = 0.0
        for k, most in rules.top.items():
            if n >= 2 * k:
                g = window_hashes(h, k)
                values, counts = np.unique(g, return_counts=True)
                if counts.max() > 1:
                    often = values[counts == counts.max()]  # of several that are as frequent, the one that comes first
                    x = c[cover(g == g[np.isin(g, often).argmax()], k, n)].sum() / max(total, 1)
                    top = max(top, x)
                    found[f"top_{k}"] = (x, most)
        for k, most in rules.coverage.items():
            later = repeated(window_hashes(h, k))[1]
            if later.any():
                x = c[cover(later, k, n)].sum() / max(total, 1)
                coverage = max(coverage, x)
                found[f"dup_{k}"] = (x, most)
        worst, (share, most) = max(found.items(), key=lambda kv: kv[1][0] / kv[1][1])
        row = (
            n, total, int(symbols[off[i + 1]] - symbols[off[i]]), int(dup.sum()), int(cover(eight, 8, n).sum()) if len(eight) else 0,
            float(found["lines"][0]), float(found["line_chars"][0]), float(top), float(coverage), worst if share > most else None, bool(share > most),
        )
        for column, value in zip(out.values(), row, strict=True):
            column.append(value)
    return out


def repetition_coverage(docs: DataFrame, rules: RepetitionRules | None = None) -> DataFrame:
    """One row per row of docs (doc_id, text): counts, shares, the rule exceeded most, and `repetitive`."""
    rules = rules or RepetitionRules()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo, hi, data, off in text_slices(batch, "text"):
                yield pa.RecordBatch.from_pydict({"doc_id": batch.column("doc_id")[lo:hi], **{k: pa.array(v, pa.string() if k == "worst_rule" else None) for k, v in measure(data, off, rules).items()}})

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_of(docs).alias("text")).mapInArrow(run, SCHEMA)


def op4_repetition_coverage(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base counts of every document and the verdict of the repetition rules."""
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    return (
        repetition_coverage(table(spark, sf_dir, "documents"))
        .withColumn("base_failed", failed)
        .withColumn("kept", ~F.col("base_failed") & ~F.col("repetitive"))
        .select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "top_share", "coverage", "worst_rule")
    )
