"""Rows without doc_id, and rows of one doc_id with different texts."""

import corpus_pipeline
from livemono.llm import neardup, substrings

PASSAGE = " ".join(f"p{i}" for i in range(40))
LONG = " ".join(f"l{i}" for i in range(300))
CLEAN = [(i, " ".join(f"c{i}x{k}" for k in range(20))) for i in range(100, 120)]
SCHEMA = "doc_id long, text string"


def test_near_duplicates_of_null_ids(spark):
    rows = [(1, PASSAGE), (None, PASSAGE), (None, LONG), (None, LONG + " end"), (None, "a text that nobody else has at all")]
    df = spark.createDataFrame(rows, SCHEMA)
    out = [(r["doc_id"], r["n_shingles"], r["component_id"], r["kept"]) for r in neardup.near_duplicates(df).collect()]
    assert [x[0] for x in out].count(None) == 4
    assert (None, 36, 1, False) in out
    alike = [x for x in out if x[1] in (296, 297)]
    assert len({x[2] for x in alike}) == 1 and sorted(x[3] for x in alike) == [False, True]
    assert [x[3] for x in out if x[1] == 4] == [True]
    left = [r["doc_id"] for r in corpus_pipeline.drop_near_duplicates(spark, df, "").collect()]
    assert sorted(left, key=str) == [1, None, None]


def test_repeats_of_rows_without_own_id(spark):
    for name in (None, 7):
        rows = [(1, PASSAGE), (name, LONG + " " + PASSAGE), (name, "a short text of its own"), *([(i, t) for i, t in CLEAN] if name is None else [])]
        for order in (rows, rows[::-1]):
            df = spark.createDataFrame(order, SCHEMA).coalesce(1)
            got = {(r["doc_id"], r["text"]): r["n_removed"] for r in substrings.drop_repeats(df).collect()}
            want = {(1, PASSAGE): 0, (name, LONG): 40, (name, "a short text of its own"): 0}
            assert got == want | ({x: 0 for x in CLEAN} if name is None else {})


def test_null_ids_lose_what_another_has(spark):
    rows = [(None, PASSAGE), (None, LONG + " " + PASSAGE)]
    removed = sorted(r["n_removed"] for r in substrings.drop_repeats(spark.createDataFrame(rows, SCHEMA)).collect())
    assert removed == [0, 40]
