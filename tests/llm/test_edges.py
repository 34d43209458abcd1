"""Nulls, empty and very long texts, ties, repeated rows, empty tables, extra columns of clashing names."""

import pytest
from pyspark.sql import functions as F

from livemono.llm import bpe, chat, linededup, media, neardup, packing, quality, rans, substrings, toxicity
from livemono.llm.common import fresh_dir

LONG = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen " * 4000
ROWS = [
    (1, "a b c d e f g h i j k l m n o p", "en", "h"),
    (2, None, None, None),
    (3, "", "en", "h"),
    (4, " \n\t ", "en", None),
    (5, "a b c d e f g h i j k l m n o p", "en", "h"),
    (5, "a b c d e f g h i j k l m n o p", "en", "h"),
    (None, "a b c d e f g h i j k l m n o p", "en", "h"),
    (None, None, None, None),
    (-1, "minus one is an id like any other", "en", "h"),
    (6, LONG, "en", "h"),
    (7, "é   日本 <|im_end|> <|endoftext|> x" * 3, "en", "h"),
]
CLASH = ["n_words", "digest", "sig", "rep", "component_id", "kept", "rank", "task", "length", "start", "stop", "_cut", "_id", "k0", "score", "predicted", "media", "id", "bucket", "n_lines", "_bad", "_kept", "_text", "a", "b", "n", "h", "c", "piece", "host"]


def docs(spark, rows=ROWS):
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    for c in CLASH:
        df = df.withColumn(c, F.lit(None).cast("string") if c < "k" else F.lit("x"))
    return df


OPERATORS = {
    "near": lambda s, d: neardup.near_duplicates(d),
    "substring": lambda s, d: substrings.drop_repeats(d),
    "substring_digest": lambda s, d: substrings.drop_repeats(d, digest=True),
    "quality": lambda s, d: quality.repetition_coverage(d),
    "bpe": lambda s, d: bpe.encode_column(d),
    "pack": lambda s, d: packing.pack(d, with_ids=True),
    "lines": lambda s, d: linededup.drop_boilerplate_lines(d),
    "score": lambda s, d: toxicity.score(d, toxicity.fit(d, s.createDataFrame([(1, 1), (3, 0), (None, 1), (5, None)], "doc_id long, toxic int"))),
}
ROWS_OUT = {"pack": None}


@pytest.mark.parametrize("name", OPERATORS)
def test_odd_rows(spark, name):
    out = OPERATORS[name](spark, docs(spark)).collect()
    if name != "pack":
        assert len(out) == len(ROWS)
    else:
        assert {r["doc_id"] for r in out} == {r[0] for r in ROWS}
        assert all(r["length"] == len(r["ids"]) for r in out)


@pytest.mark.parametrize("name", OPERATORS)
def test_empty_table(spark, name):
    assert OPERATORS[name](spark, docs(spark, [])).collect() == []


@pytest.mark.parametrize("rows", [ROWS, []])
def test_files(spark, rows):
    d = docs(spark, rows)
    folder = fresh_dir(spark, "t")
    media.write_archives(media.encode_media(d), folder)
    back = media.media_features(media.read_archives(spark, folder, 1000)).collect()
    told = lambda ids: sorted(ids, key=str)
    assert told((r["doc_id"], r["n_bytes"]) for r in back) == told((i, len((t or "").encode())) for i, t, *_ in rows)
    got = rans.read_ids(rans.write_ids(d, fresh_dir(spark, "t"))).collect()
    assert told(r["doc_id"] for r in got) == told(i for i, *_ in rows)
    placed = sorted(got, key=lambda r: r["start"])
    assert [r["start"] for r in placed] == [sum(r["n_tokens"] for r in placed[:i]) for i in range(len(placed))]
    assert all(r["ids"][-1] == rans.END_ID and len(r["ids"]) == r["n_tokens"] for r in got)


def test_pipeline_on_odd_rows(spark, tmp_path):
    import corpus_pipeline

    d = docs(spark).select("doc_id", "text", "lang", "source").withColumn("n_chars", F.length("text").cast("long"))
    for rows, name in ((d, "some"), (d.limit(0), "none")):
        folder = str(tmp_path / name)
        rows.write.parquet(f"{folder}/documents.parquet")
        spark.createDataFrame([(1, 0, 0), (6, 0, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
        out = corpus_pipeline.run(spark, folder).collect()
        assert bool(out) == (name == "some")


def test_chat_is_reversible(spark):
    rows = [(1, 0, "user\nx<n<\\n~", "a<|im_end|>b<\\|c"), (1, 1, "assistant", "<|<|"), (2, None, None, None), (2, 0, "assistant", ""), (None, 0, "x<|im_start|>", "y"), (1, 1, "assistant", "<|<|")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    back = {r["conv_id"]: r for r in chat.read_chat(chat.format_chat(df)).collect()}
    assert [(t["role"], t["text"]) for t in back[1]["turns"]] == [("user\nx<n<\\n~", "a<|im_end|>b<\\|c"), ("assistant", "<|<|"), ("assistant", "<|<|")]
    assert back[1]["loss_text"] == "<|<|<|<|"
    assert [(t["role"], t["text"]) for t in back[2]["turns"]] == [("", ""), ("assistant", "")]
    assert chat.read_chat(chat.format_chat(df.limit(0))).collect() == []
