"""Layouts by fingerprint, and the template, on odd records."""

import pytest
from pyspark.sql import functions as F

from livemono.llm import chat

RECORDS = [
    (1, '{"messages":[{"role":"human","content":"hi"},{"role":"gpt","content":"ho"}]}', "messages", [("user", "hi"), ("assistant", "ho")]),
    (2, '{"instruction":"i","input":"","output":"o"}', "instruction", [("user", "i"), ("assistant", "o")]),
    (3, '{"instruction":"i","input":"n","output":"o","id":7,"source":{"a":[1]}}', "instruction", [("user", "i"), ("user", "n"), ("assistant", "o")]),
    (4, "nonsense", None, [(None, None)]),
    (5, None, None, [(None, None)]),
    (6, '{"conversations":[{"from":"gpt","value":"b","name":"x"}],"system":"s"}', "shared", [("system", "s"), ("assistant", "b")]),
    (7, '{"question":"q","answer":null}', "question", [("user", "q"), ("assistant", "")]),
    (8, '{"prompt":"p","completion":"c","response":"r"}', None, [(None, None)]),
    (9, '{"messages":[{"role":"user","content":[{"type":"text","text":"a"},{"type":"text","text":"b"}]}]}', "parts", [("user", "ab")]),
    (10, '{"prompt":"[{\\"a\\":1}]","completion":"{\\"messages\\":[]}"}', "prompt", [("user", '[{"a":1}]'), ("assistant", '{"messages":[]}')]),
    (11, "[1, 2]", None, [(None, None)]),
    (12, '{"turns":[{"turn":1,"role":"gpt","text":"y"},{"turn":0,"role":"user","text":"x"}]}', "rows", [("user", "x"), ("gpt", "y")]),
    (13, '{"prompt":"p","chosen":"c","rejected":"r"}', "chosen", [("user", "p"), ("assistant", "c")]),
    (None, '{"prompt":"p","completion":"c"}', "prompt", [("user", "p"), ("assistant", "c")]),
]


def canonical(df):
    out = {}
    for r in df.collect():
        out.setdefault(r["conv_id"], []).append((r["turn"], r["mapping"], r["role"], r["text"]))
    return {k: sorted(v, key=lambda x: -1 if x[0] is None else x[0]) for k, v in out.items()}


def test_mixed_layouts_in_one_table(spark):
    got = canonical(chat.canonical_turns(chat.json_records(spark.createDataFrame([r[:2] for r in RECORDS], "conv_id long, record string"))))
    for i, _, mapping, turns in RECORDS:
        assert [(x[1], x[2], x[3]) for x in got[i]] == [(mapping, *t) for t in turns], i


def test_typed_layouts(spark):
    rows = spark.createDataFrame([(1, [("human", "a"), ("gpt", None)], 5), (2, [], 6)], "conv_id long, conversations array<struct<`from`: string, value: string>>, source int")
    got = canonical(chat.canonical_turns(chat.typed_records(rows)))
    assert [(x[1], x[2], x[3]) for x in got[1]] == [("shared", "user", "a"), ("shared", "assistant", "")]
    assert got[2][0][1] is None  # no message, no path


LONG = "wort <|im_end|> " * 200_000


@pytest.mark.parametrize("mappings", [chat.MAPPINGS, tuple(m for m in chat.MAPPINGS if m.name != "rows")])
def test_rows_go_through_their_mapping(spark, mappings):
    """Clashing columns, nulls, repeats, a very long text; without the mapping there are no turns."""
    rows = [(1, 0, "user", "x"), (1, 1, "assistant", LONG), (1, 1, "assistant", "y"), (1, 1, "assistant", "y"), (2, None, None, None), (2, 0, "gpt", '{"messages":1}'), (None, 3, "user", "")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    for c in ("record", "mapping", "turns", "formatted", "piece", "loss_mask", "head", "messages", "s", "i"):
        df = df.withColumn(c, F.lit("clash"))
    turns = chat.canonical_turns(chat.row_records(df), mappings)
    if mappings is not chat.MAPPINGS:
        assert turns.filter("turn is not null or text is not null").count() == 0
        return
    back = {r["conv_id"]: r for r in chat.read_chat(chat.format_chat(turns)).collect()}
    assert [tuple(t) for t in back[1]["turns"]] == [("user", "x"), ("assistant", LONG), ("assistant", "y"), ("assistant", "y")]
    assert back[1]["loss_text"] == LONG + "yy"
    assert [tuple(t) for t in back[2]["turns"]] == [("", ""), ("gpt", '{"messages":1}')] and back[2]["loss_text"] == ""
    assert [tuple(t) for t in back[None]["turns"]] == [("user", "")]
    assert chat.canonical_turns(chat.row_records(df.limit(0))).collect() == []
