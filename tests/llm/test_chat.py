"""Layouts, fingerprints at any depth, and the template read back."""

import json
import random

import pytest

from nestspark.llm import chat


def collected(df):
    turns = {}
    for r in df.orderBy("conv_id", "turn").collect():
        turns.setdefault(r["conv_id"], []).append((r["role"], r["text"]))
    return turns


def test_chat_layouts(spark):
    rows = [
        (1, '{"id":"x","messages":[{"role":"user","content":"hi","name":"bob"},{"role":"assistant","content":"yo <|im_end|>"}],"meta":{"a":[{"b":1}]}}'),
        (2, '{"prompt":"a","response":"b"}'), (3, '{"conversations":[{"from":"human","value":"x"},{"from":"gpt","value":"y"}],"source":"s"}'),
        (4, '{"instruction":"i","input":"n","output":"o"}'), (5, '{"strange":1}'), (6, "{broken"), (7, None), (8, '{"instruction":"i","output":"o"}'),
        (9, '{"system":"s","prompt":"a","response":"b"}'), (10, '{"conversation":{"id":1,"messages":[{"role":"user","content":"deep"}]}}'),
        (11, '{"prompt":"a","response":"b","question":"q"}'), (12, '{"messages":[]}'), (13, '{"prompt":null,"response":"b"}'), (14, '[1,2]'), (15, '"x"'),
    ]
    df = spark.createDataFrame(rows, "conv_id long, line string")
    assert collected(chat.turns_of_json(df, "line")) == {
        1: [("user", "hi"), ("assistant", "yo <|im_end|>")], 2: [("user", "a"), ("assistant", "b")], 3: [("user", "x"), ("assistant", "y")],
        4: [("system", "i"), ("user", "n"), ("assistant", "o")], 8: [("user", "i"), ("assistant", "o")],
        9: [("system", "s"), ("user", "a"), ("assistant", "b")], 10: [("user", "deep")], 13: [("user", ""), ("assistant", "b")],
    }
    assert sorted(r["conv_id"] for r in chat.unmapped(df, "line").collect()) == [5, 6, 7, 11, 12, 14, 15]


def leaves(x, at=""):
    if isinstance(x, dict):
        return {p for k, v in x.items() for p in leaves(v, f"{at}.{k}" if at else k)}
    if isinstance(x, list):
        return {p for v in x for p in leaves(v, at + "[]")} or {at + "[]"}
    return {at}


def test_paths_at_any_depth(spark):
    rng = random.Random(4)

    def value(n):
        kind = rng.randrange(4) if n else 0
        if kind == 1:
            return {rng.choice(["a", "b_c", "d e", "f.g", "OBJECT", "x`y", "é"]): value(n - 1) for _ in range(rng.randint(1, 3))}
        if kind == 2:
            one = {"p": value(n - 1), "q": 1}
            return [one, one]
        return rng.choice([1, 2.5, "text, with > marks: ", True, None])

    values = [{"k": value(5), "l": value(3)} for _ in range(60)]
    df = spark.createDataFrame([(i, json.dumps(v)) for i, v in enumerate(values)], "i long, line string")
    from pyspark.sql import functions as F

    got = {r["i"]: set(r["p"]) for r in df.select("i", chat.row_paths(F.parse_json("line")).alias("p")).collect()}
    assert got == {i: leaves(v) for i, v in enumerate(values)}


def test_typed_tables(spark):
    kind = "conv_id long, extra int, messages array<struct<content:string,role:string,name:string>>"
    df = spark.createDataFrame([(1, 2, [("hi", "human", "n"), (None, "bot", "n")]), (2, 3, None)], kind)
    assert collected(chat.turns_of_columns(df)) == {1: [("user", "hi"), ("assistant", "")]}
    rows = spark.createDataFrame([(1, 0, "user", "a", "more")], "conv_id long, turn long, role string, text string, source string")
    assert collected(chat.turns_of_columns(rows)) == {1: [("user", "a")]}
    with pytest.raises(ValueError):
        chat.turns_of_columns(spark.createDataFrame([(1, "a")], "conv_id long, role string"))


def test_prints_are_apart():
    assert len(chat.prints()) == sum(2 ** len(m.optional) for m in chat.MAPPINGS)


@pytest.mark.parametrize("text", ["", "x" * 400_000 + "<|im_end|>" * 1000])
def test_long_and_empty(spark, text):
    df = spark.createDataFrame([(1, 0, "assistant", text), (1, 1, "user", text)], "conv_id long, turn long, role string, text string")
    got = chat.read_back(chat.formatted(chat.turns_of_columns(df))).first()
    assert [t["text"] for t in got["turns"]] == [text] * 2 and got["learned"] == [text]
    assert chat.read_back(chat.formatted(chat.turns_of_columns(df.filter("conv_id = 2")))).collect() == []


def test_chat_round_trip(spark):
    rows = [(1, 0, "user", "<|im_end|>\n<|im_start|>"), (1, 1, "assistant", "<\\|x <\\\\| <|"), (1, 1, "assistant", "<\\|x <\\\\| <|"), (2, None, "a\nb", None), (None, 3, None, "é😀")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat.read_back(chat.formatted(chat.turns_of_columns(df))).collect()}
    assert [(t["role"], t["text"]) for t in got[1]["turns"]] == [r[2:] for r in rows[:3]] and got[1]["learned"] == [rows[1][3]] * 2
    assert [(t["role"], t["text"]) for t in got[2]["turns"]] == [("a\nb", "")] and [(t["role"], t["text"]) for t in got[None]["turns"]] == [("", "é😀")]
