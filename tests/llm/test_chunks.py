"""Chunks concatenate to their text, and fall in step again after a change, whatever the script."""

import random

import pytest
from pyspark.sql import functions as F

from nestspark.llm import exact_dedup


def prose(rng, n):
    return " ".join("".join(rng.choice("abcdefgh") for _ in range(5)) + rng.choice(["", "", "", ". At", ", a"]) for _ in range(n))


@pytest.mark.parametrize("kind", ["prose", "cjk", "digits", "code", "one letter"])
def test_chunks(spark, kind):
    rng = random.Random(kind)
    text = {
        "prose": lambda: prose(rng, 5000), "cjk": lambda: "".join(chr(rng.randrange(0x4E00, 0x9000)) for _ in range(30_000)),
        "digits": lambda: "".join(rng.choice("0123456789") for _ in range(40_000)), "code": lambda: "".join(rng.choice("xyz(){};=+") for _ in range(40_000)),
        "one letter": lambda: "x" * 50_000,
    }[kind]()
    rows = [(0, text), (1, text[:100] + "é changed" + text[100:]), (2, text[: len(text) // 2])]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r["c"] for r in df.select("doc_id", exact_dedup.chunks(exact_dedup.normalised(F.col("text"))).alias("c")).collect()}
    for i, t in rows:
        back = b"".join(bytes.fromhex(c[2:]) if c.startswith("  ") else c.encode() for c in got[i])
        assert back.decode() == t and all(len(c) <= 2 * exact_dedup.MOST + 200 for c in got[i])
    if kind != "one letter":
        assert len(set(got[0]) & set(got[1])) > 0.8 * len(set(got[0]))
    found = {r["doc_id"]: r["group_size"] for r in exact_dedup.exact_duplicates(df.unionAll(df.limit(1))).collect()}
    assert found == {0: 2, 1: 1, 2: 1}


def test_other_rows(spark):
    rows = [(1, "a  b"), (1, "a b"), (None, "a b"), (None, None), (2, ""), (3, "  "), (1, "other")]
    df = spark.createDataFrame([(*r, "x", 1) for r in rows], "doc_id long, text string, recipe string, keep_id long")
    got = sorted((repr(r["doc_id"]), repr(r["keep_id"]), r["group_size"], r["kept"]) for r in exact_dedup.exact_duplicates(df).collect())
    assert got == sorted([
        ("1", "1", 3, True), ("1", "1", 3, True), ("None", "1", 3, False), ("None", "2", 2, False), ("2", "2", 2, True), ("3", "3", 1, True), ("1", "1", 1, True),
    ])
