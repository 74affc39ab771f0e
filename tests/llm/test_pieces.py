"""Merge-dropout against an agenda that is run pair by pair, word by word."""

import random
from collections import Counter

import pytest

from nestspark.llm import pieces


@pytest.fixture(scope="module")
def tables():
    with open(pieces.default_model(), "rb") as f:
        return pieces.Pieces(f.read())


def one_by_one(tables, text, key, dropout, seed, copy):
    """Every pair of every word is looked at for each step; a skipped pair of spans does not come up again."""
    found = tables._found(text) if text else []
    out = []
    for word, place in zip(found, pieces.places(key, text, copy, seed, len(found)).reshape(-1, 1)):
        if word is None:
            out += tables.literal
            continue
        spans, gone, t = [(i, i + 1) for i in range(len(word))], set(), 0
        while True:
            up = [(tables.rank[word[a:c]], i) for i, ((a, b), (_, c)) in enumerate(zip(spans, spans[1:])) if word[a:c] in tables.rank and (a, b, c) not in gone]
            if not up:
                break
            _, i = min(up)
            (a, b), (_, c) = spans[i], spans[i + 1]
            draw = int(pieces.drawn(place, t // 2)[t % 2][0])
            t += 1
            if draw < int(dropout * (1 << 32)):
                gone.add((a, b, c))
            else:
                spans[i : i + 2] = [(a, c)]
        out += tables._ids(word[a:b] for a, b in spans)
    return out


@pytest.mark.parametrize("dropout", [0.0, 0.1, 0.5, 1.0])
def test_agendas(tables, dropout):
    rng = random.Random(1)
    letters = "abcdefghinrsttteeo"
    words = ["".join(rng.choice(letters) for _ in range(rng.randint(1, 14))) for _ in range(200)]
    words += ["international", "information", "ab" * 24, "ab" * 25, "the" * 150, "日本語", "▁x", "\n", "x\ty", "▁", "\x00"]
    texts = [" ".join(rng.choice(words) for _ in range(rng.randint(0, 50))) for _ in range(40)] + ["", " ", "  a", "▁▁"]
    copies = [i % 3 for i in range(len(texts))]
    ids, ends = tables.encode_all(texts, list(range(len(texts))), copies, dropout, 3)
    for i, text in enumerate(texts):
        own = ids[ends[i] : ends[i + 1]].tolist()
        assert own == one_by_one(tables, text, i, dropout, 3, copies[i])
        assert tables.decode(own) == text
        assert own == tables.encode(text, i, dropout, 3, copies[i]).tolist()  # alone as among others


def test_heap_and_arrays_agree(tables):
    for word in ("ab" * 20, "international" * 3, "q", "eee" * 15):
        met, n, ids = tables.agenda([word], None, 0)
        t, own = tables.split(word, ())
        assert (met[0], ids.tolist()) == (t, own) and n[0] == len(own)


def test_each_place_is_drawn_by_itself(tables):
    text = " ".join(["information"] * 4000)
    ids = tables.encode(text, 7, 0.1, 1).tolist()
    starts = [i for i, x in enumerate(ids) if tables.out[x].startswith(b" ")] + [len(ids)]
    ways = Counter(tuple(ids[a:b]) for a, b in zip(starts, starts[1:]))
    met = int(tables.agenda(["▁information"], None, 0)[0][0])
    assert len(ways) >= 20 and max(ways.values()) / 4000 >= 0.9**met - 0.03
    assert ids != tables.encode(text, 7, 0.1, 1, copy=1).tolist() and ids != tables.encode(text, 8, 0.1, 1).tolist()


def test_a_million_characters(tables):
    text = "so " * 200_000 + "x" * 300_000 + "\n" + "日" * 100_000
    ids = tables.encode(text, 1, 0.1, 1)
    assert tables.decode(ids.tolist()) == text


def test_forgetting_changes_nothing(tables, monkeypatch):
    rng = random.Random(4)
    texts = [" ".join("".join(rng.choice("aeinrst") for _ in range(rng.randint(1, 9))) for _ in range(80)) for _ in range(6)]
    want = [tables.encode(t, 1, 0.2, 1).tolist() for t in texts]
    monkeypatch.setattr(pieces, "MOST_WORDS", 10)
    assert [tables.encode(t, 1, 0.2, 1).tolist() for t in texts] == want


def test_null_and_repeated_rows(spark):
    rows = [(1, "same words here", 9), (1, "same words here", 8), (None, "same words here", 7), (2, None, 6), (3, "", 5)]
    df = spark.createDataFrame(rows, "doc_id long, text string, copy long")  # copy clashes with an inner name
    got = sorted((tuple(r) for r in pieces.encode_documents(df).collect()), key=repr)
    assert len(got) == 5 and (2, None) in got and (3, []) in got and got.count(next(x for x in got if x[0] == 1)) == 2
    assert all(r["lossless"] for r in pieces.round_trips(df).collect())
