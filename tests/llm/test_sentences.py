"""Sliding sentence spans against a plain version in Python strings."""

import random
import re
from collections import Counter

import numpy as np
import pytest

from nestspark.llm import packed, sentence_dedup as op


def word_hash(w):
    raw = np.frombuffer(w, np.uint8)
    return int(packed.words(raw, np.array([0, len(raw)]))[0][0])


def sentences_of(text, longest=20):
    """(first byte, end, words) of each sentence; a word is its lower-cased bytes."""
    raw = (text or "").encode()
    wide = b"|".join(re.escape(m.encode()) for m in op.WIDE_MARKS)
    masked = re.sub(wide, lambda m: m[0][:-1] + b" ", raw)  # the last byte of a wide mark separates words
    stops = {m.end() - 1 for m in re.finditer(wide, raw)} | {m.start() for m in re.finditer(rb"\n|[.!?;](?=[\x09-\x0d ]|$)", raw)}
    out, before = [], None
    for m in re.finditer(rb"[^\x09-\x0d ]+", masked):
        w = bytes(c + 32 if 65 <= c <= 90 else c for c in m[0])
        if before is None or any(s in stops for s in range(before, m.start())):
            out.append([m.start(), None, []])
        out[-1][2].append((w, m.start()))
        before = m.start()
    cut = []
    for s in out:
        weight = sum(1 + (len(w) - 1) // 16 for w, _ in s[2])
        part = [s[0], None, []]
        for w, at in s[2]:
            if part is None:
                part = [at, None, []]
            part[2].append((w, at))
            if weight > longest and word_hash(w) % op.ONE_IN == 0:
                cut.append(part)
                part = None
        if part:
            cut.append(part)
    for s, t in zip(cut, cut[1:] + [[len(raw)]]):
        s[1] = t[0]
    return raw, [(a, b, tuple(w for w, _ in ws)) for a, b, ws in cut]


def plain(rows, sentences=2, least=20):
    made = [sentences_of(t) for _, t in rows]
    weight = lambda ws: sum(1 + (len(w) - 1) // 16 for w in ws)
    spans = {}
    for r, (_, ss) in enumerate(made):
        for i in range(len(ss)):
            j, n = i, 0
            while j < len(ss) and (j - i < sentences or n < least):
                n += weight(ss[j][2])
                j += 1
            if j - i >= sentences and n >= least:
                spans.setdefault(sum((s[2] for s in ss[i:j]), ()), []).append((r, i, j))
    return made, [p for p in spans.values() if len(p) > 1]


def rows_of(seed):
    rng = random.Random(seed)
    say = lambda n: " ".join(rng.choice(["Ab", "cd", "efg", "hi", "jk", "lmno"]) + str(rng.randrange(30)) for _ in range(n))
    prose = lambda n: " ".join(say(rng.randint(2, 14)) + rng.choice([".", "!", "?", ";", ".\n"]) for _ in range(n))
    passage, wide = prose(6), "".join("".join(rng.choice("日本語文字列漢") for _ in range(20)) + rng.choice("。！") for _ in range(9))
    bare = say(70)
    rows = [(i, prose(rng.randint(0, 8))) for i in range(25)]
    rows += [(25 + i, f"{prose(2)} {passage} {prose(2)}") for i in range(5)] + [(30 + i, f"{say(9)} {bare} {say(9)}") for i in range(3)]
    rows += [(40, wide), (41, "漢字。" + wide), (42, None), (43, ""), (44, " \n "), (45, passage), (45, passage), (None, passage), (None, passage), (45, prose(1) + "\n" + passage)]
    return rows


@pytest.mark.parametrize("seed", [1, 2])
def test_plain_version(spark, seed):
    rows = rows_of(seed)
    made, repeated = plain(rows)
    df = spark.createDataFrame([(*r, 1, b"x") for r in rows], "doc_id long, text string, g int, keys binary").repartition(4)
    got = op.sentence_dedup(df, group_bytes=1 << 11, range_bytes=1 << 10).collect()
    assert len(got) == len(rows)
    # Which row stays is fixed by id; among rows of one id by a hash, so the number of first places is what is compared there.
    least = {}
    order = lambda i: (rows[i][0] is None, rows[i][0] or 0)
    where = Counter()
    for k, places in enumerate(repeated):
        least[k] = min(order(r) for r, _, _ in places)
    by = {}
    for r in got:
        by.setdefault((r["doc_id"], len(r["text"])), []).append(r)
    unique = Counter(i for i, _ in rows)
    for n, (i, text) in enumerate(rows):
        if unique[i] > 1:
            continue
        raw, ss = made[n]
        gone = [False] * len(ss)
        for k, places in enumerate(repeated):
            own = [(a, b) for r, a, b in places if r == n]
            for a, b in own[1:] if order(n) == least[k] else own:
                gone[a:b] = [True] * (b - a)
        kept = raw[: ss[0][0]] if ss else raw
        kept += b"".join(raw[a:b] for (a, b, _), g in zip(ss, gone) if not g)
        r = next(x for x in got if x["doc_id"] == i)
        assert (r["n_sentences"], r["n_removed"], r["text"].encode()) == (len(ss), sum(gone), kept), (i, text)
        assert sum(s["length"] for s in r["removed"]) == len(raw) - len(kept)
    shared = [r for r in got if unique[r["doc_id"]] > 1 and r["n_removed"] == 0]
    assert not any(r["text"] for r in shared)  # the passage's first place is in a row of a smaller id


def test_equal_rows_keep_one_place(spark):
    rng = random.Random(3)
    text = " ".join(" ".join(f"w{rng.randrange(99)}" for _ in range(9)) + "." for _ in range(6))
    for ids in ([None] * 4, [7] * 4, [7, 7, None, 9]):
        df = spark.createDataFrame([(i, text) for i in ids], "doc_id long, text string").repartition(4)
        got = op.sentence_dedup(df, group_bytes=64).collect()
        assert sorted(r["n_removed"] for r in got) == [0, 6, 6, 6]
        assert next(r for r in got if not r["n_removed"])["doc_id"] == min(ids, key=lambda i: (i is None, i or 0))


def test_long_text_and_empty_table(spark):
    rng = random.Random(6)
    long = " ".join(" ".join(f"w{rng.randrange(10**6)}" for _ in range(12)) + "." for _ in range(9000))
    df = spark.createDataFrame([(1, long), (2, long)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in op.sentence_dedup(df).collect()}
    assert got[1]["n_removed"] == 0 and got[2]["n_removed"] == 9000 and got[2]["text"] == "" and got[1]["text"] == long
    assert op.sentence_dedup(df.filter("doc_id > 2")).collect() == []
