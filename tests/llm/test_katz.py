"""Katz backoff of orders 2 to 4 against a recursive version over counters."""

import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pyarrow.compute
import pytest

from nestspark.llm import katz


def tokens(t):
    low = "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")
    return re.findall(r"[^\x20\x09-\x0D]+", low) + [None]


def rows_of(seed):
    rng = random.Random(seed)
    words = ["the", "of", "cat", "Dog", "sat", "on", "mat", "ran"] + [f"w{i}" for i in range(30)]
    weights = [12, 9, 4, 4, 3, 3, 2, 2] + [0.4] * 30
    say = lambda n: " ".join(rng.choices(words, weights, k=n))
    rows = [(i, say(rng.randint(0, 30))) for i in range(150)]
    rows += [(150, None), (151, ""), (None, say(9)), (152, "never Seen before"), (153, " \n"), (154, "cat " * 800)]
    return rows + [rows[3], rows[3], (3, say(5))]


class Plain:
    def __init__(self, rows, order):
        self.order, self.grams = order, [Counter() for _ in range(order + 1)]
        for i, t in rows:
            if zlib.crc32(str(i).encode() if i is not None else b"") % 5 != 1:
                w = tokens(t)
                for k in range(len(w)):
                    self.grams[1][w[k],] += 1
                    for n in range(2, order + 1):
                        if k >= n - 2:
                            self.grams[n][tuple(([None] + w)[k + 2 - n : k + 2])] += 1
        self.n, self.v = sum(self.grams[1].values()), len(self.grams[1])
        self.d = {}
        for n in range(2, order + 1):
            kinds = Counter(self.grams[n].values())
            self.d[n] = katz.discounts(np.array([kinds[r] for r in range(1, katz.CUT + 2)]))
        self.after = {}
        for n in range(2, order + 1):
            for gram, c in self.grams[n].items():
                self.after.setdefault(gram[:-1], {})[gram[-1]] = c

    def p(self, h, w):
        if not h:
            return (self.grams[1][w,] + 0.5) / (self.n + 0.5 * (self.v + 1))
        total = self.grams[len(h)][h]
        if not total:
            return self.p(h[1:], w)
        seen, d = self.after[h], self.d[len(h) + 1]
        cut = lambda c: c * (d[c] if c <= katz.CUT else 1)
        freed = 1 - sum(map(cut, seen.values())) / total
        free = max(freed, 1 / (total + 1))
        if w in seen:
            return (1 - free) / (1 - freed) * cut(seen[w]) / total
        return free / (1 - sum(self.p(h[1:], x) for x in seen)) * self.p(h[1:], w)

    def score(self, t):
        w = [None] + tokens(t)
        return sum(math.log10(self.p(tuple(w[max(0, k - self.order + 1) : k]), w[k])) for k in range(1, len(w)))


@pytest.mark.parametrize("order", [2, 3, 4])
def test_plain_version(spark, order):
    rows = rows_of(order)
    plain = Plain(rows, order)
    for h in [(None,), ("the",), ("cat", "cat")[: order - 1], ("of", "the")[: order - 1], ("never",), ("cat", "sat", "on")[: order - 1]]:
        assert abs(sum(plain.p(h, w) for (w,) in plain.grams[1]) + plain.p(h, "unknown word") - 1) < 1e-9
    df = spark.createDataFrame([(*r, 1, True) for r in rows], "doc_id long, text string, g int, held boolean").repartition(4)
    got = katz.katz_scores(df, order=order, group_bytes=700, range_bytes=256).collect()
    assert len(got) == len(rows)
    key = lambda i, n, s: (str(i), n, round(s, 5))
    want = Counter(key(i, len(tokens(t)), plain.score(t)) for i, t in rows)
    assert Counter(key(r["doc_id"], r["n_tokens"], r["score"]) for r in got) == want
    assert {r["train_tokens"] for r in got} == {plain.n}
    for i, t in rows[:60]:
        r = next(r for r in got if r["doc_id"] == i and r["n_tokens"] == len(tokens(t)) and abs(r["score"] - plain.score(t)) < 1e-5)
        assert abs(r["base_score"] - sum(math.log10(plain.p((), w)) for w in tokens(t))) < 1e-6
        assert r["n_known"] == sum(plain.grams[1][w,] > 0 for w in tokens(t))
        assert r["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 1)


def test_rows_grow_with_the_groups_content(spark):
    """A group sends nothing to ranges for which it has nothing: rows follow distinct n-grams, not groups times ranges."""
    df = spark.createDataFrame([(i, f"only{i} words{i} here{i}") for i in range(60)], "doc_id long, text string").repartition(3)
    model = katz.Katz(df, order=2, group_bytes=20, range_bytes=1)
    sent = model.rows.filter("kind = 'answer' and order = 1").count()
    groups = model.groups.count()
    assert groups >= 30 and sent <= 4 * 60 + groups
    tables = model.tables().filter("order = 1")
    assert tables.agg({"n2": "sum"}).first()[0] == model.v


def by(table, column):
    for x in sorted(set(table.column(column).to_pylist())):
        yield table.filter(pa.compute.equal(table.column(column), x))


def in_process(rows, order, bits, group_bytes):
    """The operator's functions in this process, group after group."""
    held = [zlib.crc32(str(i).encode() if i is not None else b"") % 5 == 1 for i, _ in rows]
    batch = pa.RecordBatch.from_pydict({"doc_id": pa.array([i for i, _ in rows], pa.int64()), "held": pa.array(held), "text": pa.array([t for _, t in rows], pa.string())})
    made = pa.Table.from_batches(katz._grouped(bits, group_bytes)([batch]))
    of_kind = lambda t, k: t.filter(pa.compute.equal(t.column("kind"), k))
    groups, found = of_kind(made, "group"), pa.concat_tables([katz._answer_words(t) for t in by(of_kind(made, "ask"), "bucket")])
    n, v = (sum(of_kind(found, "table").column(c).to_pylist()) for c in ("n1", "n2"))
    kinds = {}
    own = lambda g: (g, of_kind(found, "answer").filter(pa.compute.equal(of_kind(found, "answer").column("g"), g.column("g")[0])))
    for k in range(2, order + 1):
        asked = pa.concat_tables([katz._ask_grams(k, bits)(*own(g)) for g in by(groups, "g")])
        new = pa.concat_tables([katz._answer_grams(k, bits)(t) for t in by(asked, "bucket")])
        kinds[k] = [sum(of_kind(new, "table").column(f"n{r}").to_pylist()) for r in range(1, katz.CUT + 2)]
        found = pa.concat_tables([found, new])
    return pa.concat_tables([katz._score(order, kinds, n, v)(*own(g)) for g in by(groups, "g")]).to_pylist()


@pytest.mark.parametrize("bits", [0, 3, 6])
def test_hot_histories_are_split(monkeypatch, bits):
    monkeypatch.setattr(katz, "PART", 3)
    rows = rows_of(9)
    plain = Plain(rows, 3)
    got = in_process(rows, 3, bits, 900)
    assert len(got) == len(rows)
    for r, (i, t) in zip(got, rows):
        assert r["doc_id"] == i and abs(r["score"] - plain.score(t)) < 1e-6


def test_untrained_and_empty(spark):
    df = spark.createDataFrame([(1, "a b")], "doc_id long, text string")
    held = [i for i in range(50) if zlib.crc32(str(i).encode()) % 5 == 1][0]
    (r,) = katz.katz_scores(df.selectExpr(f"cast({held} as long) as doc_id", "text")).collect()
    assert (r["train_tokens"], r["n_known"], r["held_out"]) == (0, 0, True) and abs(r["score"]) < 1e-9
    assert katz.katz_scores(df.filter("doc_id > 1")).collect() == []
