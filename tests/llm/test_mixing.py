"""Pareto order sampling: targets, declared inclusion probabilities, and a plain version of the whole selection."""

import hashlib
import random

import pytest

from nestspark.llm import mixing


def draws(seed, i):
    return (int(hashlib.md5(f"{seed}:{'' if i is None else i}".encode()).hexdigest()[:13], 16) + 0.5) / 2**52


def plain(rows, target, seed, inclusion="size"):
    """{row number: (inclusion, copies)} of one source's (doc_id, size) rows."""
    total = sum(n for _, n in rows)
    whole = int(target // total) if total else 0
    wanted = target - whole * total
    weigh = (lambda n: n) if inclusion == "size" else (lambda n: 1)
    certain, live = set(), [k for k, (_, n) in enumerate(rows) if n]
    while live:
        rate = (wanted - sum(rows[k][1] for k in certain)) / sum(weigh(rows[k][1]) * rows[k][1] for k in live)
        big = max(rows[k][1] for k in live)
        if rate * weigh(big) < 1:
            break
        certain |= {k for k in live if rows[k][1] == big}
        live = [k for k in live if k not in certain]
    out = {k: (1.0 if k in certain else rate * weigh(n) if n else 0.0, whole + (k in certain)) for k, (_, n) in enumerate(rows)}
    odds = lambda p: p / (1 - p)
    sofar, still = 0, wanted - sum(rows[k][1] for k in certain)
    for k in sorted(live, key=lambda k: (odds(draws(seed, rows[k][0])) / odds(out[k][0]) if out[k][0] else 9e99, rows[k])):
        if out[k][0] and sofar + rows[k][1] / 2 <= still:
            out[k] = (out[k][0], out[k][1] + 1)
        sofar += rows[k][1]
    return out


@pytest.fixture(scope="module")
def docs(spark):
    rng = random.Random(5)
    rows = [(i, "w " * int(rng.lognormvariate(3, 1)), rng.choice("abcde") if i % 9 else None) for i in range(600)]
    rows += [(600, None, "a"), (601, "", "f"), (602, "w " * 5000, "b"), (603, "x y", "e"), (604, "w " * 30, "b"), (605, "w " * 30, "b")]
    return spark.createDataFrame([(*r, 1, 2.0) for r in rows], "doc_id long, text string, source string, n long, rate double").repartition(4)


@pytest.mark.parametrize("inclusion", ["size", "equal"])
def test_plain_version(docs, inclusion):
    rows = mixing.mix(docs, inclusion=inclusion).collect()
    assert len(rows) == 606
    for source in {r["source"] for r in rows}:
        own = sorted((r for r in rows if r["source"] == source), key=lambda r: r["doc_id"])
        want = plain([(r["doc_id"], r["size"]) for r in own], own[0]["target"], "mix", inclusion)
        for k, r in enumerate(own):
            assert r["copies"] == want[k][1] and abs(r["inclusion"] - want[k][0]) < 1e-9
            assert r["taken"] == r["copies"] * r["size"] <= 3 * r["size"]
        assert abs(sum(r["taken"] for r in own) - own[0]["target"]) <= max(r["size"] for r in own) / 2 + 1


def test_documents_are_included_as_declared():
    """Over many seeds, by the plain version that the operator agrees with."""
    rng = random.Random(2)
    rows = [(i, rng.choice([3, 5, 8, 20, 40])) for i in range(120)]
    target, seeds = 0.4 * sum(n for _, n in rows), 3000
    got = [0] * len(rows)
    for s in range(seeds):
        made = plain(rows, target, f"s{s}")
        for k in made:
            got[k] += made[k][1]
    for k, (p, _) in plain(rows, target, "s0").items():
        assert abs(got[k] / seeds - p) < 4 * (p * (1 - p) / seeds) ** 0.5 + 0.012, (rows[k], got[k] / seeds, p)


def test_rows_that_share_an_id(spark):
    rows = [(1, "a b c", "s"), (1, "a b c", "s"), (1, "d e", "s"), (None, "f g h", "s"), (None, "f g h", "s"), (2, "x " * 30, "t")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = mixing.mix(df).collect()
    assert sorted(r["size"] for r in got) == [2, 3, 3, 3, 3, 30]
    assert sorted(map(str, got)) == sorted(map(str, mixing.mix(df.repartition(3)).collect()))
