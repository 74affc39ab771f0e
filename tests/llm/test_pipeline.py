"""Each stage of the pipeline against brute force, on rows that share ids, have none, or are repeated."""

import random
import re
from collections import Counter

import pytest

import corpus_pipeline
from nestspark.llm import language, mixing, pieces

KIND = "doc_id long, text string, lang string, source string, n_chars long, n long"  # n clashes with inner names


def spell(rng, n):
    return " ".join("".join(rng.choice("abcdefgh") for _ in range(3)) for _ in range(n))


@pytest.fixture(scope="module")
def rows():
    rng = random.Random(8)
    base, other = spell(rng, 90), spell(rng, 60)
    near = base.split()
    near[40] = "changed"
    out = [
        (1, base, "en", "a"), (1, base, "en", "a"), (2, base, "en", "a"), (None, base, "en", "b"), (None, base, "en", "b"), (3, " ".join(near), "en", "b"),
        (1, other, "en", "a"), (7, other + "  \n", "en", "a"), (None, " ".join(near[:-1]), "fr", "c"), (None, spell(rng, 50), "fr", "c"),
        (4, None, "en", "a"), (4, None, "en", "a"), (5, "", "en", "a"), (6, " \t ", "en", None), (8, "12 34", "en", None), (9, "one", None, "c"), (10, "one", None, "c"),
    ]
    out += [(20 + i, spell(rng, rng.randint(1, 40)), "en", "abc"[i % 3]) for i in range(25)]
    out += [(60, spell(rng, 30_000), "en", "c")]
    return [(*r, len(r[1] or ""), i % 2) for i, r in enumerate(out)]


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, KIND).repartition(3)


def order(r):
    return r[0] is None, r[0] or 0


def norm(t):
    return re.sub(r"[\x20\x09-\x0D]+", " ", t or "")


def collected(df):
    return [tuple(r) for r in df.collect()]


def test_language(spark, docs, rows):
    model = language.Model(language.fit(docs))
    want = [r for r in rows if (p := model.predict(r[1]))[0] != "und" and p[1] >= 0.5]
    assert Counter(collected(corpus_pipeline.identify_language(spark, docs, ""))) == Counter(want)
    assert all(r[1] and re.search("[a-z]", r[1]) for r in want) and len(want) >= 30


def test_exact(spark, docs, rows):
    got = collected(corpus_pipeline.drop_exact_copies(spark, docs, ""))
    groups = {}
    for r in rows:
        groups.setdefault(norm(r[1]), []).append(r)
    assert len(got) == len(groups) and {norm(r[1]) for r in got} == set(groups)
    for r in got:
        own = groups[norm(r[1])]
        assert r in own and order(r) == min(map(order, own))


def shingles(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").lower())
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def test_near(spark, docs, rows):
    got = collected(corpus_pipeline.drop_near_copies(spark, docs, ""))
    sets = [shingles(r[1]) for r in rows]
    group = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = group[i], group[j]
                group = [b if g == a else g for g in group]
    classes = {}
    for r, s, g in zip(rows, sets, group):
        classes.setdefault(g if s else ("bare", r), []).append(r)
    assert len(got) == len(classes)
    assert Counter(order(r) for r in got) == Counter(min(map(order, own)) for own in classes.values())
    assert all(any(r in own for own in classes.values()) for r in got)


def test_mix(spark, docs, rows):
    out = corpus_pipeline.mix_sources(spark, docs, "")
    got = collected(out)
    assert out.columns == [*docs.columns, "mix_copy"]
    copies = Counter()
    for r in mixing.mix(docs).collect():
        copies[r["doc_id"], r["source"], r["size"]] += r["copies"]
    words = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    found = Counter((r[0], r[3], words(r[1])) for r in got)
    assert found == Counter({k: n for k, n in copies.items() if n})
    per = {}
    for r in got:
        per.setdefault(r[:-1], []).append(r[-1])
    assert all(sorted(n) == list(range(1, len(n) + 1)) for n in per.values())


def test_encode(spark, docs, rows):
    got = corpus_pipeline.encode(spark, docs, "").collect()
    with open(pieces.default_model(), "rb") as f:
        tables = pieces.Pieces(f.read())
    want = Counter((r[0], None if r[1] is None else tuple(tables.encode(r[1], r[0] or 0, 0.1, 1).tolist())) for r in rows)
    assert Counter((r["doc_id"], None if r["ids"] is None else tuple(r["ids"])) for r in got) == want
    assert all(tables.decode(ids) == next(r[1] for r in rows if r[0] == i and (r[1] or "") == tables.decode(ids)) for i, ids in list(want)[:10] if ids)


def test_empty(spark):
    docs = spark.createDataFrame([], KIND)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, docs, "").collect() == []


def test_run(spark, sf):
    first, again = (sorted(map(str, corpus_pipeline.run(spark, sf).collect())) for _ in range(2))
    assert first == again and len(first) > 50
