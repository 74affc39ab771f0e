"""Each operator against brute force on small tables with nulls, empties, ties, repeats and clashing columns."""

import hashlib
import math
import random
import re
from collections import Counter

import pytest

from nestspark.llm import exact_dedup, jaccard_join, katz, language, mixing, nearest, pieces, sentence_dedup, substring_dedup

WORDS = [f"w{i}" for i in range(400)]
BIG = 1 << 16


def texts():
    rng = random.Random(11)
    say = lambda n: " ".join(rng.choice(WORDS) for _ in range(n))
    passage = ". ".join(say(9) for _ in range(6)) + "."
    rows = [(0, None), (1, ""), (2, "  \n\t "), (3, "one"), (4, "One"), (5, "x" * 900), (6, "ab " * 300), (7, "日本語 “x” ▁ \x00 é")]
    base = say(80)
    for i in range(8, 20):
        w = base.split()
        for _ in range(i % 4):
            w[rng.randrange(80)] = rng.choice(WORDS)
        rows.append((i, " ".join(w)))
    rows += [(i, f"{say(20)} {passage} {say(20)}") for i in range(20, 32)]
    rows += [(i, say(rng.randint(1, 60))) for i in range(32, 60)]
    rows += [(60, rows[40][1]), (61, rows[40][1] + "\n"), (62, rows[22][1])]
    return rows


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en" if i % 2 else "fr", f"s{i % 3}" if i % 5 else None, i, i) for i, t in texts()]
    kind = "doc_id long, text string, lang string, source string, g int, n long"  # g and n clash with inner names
    return spark.createDataFrame(rows, kind).repartition(5)


def low(s):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in s)


def tokens(t):
    return re.findall(r"[^\x20\x09-\x0D]+", low(t or ""))


def by_id(df):
    return {r["doc_id"]: r for r in df.collect()}


def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string, lang string, source string")


def test_empty_tables(spark):
    for run in (
        sentence_dedup.sentence_dedup, substring_dedup.substring_dedup, jaccard_join.near_duplicates, exact_dedup.exact_duplicates, katz.katz_scores,
        language.identify, mixing.mix, pieces.round_trips,
    ):
        assert run(empty(spark)).collect() == []


@pytest.mark.parametrize("hot", [2, 100_000])
def test_substrings(docs, hot):
    rows = [(i, (t or "").encode()) for i, t in texts()]
    seen = Counter(b[p : p + 200] for _, b in rows for p in range(len(b) - 199))
    got = by_id(substring_dedup.substring_dedup(docs, with_bytes=True, group_bytes=BIG, shard_bytes=BIG, budget=4096, hot=hot))
    for i, b in rows:
        gone = [False] * len(b)
        for p in range(len(b) - 199):
            if seen[b[p : p + 200]] > 1:
                gone[p : p + 200] = [True] * 200
        kept = bytes(x for x, g in zip(b, gone) if not g)
        spans = sum(g and not (k and gone[k - 1]) for k, g in enumerate(gone))
        r = got[i]
        assert (r["n_bytes"], r["n_removed"], r["n_spans"], bytes(r["kept"])) == (len(b), sum(gone), spans, kept)
        assert r["kept_sha256"] == hashlib.sha256(kept).hexdigest()


def test_near_duplicates(docs):
    sets = {}
    for i, t in texts():
        w = tokens(t)
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    comp = {i: i for i in sets}
    for i in sorted(sets):
        for j in sorted(sets):
            if i < j and sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = sorted((comp[i], comp[j]))
                comp = {k: a if c == b else c for k, c in comp.items()}
    got = by_id(jaccard_join.near_duplicates(docs, range_bytes=1024))
    assert {i: (r["n_shingles"], r["component_id"]) for i, r in got.items()} == {i: (len(sets[i]), comp[i]) for i in sets}


@pytest.mark.parametrize("chunk_sets", [2, 256])
def test_near_links_are_all_there(spark, docs, chunk_sets):
    base = [f"v{k}" for k in range(100)]
    near = [(100 + i, " ".join(base[:-1] + [f"end{i}"])) for i in range(5)]  # 5 texts, each like each other: 10 links
    rows = texts() + near + [near[0], (None, near[1][1])]
    df = docs.select("doc_id", "text").unionAll(spark.createDataFrame(near + [near[0], (None, near[1][1])], "doc_id long, text string"))
    sets = {}
    for i, t in rows:
        w = tokens(t)
        sets.setdefault(frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else []), []).append(i)
    least = {s: min((i for i in ids if i is not None)) for s, ids in sets.items() if s}
    links = {(min(least[a], least[b]), max(least[a], least[b])) for a in least for b in least if a is not b and 100 * len(a & b) >= 80 * len(a | b)}
    degree = Counter(i for pair in links for i in pair)
    found = jaccard_join.near_links(df, range_bytes=1024, chunk_sets=chunk_sets).collect()
    assert len(found) == len(links) and {tuple(sorted((r["doc_a"], r["doc_b"]))) for r in found} == links
    got = jaccard_join.near_duplicates(df, range_bytes=1024, chunk_sets=chunk_sets).collect()
    want = {i: degree[least[s]] if s else 0 for s, ids in sets.items() for i in ids}
    assert len(got) == len(rows) and all(r["n_links"] == want[r["doc_id"]] for r in got)
    assert all(want[i] == 4 for i in range(100, 105))


@pytest.mark.parametrize("clash", [False, True])
def test_exact_copies(docs, clash):
    from pyspark.sql import functions as F

    how = {"fingerprint": lambda c: F.pmod(F.xxhash64(c), F.lit(3))} if clash else {}
    norm = {i: re.sub(r"[\x20\x09-\x0D]+", " ", t or "") for i, t in texts()}
    groups = {}
    for i, t in norm.items():
        groups.setdefault(t, []).append(i)
    got = by_id(exact_dedup.exact_duplicates(docs, **how))
    for i, t in norm.items():
        r = got[i]
        assert (r["keep_id"], r["group_size"], r["kept"]) == (min(groups[t]), len(groups[t]), i == min(groups[t]))
        assert r["text_sha256"] == hashlib.sha256(t.encode()).hexdigest()


def test_mix_meets_targets(docs):
    rows = mixing.mix(docs).collect()
    assert len(rows) == len(texts()) and {r["doc_id"]: r["size"] for r in rows} == {i: len(tokens(t)) for i, t in texts()}
    total = sum(r["size"] for r in rows)
    targets = {r["source"]: r["target"] for r in rows}
    assert abs(sum(targets.values()) - total) < 1e-6 * total
    for s, target in targets.items():
        own = [r for r in rows if r["source"] == s]
        assert target <= 3 * own[0]["source_size"] + 1e-9
        assert abs(sum(r["taken"] for r in own) - target) <= max(r["size"] for r in own)
    assert all(r["taken"] <= 3 * r["size"] for r in rows)
    assert sorted(map(tuple, mixing.mix(docs).collect()), key=repr) == sorted(map(tuple, rows), key=repr)


def test_languages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = language.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").filter("held_out").collect()
    assert sum(r["lang_pred"] == r["lang"] for r in rows) >= 0.95 * len(rows)
    odd = spark.createDataFrame([(1, None, "en"), (2, "12 !!", "en"), (3, "the word", "en"), (4, "le mot", "fr"), (5, "zz", None)], "doc_id long, text string, lang string")
    got = by_id(language.predict(odd, language.fit(odd, least_count=1), language.fold(odd["doc_id"], 3) == 1))
    assert [got[i]["lang_pred"] for i in (1, 2, 3, 4)] == ["und", "und", "en", "fr"] and 0 <= got[5]["score"] <= 1


def test_pieces(docs):
    import sentencepiece

    got = by_id(pieces.round_trips(docs))
    assert all(r["lossless"] for r in got.values())
    again = by_id(pieces.round_trips(docs.repartition(2)))
    assert got == again and got != by_id(pieces.round_trips(docs, seed=2))
    plain = by_id(pieces.encode_documents(docs, dropout=0.0))
    library = sentencepiece.SentencePieceProcessor(model_file=pieces.default_model())
    for i, t in texts():
        assert t is None and plain[i]["ids"] is None or "▁" in (t or "") or plain[i]["ids"] == library.encode(t)


def test_neighbours(spark):
    rng = random.Random(2)
    rows = [(i, [rng.gauss(0, 1) for _ in range(6)]) for i in range(300)]
    rows += [(300 + i, list(rows[i][1])) for i in range(30)] + [(400, None), (401, [0.0] * 6), (402, [float("nan")] * 6), (403, [1.0] * 5), (404, [1.0, None, 1.0, 1.0, 1.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(3)
    kept = {r["vec_id"]: list(r["embedding"]) for r in df.collect() if r["vec_id"] < 400 or r["vec_id"] == 403}
    got = {}
    for r in nearest.nearest(df, df["vec_id"] % 10 == 0, k=4, block_rows=16).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["score"], r["vec_id"]))
    for q, v in kept.items():
        if q % 10 == 0:
            want = sorted((math.dist(v, w), i) for i, w in kept.items() if i != q and len(w) == len(v))[:4]
            found = [(s, i) for _, s, i in sorted(got[q])]
            assert [i for _, i in found] == [i for _, i in want] and all(abs(a - b) < 1e-12 for (a, _), (b, _) in zip(found, want))


def test_neighbours_of_rows_that_share_an_id(spark):
    rows = [(0, [0.0, 1.0]), (0, [5.0, 1.0]), (0, [5.0, 1.0]), (1, [1.0, 1.0]), (2, [4.0, 1.0]), (3, [9.0, 1.0]), (None, [0.0, 1.0])]
    df = spark.createDataFrame([(*r, 1, b"x") for r in rows], "vec_id long, embedding array<float>, block long, ids binary").repartition(3)
    got = sorted((r["rank"], r["vec_id"], r["score"]) for r in nearest.nearest(df, df["vec_id"] == 0, k=2).collect())
    assert got == [(1, 1, 1.0), (1, 2, 1.0), (2, 1, 4.0), (2, 2, 4.0)]
    assert nearest.nearest(df.limit(0), df["vec_id"] == 0).collect() == [] == nearest.nearest(df, df["vec_id"] == 77).collect()
