"""Word-first backoff against a plain version over all rows."""

import math
import random
import re
import zlib
from collections import Counter

import numpy as np

from nestspark.llm import language

TEXTS = [
    (1, "the cat sat on the mat and the dog", "en"), (2, "le chat est sur la table et le chien", "fr"), (3, "der Hund und die Katze sind müde", "de"),
    (4, "the the THE dog 12 mat_", "en"), (5, "la la table", "fr"), (6, None, "en"), (7, "...", "de"), (8, "½ 12", "de"), (9, "cat chat", None),
    (10, "catting chatte Hunde qqq", "fr"), (11, "日本語 の テキスト", "ja"), (None, "on the table", "en"), (4, "the the THE dog 12 mat_", "en"), (12, "", "en"),
]


def plain(train, texts, least=2):
    """(language, score) of each text, from counts over all rows."""
    cut = lambda t: re.findall(r"[^\W\d_]+", t.lower())
    words, parts = Counter(), Counter()
    for t, lang in train:
        if t is not None and lang is not None:
            for w in cut(t):
                words[w, lang] += 1
                for k in range(1, 6):
                    for i in range(len(w) + 3 - k):
                        parts[f"^{w}$"[i : i + k], lang] += 1

    def logs(counts):
        per = Counter()
        for (token, _), n in counts.items():
            per[token] += n
        kept = {t for t, n in per.items() if n >= least}
        sums = {lang: sum(n for (t, g), n in counts.items() if g == lang and t in kept) for lang in langs}
        return {t: [math.log(counts[t, lang] + 0.5) - math.log(sums[lang] + 0.5 * len(kept)) for lang in langs] for t in kept}

    kept_words = Counter()
    for (t, _), n in words.items():
        kept_words[t] += n
    langs = sorted({lang for (t, lang) in words if kept_words[t] >= least})
    by_word, by_part = logs(words), logs(parts)
    share = [sum(n for (t, g), n in words.items() if g == lang and kept_words[t] >= least) for lang in langs]
    for t in texts:
        if t is None or not any(c.isalpha() for c in t):
            yield "und", 0.0
            continue
        total = [0.0] * len(langs)
        for w in cut(t):
            own = by_word.get(w)
            for k in range(min(5, len(w) + 2), 0, -1):
                if own is None:
                    found = [by_part[g] for i in range(len(w) + 3 - k) if (g := f"^{w}$"[i : i + k]) in by_part]
                    own = [sum(c) / len(found) for c in zip(*found)] if found else None
            total = [a + b for a, b in zip(total, own or [0.0] * len(langs))]
        if not any(total):
            yield langs[int(np.argmax(share))], max(share) / sum(share)
        else:
            best = max(range(len(langs)), key=lambda i: (total[i], -i))
            yield langs[best], 1 / sum(math.exp(x - total[best]) for x in total)


def test_against_a_plain_version(spark):
    rng = random.Random(3)
    rows = list(TEXTS)
    for i in range(20, 80):
        words = (TEXTS[i % 3][1]).split()
        rows.append((i, " ".join(rng.choice(words) + rng.choice(["", "", "x", "en"]) for _ in range(rng.randint(1, 12))), TEXTS[i % 3][2]))
    df = spark.createDataFrame([(*r, 1, "x") for r in rows], "doc_id long, text string, lang string, n long, token string").repartition(4)
    held = lambda i: zlib.crc32(str(i).encode() if i is not None else b"") % 3 == 1
    want = list(plain([(t, g) for i, t, g in rows if not held(i)], [t for _, t, _ in rows]))
    got = {}
    for r in language.identify(df).collect():
        got.setdefault(r["doc_id"], []).append((r["held_out"], r["lang_pred"], r["score"]))
    assert sum(map(len, got.values())) == len(rows)
    for (i, t, _), (lang, score) in zip(rows, want):
        for h, found, s in got[i]:
            assert (h, found) == (held(i), lang) and abs(s - score) < 1e-9, (i, t)


def test_sample_is_bounded_and_whole(spark):
    rows = [(i, f"word{i % 7} " * 50, "en" if i % 2 else "fr") for i in range(400)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = language.Model(language.fit(df, most_bytes=20_000))
    assert model.langs == ["en", "fr"] and 0 < len(model.words) <= 7 and abs(sum(model.shares) - 1) < 1e-9


def test_long_texts_and_no_labels(spark):
    rows = [(1, "the mat " * 150_000, "en"), (2, "la table " * 10, "fr")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = language.fit(df)
    got = {r["doc_id"]: r["lang_pred"] for r in language.predict(df, model, language.fold(df["doc_id"], 3) == 1).collect()}
    assert got == {1: "en", 2: "fr"}
    bare = spark.createDataFrame([(1, "word", None)], "doc_id long, text string, lang string")
    assert [(r["lang_pred"], r["score"]) for r in language.identify(bare).collect()] == [("und", 0.0)]
