"""Language identification by words first, then ever shorter character n-grams.

A word that was seen in training scores by its log frequency in each language. An unseen word backs
off: its longest n-grams (with word edges) of which any is known score by their mean; if none of
that length is known, shorter ones are tried. A text's scores add up over its words, and the score given out
is the posterior of the best language. One function (``words``) cuts texts up, in training and prediction alike.

The classifier is fitted on a bounded sample of labelled rows: about ``most_bytes`` of text, rows picked by a hash of id and
text, each over its whole text. That is the only bound, and what is kept follows from it: all words and n-grams that the
sample has at least ``least_count`` times. So the model is smaller than the sample; it comes to the driver as Arrow columns
and is broadcast as arrays. Labels of more than ``MOST_LANGUAGES`` values in a sample are refused. Every text is scored whole.

Edge cases: null text, or text with no letter, is ``und`` with score 0; letters without any evidence
give the most frequent language and its share; ties go to the first language in order; rows with a null label or text
teach nothing; with no labelled rows all texts are ``und``. Repeated rows are picked together and count as often as they
come. Extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nestspark.llm.packed import held as kept, tidied, values

LONGEST = 5
WORD = re.compile(r"[^\W\d_]+")
MOST_LANGUAGES = 1000
MOST_UNSEEN = 50_000  # scores of so many unseen words are remembered at a time
RESULT = "doc_id long, held_out boolean, lang_pred string, score double"
COUNTS = "lang string, token string, n long"


def fold(doc_id: Column, folds: int) -> Column:
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % folds


def words(text: str) -> list[str]:
    return WORD.findall(text.lower())


def grams(word: str, size: int) -> list[str]:
    edged = f"^{word}$"
    return [edged[i : i + size] for i in range(len(edged) - size + 1)]


def _counts(of):
    """Counts by language of what ``of`` makes of a batch's rows, added up for each batch."""

    def count(batches):
        for batch in batches:
            found: dict[str, Counter] = {}
            for lang, text, n in zip(*(batch.column(c).to_pylist() for c in ("lang", "text", "n"))):
                own = found.setdefault(lang, Counter())
                for token in of(text):
                    own[token] += n
            rows = [(lang, token, n) for lang, own in found.items() for token, n in own.items()]
            for i in range(0, len(rows), 50_000):
                part = zip(*rows[i : i + 50_000])
                yield pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(part, (pa.string(), pa.string(), pa.int64()))], ["lang", "token", "n"])

    return tidied(count)


def _all_grams(word: str) -> list[str]:
    return [g for k in range(1, LONGEST + 1) for g in grams(word, k)]


def fit(labelled: DataFrame, most_bytes: int = 16 << 20, least_count: int = 2) -> bytes:
    """A packed model (see ``Model``) from (doc_id, text, lang) rows."""
    rows = labelled.filter("text is not null and lang is not null").select("doc_id", "text", "lang")
    total = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    if total > most_bytes:
        rows = rows.filter(F.pmod(F.xxhash64(F.lit("sample"), "doc_id", "text"), F.lit(1 << 30)) < int(most_bytes / total * (1 << 30)))
    seen = rows.select("lang", "text", F.lit(1).cast("long").alias("n")).mapInArrow(_counts(words), COUNTS)
    seen = seen.groupBy("lang", "token").agg(F.sum("n").alias("n"))
    parts = seen.select("lang", F.col("token").alias("text"), "n").mapInArrow(_counts(_all_grams), COUNTS)
    return Model.pack(_gathered(seen, least_count), _gathered(parts, least_count))


def _gathered(counted: DataFrame, least_count: int) -> pa.Table:
    """(token, langs, ns) of the tokens with ``least_count`` over all languages; no more than the sample has."""
    per = counted.groupBy("token", "lang").agg(F.sum("n").alias("n"))
    per = per.groupBy("token").agg(F.sum("n").alias("all"), F.collect_list("lang").alias("langs"), F.collect_list("n").alias("ns"))
    return per.filter(F.col("all") >= least_count).select("token", "langs", "ns").orderBy("token").toArrow()


class Model:
    """Log frequencies by language of words and n-grams; rows of a matrix behind a dictionary of tokens."""

    def __init__(self, packed: bytes):
        table = pa.ipc.open_stream(pa.py_buffer(packed)).read_all()
        meta = table.schema.metadata
        self.langs = [x for x in meta[b"langs"].decode().split("\x00") if x]
        wide = len(self.langs)
        self.shares = np.frombuffer(meta[b"shares"], np.float64)
        self.rows = np.frombuffer(b"".join(table.column("logs").to_pylist()), np.float64).reshape(-1, max(wide, 1))
        tokens, self.n_words = table.column("token").to_pylist(), int(meta[b"words"])
        self.words = {t: i for i, t in enumerate(tokens[: self.n_words])}
        self.grams = {t: i for i, t in enumerate(tokens[self.n_words :], self.n_words)}
        self.unseen: dict[str, np.ndarray] = {}
        self.none = np.zeros(wide)

    @staticmethod
    def pack(word_counts: pa.Table, gram_counts: pa.Table) -> bytes:
        langs = sorted(set(word_counts.column("langs").combine_chunks().flatten().unique().to_pylist()))
        if len(langs) > MOST_LANGUAGES:
            raise ValueError(f"{len(langs)} languages in the sample")
        at = pa.array(langs, pa.string())
        logs, tokens, shares = [], [], np.zeros(len(langs))
        for table in (word_counts, gram_counts):
            n = np.zeros((table.num_rows, len(langs)))
            lists = table.column("langs").combine_chunks()
            row = np.repeat(np.arange(table.num_rows), np.diff(lists.offsets.to_numpy()) if table.num_rows else np.zeros(0, int))
            place = pa.compute.index_in(lists.flatten(), at)
            known = pa.compute.is_valid(place).to_numpy(zero_copy_only=False)
            counts = table.column("ns").combine_chunks().flatten().to_numpy()
            n[row[known], place.drop_null().to_numpy()] = counts[known]
            if table is word_counts:
                shares = n.sum(axis=0) / max(1.0, n.sum())
            logs.append(np.log(n + 0.5) - np.log(n.sum(axis=0) + 0.5 * max(1, len(n))))
            tokens += table.column("token").to_pylist()
        rows = np.concatenate(logs)
        meta = {"langs": "\x00".join(langs), "shares": shares.tobytes(), "words": str(word_counts.num_rows)}
        made = pa.table({"token": pa.array(tokens, pa.string()), "logs": pa.array([r.tobytes() for r in rows], pa.binary())}).replace_schema_metadata(meta)
        sink = pa.BufferOutputStream()
        with pa.ipc.new_stream(sink, made.schema) as out:
            out.write_table(made)
        return sink.getvalue().to_pybytes()

    def backoff(self, word: str) -> np.ndarray:
        for k in range(min(LONGEST, len(word) + 2), 0, -1):
            found = [i for g in grams(word, k) if (i := self.grams.get(g)) is not None]
            if found:
                return self.rows[found].mean(axis=0)
        return self.none

    def _unseen(self, word: str) -> np.ndarray:
        made = self.unseen.get(word)
        if made is None:
            if len(self.unseen) >= MOST_UNSEEN:
                self.unseen.clear()
            made = self.unseen[word] = self.backoff(word)
        return made

    def predict(self, text: str | None) -> tuple[str, float]:
        if text is None or not self.langs:
            return "und", 0.0
        tokens = Counter(words(text))
        if not any(c.isalpha() for w in tokens for c in w):
            return "und", 0.0
        known = [(i, n) for w, n in tokens.items() if (i := self.words.get(w)) is not None]
        total = np.zeros(len(self.langs))
        if known:
            at, n = zip(*known)
            total += np.array(n, float) @ self.rows[list(at)]
        if len(known) < len(tokens):
            rest = [(self._unseen(w), n) for w, n in tokens.items() if w not in self.words]
            rows, n = zip(*rest)
            total += np.array(n, float) @ np.array(rows)
        if not total.any():
            best = int(np.argmax(self.shares))
            return self.langs[best], float(self.shares[best])
        best = int(np.argmax(total))
        return self.langs[best], float(1 / np.exp(total - total[best]).sum())


def _shared(docs: DataFrame, packed: bytes):
    """The model's broadcast, and the key by which workers hold it, with its remembered words, from task to task."""
    return docs.sparkSession.sparkContext.broadcast(packed), ("language", hashlib.sha256(packed).hexdigest())


def keep_identified(docs: DataFrame, model: bytes, least: float) -> DataFrame:
    """The rows of ``docs``, all columns as they are, whose language is found with a score of ``least`` or more."""
    shared, holds = _shared(docs, model)

    def keep(batches):
        scorer = kept(holds, lambda: Model(shared.value))
        for batch in batches:
            made = [scorer.predict(t) for t in values(batch.column("text"))]
            yield batch.filter(pa.array([p != "und" and s >= least for p, s in made], pa.bool_()))

    return docs.mapInArrow(tidied(keep, holds), docs.schema)


def predict(docs: DataFrame, model: bytes, held: Column) -> DataFrame:
    """(doc_id, held_out, lang_pred, score) of each row."""
    shared, holds = _shared(docs, model)

    def one_batch(batches):
        scorer = kept(holds, lambda: Model(shared.value))
        for batch in batches:
            made = [scorer.predict(t) for t in values(batch.column("text"))]
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("held"), pa.array([m[0] for m in made], pa.string()), pa.array([m[1] for m in made], pa.float64())],
                ["doc_id", "held_out", "lang_pred", "score"],
            )

    return docs.select("doc_id", held.alias("held"), "text").mapInArrow(tidied(one_batch, holds), RESULT)


def identify(docs: DataFrame, folds: int = 3, held_fold: int = 1, **bounds) -> DataFrame:
    held = fold(F.col("doc_id"), folds) == held_fold
    return predict(docs, fit(docs.filter(~held), **bounds), held)
