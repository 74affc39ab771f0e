"""Katz backoff scores of any order, with Good-Turing discounts and exactly normalised backoff weights.

Texts are read once: each task cuts its rows into groups of a few MB and writes their tokens as numbers, with one entry for each
different word. From then on only numbers move. The model's tables, one for each order, lie in ranges of hashed keys and are
written to the shared folder (``tables``); groups consult them order by order (see ``packed``): for the counts of their words, then of
their bigrams, and so on, and for each history the integers that fix its discounted mass and backoff weight. A group sends a
range what it has for it, and nothing where it has nothing, so rows grow with the distinct n-grams of groups. All integers add
up exactly; the parts of a frequent history, which is split by follower over several ranges, are simply summed by the group.

P(w|h) = s(h) d(c) c/C(h) if the n-gram was seen c > 0 times, else a(h) P(w|h') with the history h' that lacks the first word, and
P(w|h') too where h was never seen; so each token is evaluated recursively down to the unigram model (c+0.5)/(N+0.5(V+1)),
which sums to 1 with one class for all unknown words. d is Good-Turing's for counts up to CUT, found for each order, and 1 beyond;
a(h) makes the sum over all w exactly 1. Where discounts free less than 1/(C(h)+1), that much is freed by scaling (s < 1); where
counts of counts give no valid discount for a count, d is 1 for it, so that only the scaling frees mass. A text starts after an end
token; its first word has that as its history, later ones up to ``order`` - 1 tokens back to it.

Words and n-grams are named by exact numbers, (range, rank in it); only words themselves go by 64-bit hashes. Edge cases: null text is empty and has one token, its
end; a null id is held out by the hash of the empty text; repeated rows count and are scored each; without training rows every
token has the unknown word's share. A very long text is whole in one group. Only doc_id and text are read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestspark.functions.session import cut, released
from nestspark.llm.packed import (
    U64, bits_for, by_range, deltas, flat, mixed, planes, raw_planes, raw_unplanes, squeeze, tidied, undeltas, unplanes, unsqueeze, words,
)

END = U64(0x1B873593CC9E2D51)
CUT = 5
PART = 1 << 20  # a history with more tokens than this is split by follower; each part has a name of its own
PART_BITS = 10
STATS = 2 * CUT + 1  # by history: followers by count up to CUT and in all, then followers by count of the shorter n-gram
COLUMNS = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
#: kind: "group", "ask", "answer", or "table" (a range of the model); ``order`` is that of the n-grams.
ROWS = "kind string, order int, g long, bucket int, n1 long, n2 long, n3 long, n4 long, n5 long, n6 long, a binary, b binary, c binary, d binary"
_KINDS = {"string": pa.string(), "int": pa.int32(), "long": pa.int64(), "binary": pa.binary(), "double": pa.float64(), "boolean": pa.bool_()}


def _schema(ddl: str) -> pa.Schema:
    return pa.schema([(n, _KINDS[t]) for n, t in (f.split() for f in ddl.split(", "))])


def _row(kind: str, order: int, g: int, bucket: int, numbers=(), *blobs) -> tuple:
    return (kind, order, g, bucket, *[*map(int, numbers), *[0] * 6][:6], *[*blobs, None, None, None, None][:4])


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    schema = _schema(ROWS)
    return pa.RecordBatch.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*rows) if rows else [[]] * len(schema), schema)], schema=schema)


def _table(rows: list[tuple]) -> pa.Table:
    return pa.Table.from_batches([_batch(rows)])


def _grouped(bits: int, group_bytes: int):
    """Groups of rows as numbers, and what they ask of the unigram table."""

    def one(g: int, batches: list[pa.RecordBatch]) -> pa.RecordBatch:
        table = pa.Table.from_batches(batches)
        data, offsets = flat(table.column("text"))
        h, _, _, row = words(data, offsets)
        n = len(offsets) - 1
        tokens = np.full(len(h) + n, END, U64)
        tokens[np.arange(len(h)) + row] = h
        lengths = np.bincount(row, minlength=n) + 1
        held = table.column("held").to_numpy(zero_copy_only=False).astype(bool)
        keys, word = np.unique(tokens, return_inverse=True)
        train = np.bincount(word[~np.repeat(held, lengths)], minlength=len(keys)).astype(np.uint32)
        ids = table.column("doc_id").combine_chunks()
        docs = planes(ids.fill_null(0).to_numpy()) + np.packbits(ids.is_null().to_numpy(zero_copy_only=False)).tobytes()
        end = int(np.searchsorted(keys, END))
        rows = [_row("group", 0, g, 0, (n, len(word), len(keys), end, len(docs) - (n + 7) // 8), planes(word.astype(np.uint32)), planes(lengths.astype(np.uint32)), np.packbits(held).tobytes(), docs)]
        rows += [_row("ask", 1, g, k, (b - a,), deltas(keys[a:b]), planes(train[a:b])) for k, a, b in by_range(keys, bits)]
        return _batch(rows)

    def group(batches):
        task = TaskContext.get()
        part, nth, held, size = task.partitionId() if task else 0, 0, [], 0
        for batch in batches:
            lengths = pa.compute.fill_null(pa.compute.binary_length(batch.column("text")), 0).to_pylist()
            a = 0
            for i, n in enumerate(lengths):
                size += n
                if size >= group_bytes:
                    yield one(part << 24 | nth, [*held, batch.slice(a, i + 1 - a)])
                    held, size, nth, a = [], 0, nth + 1, i + 1
            if a < batch.num_rows:
                held.append(batch.slice(a))
        if held:
            yield one(part << 24 | nth, held)

    return group


def _answer_words(table: pa.Table) -> pa.Table:
    """Per block: the training count and the rank (among training words) of each word asked for; and the range's own table."""
    blocks = [undeltas(x) for x in table.column("a").to_pylist()]
    counts = [unplanes(x, np.uint32) for x in table.column("b").to_pylist()]
    keys, at = np.unique(np.concatenate(blocks), return_inverse=True)
    total = np.bincount(at, np.concatenate(counts), len(keys)).astype(np.int64)
    seen = total > 0
    rank = np.zeros(len(keys), np.uint32)  # frequent words have small numbers, which take few bytes
    rank[np.lexsort((keys, -total))[: seen.sum()]] = np.arange(seen.sum())
    bucket = table.column("bucket")[0].as_py()
    rows, i = [_row("table", 1, 0, bucket, (total.sum(), seen.sum()), deltas(keys[seen]), planes(total[seen].astype(np.uint64)))], 0
    for g, block in zip(table.column("g").to_pylist(), blocks):
        own = at[i : i + len(block)]
        rows.append(_row("answer", 1, g, bucket, (), planes(total[own].astype(np.uint64)), planes(rank[own])))
        i += len(block)
    return _table(rows)


class _Level:
    """The different n-grams of a group, of one order: history and shorter n-gram (numbers of the order below), follower."""

    def __init__(self, history, word, lower, of, train):
        self.history, self.word, self.lower, self.of, self.train = history, word, lower, of, train
        self.total = self.name = self.stats = None  # once answered: counts in the corpus, names as histories, by history


class _Group:
    """What a group knows after some consultations: levels 1 to ``known``, and the n-grams up to level ``last``."""

    def __init__(self, own: dict, answers: list[dict], known: int, last: int):
        n, tokens, self.size, self.end, cut_ = (own[f"n{k}"] for k in range(1, 6))
        self.word = unplanes(own["a"], np.uint32).astype(np.int64)
        self.lengths = unplanes(own["b"], np.uint32).astype(np.int64)
        self.held = np.unpackbits(np.frombuffer(own["c"], np.uint8), count=n).astype(bool)
        self.ids, self.no_id = unplanes(own["d"][:cut_], np.int64), np.unpackbits(np.frombuffer(own["d"][cut_:], np.uint8), count=n).astype(bool)
        self.learns = ~np.repeat(self.held, self.lengths)
        starts = np.cumsum(self.lengths) - self.lengths
        self.place = np.arange(tokens) - np.repeat(starts, self.lengths)
        by_order: dict[int, list] = {}
        for r in answers:
            by_order.setdefault(r["order"], []).append(r)
        got = sorted(by_order.get(1, []), key=lambda r: r["bucket"])
        one = _Level(None, np.arange(self.size), None, self.word, None)
        one.total = np.concatenate([unplanes(r["a"], np.uint64) for r in got]).astype(np.int64)
        one.name = np.concatenate([(U64(r["bucket"]) << U64(32)) | unplanes(r["b"], np.uint32).astype(U64) for r in got])
        self.levels = [None, one]
        for order in range(2, last + 1):
            self._next()
            if order <= known:
                self._take(order, sorted(by_order.get(order, []), key=lambda r: r["bucket"]))

    def _next(self) -> None:
        """The n-grams of the next order, of the tokens that have as many before them in their text (the end token in front counts)."""
        order, below = len(self.levels), self.levels[-1]
        at = np.flatnonzero(self.place >= order - 2)
        before = np.where(self.place[at] > 0, below.of[at - 1], self.end) if order == 2 else below.of[at - 1]
        pair, of = np.unique(before * self.size + self.word[at], return_inverse=True)
        lower = np.zeros(len(pair), np.int64)
        lower[of] = below.of[at]
        all_of = np.full(len(self.word), -1, np.int64)
        all_of[at] = of
        train = np.bincount(of[self.learns[at]], minlength=len(pair))
        self.levels.append(_Level(pair // self.size, pair % self.size, lower, all_of, train))

    def asked(self, order: int, bits: int):
        """What can have a count: n-grams whose history and shorter n-gram have one, in the order they are asked for, sorted by
        (range, part of a history, follower); all parts of all histories that tokens have are asked for, with followers or without."""
        level, below, name = self.levels[order], self.levels[order - 1], self.levels[1].name
        some = np.flatnonzero((below.total[level.history] > 0) & (below.total[level.lower] > 0))
        parts = np.minimum(1 + below.total // PART, (1 << PART_BITS) - 1)
        met = np.unique(level.history)
        met = met[below.total[met] > 0]
        h = np.repeat(met, parts[met])
        part = np.arange(len(h)) - np.repeat(np.cumsum(parts[met]) - parts[met], parts[met])
        key = below.name[h] << U64(PART_BITS) | part.astype(U64)
        bucket = (mixed(key) >> U64(64 - bits)).astype(np.int64) if bits else np.zeros(len(key), np.int64)
        rank = np.lexsort((key, bucket))
        # Each n-gram's place among the parts of histories in that order.
        first = np.zeros(len(below.total), np.int64)
        first[met] = np.cumsum(parts[met]) - parts[met]
        back = np.empty(len(rank), np.int64)
        back[rank] = np.arange(len(rank))
        hist, word = level.history[some], name[level.word[some]]
        at = first[hist]
        split = np.flatnonzero(parts[hist] > 1)
        at[split] += (mixed(word[split]) % parts[hist[split]].astype(U64)).astype(np.int64)
        at = back[at] if len(back) else at
        sort = np.lexsort((word, at))
        followers = np.bincount(at, minlength=len(rank))
        h, key, bucket = h[rank], key[rank], bucket[rank]
        edges = np.flatnonzero(np.diff(bucket, prepend=-1))
        cuts = [(int(bucket[a]), a, b) for a, b in zip(edges.tolist(), [*edges[1:].tolist(), len(bucket)])]
        return some[sort], h, key, followers, cuts, np.concatenate(([0], np.cumsum(followers)))

    def ask(self, order: int, bits: int, g: int) -> list[tuple]:
        level, below, name = self.levels[order], self.levels[order - 1], self.levels[1].name
        some, _, parts, followers, cuts, first = self.asked(order, bits)
        low, train, word = below.total[level.lower[some]], level.train[some], name[level.word[some]]
        rows = []
        for bucket, a, b in cuts:
            i, j = first[a], first[b]
            blob = squeeze(b"".join((raw_planes(followers[a:b].astype(np.uint32)), raw_planes(train[i:j].astype(np.uint32)), raw_planes(low[i:j].astype(np.uint64)))))
            rows.append(_row("ask", order, g, bucket, (b - a, j - i), deltas(parts[a:b]), planes(word[i:j]), blob))
        return rows

    def _take(self, order: int, got: list[dict]) -> None:
        level, below = self.levels[order], self.levels[order - 1]
        # Cuts don't depend on their number's bits but on those used in asking, which the answers tell.
        some, h, _, _, cuts, first = self.asked(order, got[0]["n3"] if got else 0)
        level.total = np.zeros(len(level.word), np.int64)
        level.name = np.zeros(len(level.word), U64)
        columns: list[list] = [[] for _ in range(STATS + 1)]
        for (_, a, b), r in zip(cuts, got):
            own = some[first[a] : first[b]]
            level.total[own] = unplanes(r["a"], np.uint32)
            level.name[own] = U64(r["bucket"]) << U64(32) | undeltas(r["c"], np.uint32).astype(U64)
            m, stat = b - a, unsqueeze(r["b"])
            for s in range(STATS):
                columns[s].append(raw_unplanes(stat[4 * m * s : 4 * m * (s + 1)], np.uint32))
            columns[STATS].append(raw_unplanes(stat[4 * m * STATS :], np.uint64))
        # Parts of one history add up; the sums are integers that doubles hold.
        level.stats = [np.bincount(h, np.concatenate(c), len(below.total)).astype(np.int64) if c else np.zeros(len(below.total), np.int64) for c in columns]

    def probabilities(self, kinds: dict[int, list[int]], n: int, v: int) -> tuple[np.ndarray, np.ndarray]:
        """(of each word, of each token by its longest n-gram)."""
        bottom = n + 0.5 * (v + 1)
        one = self.levels[1]
        p = uni = (one.total + 0.5) / bottom
        out = uni[self.word]
        d_low, scale_low = None, None
        for order in range(2, len(self.levels)):
            level, below = self.levels[order], self.levels[order - 1]
            d = discounts(np.array(kinds[order]))
            history = np.maximum(below.total, 1).astype(float)
            freed = sum(level.stats[r - 1] * r * (1 - d[r]) for r in range(1, CUT + 1)) / history
            free = np.maximum(freed, 1 / (history + 1))
            scale = (1 - free) / (1 - freed)
            if order == 2:  # the shorter n-gram's probability is the unigram model's
                seen = (level.stats[STATS] + 0.5 * level.stats[CUT]) / bottom
            else:  # it is a seen n-gram's, of the history without its first word
                mass = sum(level.stats[CUT + r] * r * d_low[r] for r in range(1, CUT + 1)) + level.stats[STATS]
                suffix = below.lower
                seen = scale_low[suffix] * mass / np.maximum(self.levels[order - 2].total[suffix], 1)
            weight = free / (1 - seen)
            h, c = level.history, level.total
            p = np.where(c > 0, scale[h] * d[np.where(c <= CUT, c, 0)] * c / history[h], np.where(below.total[h] > 0, weight[h], 1.0) * p[level.lower])
            at = np.flatnonzero(level.of >= 0)
            out[at] = p[level.of[at]]
            d_low, scale_low = d, scale
        return uni, out


def _answer_grams(order: int, bits: int):
    def answer(table: pa.Table) -> pa.Table:
        """Per block: each n-gram's count, and each history part's integers; and the range's own table."""
        rows = table.select(["g", "bucket", "n1", "n2", "a", "b", "c"]).to_pylist()
        hs, ws, nv, train, low = [], [], [], [], []
        for r in rows:
            m, k, blob = r["n1"], r["n2"], unsqueeze(r["c"])
            hs.append(undeltas(r["a"]))
            ws.append(unplanes(r["b"], U64))
            nv.append(raw_unplanes(blob[: 4 * m], np.uint32).astype(np.int64))
            train.append(raw_unplanes(blob[4 * m : 4 * (m + k)], np.uint32))
            low.append(raw_unplanes(blob[4 * (m + k) :], np.uint64).astype(np.int64))
        histories, h_at = np.unique(np.concatenate(hs), return_inverse=True)
        followers, w_at = np.unique(np.concatenate(ws), return_inverse=True)
        wide = max(1, len(followers))
        pairs, at = np.unique(np.repeat(h_at, np.concatenate(nv)) * wide + w_at, return_inverse=True)
        total = np.bincount(at, np.concatenate(train), len(pairs)).astype(np.int64)
        number = np.maximum(np.cumsum(total > 0) - 1, 0).astype(np.uint32)
        shorter = np.zeros(len(pairs), np.int64)
        shorter[at] = np.concatenate(low)
        real = np.flatnonzero(total > 0)
        h, c, c_low, size = pairs[real] // wide, total[real], shorter[real], len(histories)
        stats = [np.bincount(h[c == r], minlength=size) for r in range(1, CUT + 1)] + [np.bincount(h, minlength=size)]
        if order == 2:
            stats += [np.zeros(size, np.int64)] * CUT
            sums = np.bincount(h, c_low, size)
        else:
            stats += [np.bincount(h[c_low == r], minlength=size) for r in range(1, CUT + 1)]
            sums = np.bincount(h, np.where(c_low > CUT, c_low, 0), size)
        kinds = np.bincount(np.minimum(c, CUT + 2), minlength=CUT + 3)[1 : CUT + 2]
        bucket = rows[0]["bucket"]
        lengths = np.bincount(h, minlength=size)
        counts = squeeze(raw_planes(lengths[lengths > 0].astype(np.uint32)) + raw_planes(c.astype(np.uint32)))
        out = [_row("table", order, 0, bucket, kinds, deltas(histories[lengths > 0]), planes(followers[pairs[real] % wide]), counts)]
        i = j = 0
        for r, own_h, own_w in zip(rows, hs, ws):
            mine = h_at[i : i + len(own_h)]
            stat = squeeze(b"".join(raw_planes(s[mine].astype(np.uint32)) for s in stats) + raw_planes(sums[mine].astype(np.uint64)))
            out.append(_row("answer", order, r["g"], bucket, (0, 0, bits), planes(total[at[j : j + len(own_w)]].astype(np.uint32)), stat, deltas(number[at[j : j + len(own_w)]])))
            i, j = i + len(own_h), j + len(own_w)
        return _table(out)

    return answer


def _ask_grams(order: int, bits: int):
    def ask(own: pa.Table, answers: pa.Table) -> pa.Table:
        (group,) = own.to_pylist()
        return _table(_Group(group, answers.to_pylist(), order - 1, order).ask(order, bits, group["g"]))

    return ask


def discounts(kinds: np.ndarray) -> np.ndarray:
    """Good-Turing ratios for counts 1..CUT from the numbers of n-grams seen 1..CUT+1 times."""
    d = np.ones(CUT + 1)
    if kinds[0] <= 0:
        return d
    a = (CUT + 1) * kinds[CUT] / kinds[0]
    for r in range(1, CUT + 1):
        if kinds[r - 1] > 0 and kinds[r] > 0 and a < 1:
            x = ((r + 1) * kinds[r] / (r * kinds[r - 1]) - a) / (1 - a)
            if 0 < x <= 1:
                d[r] = x
    return d


def _score(order: int, kinds: dict[int, list[int]], n: int, v: int):
    def score(own: pa.Table, answers: pa.Table) -> pa.Table:
        (group,) = own.to_pylist()
        x = _Group(group, answers.to_pylist(), order, order)
        uni, p = x.probabilities(kinds, n, v)
        starts = np.cumsum(x.lengths) - x.lengths
        known = x.levels[1].total[x.word] > 0
        return pa.table({
            "doc_id": pa.array(x.ids, mask=x.no_id),
            "held_out": pa.array(x.held),
            "n_tokens": pa.array(x.lengths),
            "n_known": pa.array(np.add.reduceat(known.astype(np.int64), starts)),
            "train_tokens": pa.array(np.full(len(starts), n, np.int64)),
            "base_score": pa.array(np.add.reduceat(np.log10(uni)[x.word], starts)),
            "score": pa.array(np.add.reduceat(np.log10(p), starts)),
        })

    return score


class Katz:
    """A model trained on all rows but those held out, and the groups of rows that it can score."""

    def __init__(self, docs: DataFrame, order: int = 3, folds: int = 5, held_fold: int = 1, group_bytes: int = 4 << 20, range_bytes: int = 16 << 20):
        if order < 2:
            raise ValueError("the order is 2 at least")
        fold = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % folds
        rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), (fold == held_fold).alias("held"), "text")
        total = rows.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
        words_bits, bits = bits_for(total, 2 * range_bytes), bits_for(total, range_bytes)
        spark = docs.sparkSession
        made = cut(rows.mapInArrow(tidied(_grouped(words_bits, group_bytes)), ROWS))
        self.order, self.kinds = order, {}
        found = cut(made.filter("kind = 'ask'").groupBy("bucket").applyInArrow(_answer_words, ROWS))
        self.groups = cut(made.filter("kind = 'group'"))  # what was asked is not needed any more
        del made
        released(spark, 4)
        self.n, self.v = found.filter("kind = 'table'").agg(F.coalesce(F.sum("n1"), F.lit(0)), F.coalesce(F.sum("n2"), F.lit(0))).first()
        self.rows = found
        for n in range(2, order + 1):
            found = cut(self._with_answers(_ask_grams(n, bits), ROWS).groupBy("bucket").applyInArrow(_answer_grams(n, bits), ROWS))
            released(spark, 4)
            sums = [F.coalesce(F.sum(f"n{k}"), F.lit(0)) for k in range(1, CUT + 2)]
            self.kinds[n] = list(found.filter("kind = 'table'").agg(*sums).first())
            self.rows = self.rows.unionAll(found)

    def _with_answers(self, work, schema: str) -> DataFrame:
        answers = self.rows.filter("kind = 'answer'")
        return self.groups.groupBy("g").cogroup(answers.groupBy("g")).applyInArrow(work, schema)

    def tables(self) -> DataFrame:
        """The stored model: (order, bucket, ...) rows, one for each range: histories, followers, and numbers of followers with counts; words and counts for order 1."""
        return self.rows.filter("kind = 'table'").select("order", "bucket", "n1", "n2", "n3", "n4", "n5", "n6", "a", "b", "c")

    def scores(self) -> DataFrame:
        return self._with_answers(_score(self.order, self.kinds, self.n, self.v), COLUMNS)


def katz_scores(docs: DataFrame, **how) -> DataFrame:
    """Scores all texts by a model of those whose crc32(doc_id) mod ``folds`` is not ``held_fold``."""
    return Katz(docs, **how).scores()
