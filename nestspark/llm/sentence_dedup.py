"""Substring dedup by sliding sentence spans.

Texts are cut into sentences: behind a mark of MARKS before white space, behind a mark of WIDE_MARKS, and behind line feeds.
A sentence of more than ``longest`` words is cut further by content, behind words whose hash says so, so that copies of a
passage without marks are cut alike. From each sentence a span runs over the next ones until it has ``sentences`` of them and
``least_words`` words; its words, A-Z lower-cased, are hashed to 96 bits. Spans are joined over the whole corpus, and all
sentences covered by a repeated span go, except at the first place of that span. A word of more than 16 bytes counts as
one for each 16 begun, so that scripts without spaces have words, too.

Places are in order of doc_id (null last), hash of the text, group, row and position, so each span has one first place
whatever ids rows share. Groups of documents consult the owner of each hash range (``packed``): a span is asked for once a
group, with its least place there. Spans that differ are taken for one only if their 96 bits clash.

Edge cases: null and empty texts have no sentences; texts too short for one span stay whole, null as the empty text; a row
that comes again keeps no place of its own. Very long texts are in one group whole. Other columns are ignored; empty
tables give empty results.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from nestspark.llm.packed import U64, bits_for, by_range, deltas, flat, in_groups, mixed, planes, powers, undeltas, unplanes, words

MARKS = b".!?;"
WIDE_MARKS = "。！？…؟।"
ONE_IN = 6  # of the words of a long sentence, so many end a part of it
LAST = np.iinfo(np.int64).max
ASK = "g int, bucket int, keys binary, checks binary, twice binary, ids binary, ties binary"
ANSWER = "g int, bucket int, again binary, mine binary"
RESULT = "doc_id long, n_sentences long, n_removed long, n_spans long, removed array<struct<first:int,length:int>>, text string"
_MARK = np.zeros(256, bool)
_MARK[list(MARKS)] = True
_WHITE = np.zeros(256, bool)
_WHITE[[9, 10, 11, 12, 13, 32]] = True


def _wide_ends(data: np.ndarray) -> np.ndarray:
    """Flags of the last bytes of wide marks."""
    out = np.zeros(len(data), bool)
    for mark in WIDE_MARKS:
        code = np.frombuffer(mark.encode(), np.uint8)
        n = len(data) - len(code) + 1
        if n > 0:
            hit = data[:n] == code[0]
            for k in range(1, len(code)):
                hit &= data[k : k + n] == code[k]
            out[len(code) - 1 :] |= hit
    return out


class _Spans:
    """Sentences and spans of a group: spans are (first sentence, last sentence, key)."""

    def __init__(self, docs: pa.Table, sentences: int, least_words: int, longest: int):
        self.data, self.offsets = flat(docs.column("text"))
        ids = docs.column("doc_id").to_pylist()
        self.ids = np.array([LAST if i is None else i for i in ids], np.int64)
        self.ties = np.zeros(len(ids), U64)
        z = np.zeros(0, np.int64)
        self.begin = self.end = self.row = self.span = self.until = z
        self.key, self.check = np.zeros(0, U64), np.zeros(0, np.uint32)
        if not len(self.data):
            return
        wide = _wide_ends(self.data) if (self.data > 127).any() else np.zeros(len(self.data), bool)
        h, a, b, row = words(self.data, self.offsets, breaks=wide)
        if not len(h):
            return
        after = np.append(_WHITE[self.data[1:]], True)
        stops = np.cumsum((_MARK[self.data] & after) | (self.data == 10) | wide)
        # Words open a sentence if a stop lies between them and the word before, or a new text starts.
        opens = np.append(True, (row[1:] != row[:-1]) | (stops[a[1:] - 1] > np.where(a[:-1] > 0, stops[a[:-1] - 1], 0)))
        weight = np.concatenate(([0], np.cumsum(1 + (b - a - 1) // 16)))
        first = np.flatnonzero(opens)
        last = np.append(first[1:], len(h))
        long = np.repeat(weight[last] - weight[first] > longest, last - first)
        opens[1:] |= long[1:] & (h[:-1] % U64(ONE_IN) == 0)
        first = np.flatnonzero(opens)
        last = np.append(first[1:], len(h))
        self.begin, self.row = a[first], row[first]
        nxt = np.append(self.begin[1:], self.offsets[-1])
        self.end = np.minimum(nxt, self.offsets[1:][self.row])  # white space behind a sentence is its own
        up, down = powers(len(h) + 1)
        p = np.concatenate(([U64(0)], np.cumsum(h * up[: len(h)])))
        p2 = np.concatenate(([U64(0)], np.cumsum(mixed(h ^ U64(0xA0761D6478BD642F)) * up[: len(h)])))
        n = np.bincount(row, minlength=len(ids))
        to = np.cumsum(n)
        self.ties = mixed((p[to] - p[to - n]) * down[to - n] + np.diff(self.offsets).astype(U64))
        i = np.arange(len(first))
        j = np.maximum(i + sentences - 1, np.searchsorted(weight[last], weight[first] + least_words))
        fits = np.flatnonzero(j < len(first))
        fits = fits[self.row[j[fits]] == self.row[fits]]
        self.span, self.until = fits, j[fits]
        f, l = first[fits], last[self.until]
        self.key = mixed((p[l] - p[f]) * down[f] + (l - f).astype(U64))
        self.check = (mixed((p2[l] - p2[f]) * down[f]) >> U64(32)).astype(np.uint32)

    def asked(self):
        """(keys, checks, at two places at least, least ids and ties; order of spans, number of each span's key in that order)."""
        own = self.row[self.span]
        order = np.lexsort((self.ties[own], self.ids[own], self.check, self.key))
        k, c = self.key[order], self.check[order]
        new = np.append(True, (k[1:] != k[:-1]) | (c[1:] != c[:-1])) if len(k) else np.zeros(0, bool)
        at = np.flatnonzero(new)
        least = own[order[at]]
        return k[at], c[at], np.diff(np.append(at, len(k))) > 1, self.ids[least], self.ties[least], order, np.cumsum(new) - 1


def _ask(bits: int, *how):
    def ask(docs: pa.Table) -> pa.Table:
        g = docs.column("g")[0].as_py()
        keys, checks, twice, ids, ties, _, _ = _Spans(docs, *how).asked()
        rows = [
            (g, k, deltas(keys[a:b]), planes(checks[a:b]), np.packbits(twice[a:b]).tobytes(), planes(ids[a:b]), planes(ties[a:b]))
            for k, a, b in by_range(keys, bits)
        ]
        return _made(rows, ASK)

    return ask


def _made(rows: list, schema: str) -> pa.Table:
    kinds = {"int": pa.int32(), "binary": pa.binary()}
    fields = [f.split() for f in schema.split(", ")]
    return pa.table({n: pa.array([r[i] for r in rows], kinds[t]) for i, (n, t) in enumerate(fields)})


def _answer(table: pa.Table) -> pa.Table:
    """Per block: which spans are at two places at least, and which of these have their first place in the group that asks."""
    rows = table.to_pylist()
    keys = [undeltas(r["keys"]) for r in rows]
    sizes = np.array([len(k) for k in keys])
    join = lambda name, kind: np.concatenate([unplanes(r[name], kind) for r in rows])
    key, check, ids, ties = np.concatenate(keys), join("checks", np.uint32), join("ids", np.int64), join("ties", np.uint64)
    twice = np.concatenate([np.unpackbits(np.frombuffer(r["twice"], np.uint8), count=n) for r, n in zip(rows, sizes)])
    g = np.repeat([r["g"] for r in rows], sizes)
    order = np.lexsort((g, ties, ids, check, key))
    k, c = key[order], check[order]
    new = np.append(True, (k[1:] != k[:-1]) | (c[1:] != c[:-1])) if len(k) else np.zeros(0, bool)
    again, mine = np.zeros(len(key), bool), np.zeros(len(key), bool)
    again[order] = (np.bincount(np.cumsum(new) - 1, 1 + twice[order]) > 1)[np.cumsum(new) - 1] if len(k) else False
    mine[order] = new
    ends = np.cumsum(sizes)
    pack = lambda x, e, n: np.packbits(x[e - n : e]).tobytes()
    return _made([(r["g"], r["bucket"], pack(again, e, n), pack(mine, e, n)) for r, e, n in zip(rows, ends, sizes)], ANSWER)


def _clean(bits: int, *how):
    fields = pa.schema([
        ("doc_id", pa.int64()), ("n_sentences", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()),
        ("removed", pa.list_(pa.struct([("first", pa.int32()), ("length", pa.int32())]))), ("text", pa.string()),
    ])

    def clean(docs: pa.Table, answers: pa.Table) -> pa.Table:
        if not docs.num_rows:
            return fields.empty_table()
        x = _Spans(docs, *how)
        keys, *_, order, number = x.asked()
        again, mine = np.zeros(len(keys), bool), np.zeros(len(keys), bool)
        got = {r["bucket"]: r for r in answers.to_pylist()}
        for k, a, b in by_range(keys, bits):
            for out, name in ((again, "again"), (mine, "mine")):
                out[a:b] = np.unpackbits(np.frombuffer(got[k][name], np.uint8), count=b - a).astype(bool)
        # In order, spans of one key stand by place: the first of the group that has the first place stays.
        head = np.append(True, number[1:] != number[:-1]) if len(order) else np.zeros(0, bool)
        goes = again[number] & ~(head & mine[number])
        edge = np.zeros(len(x.begin) + 1, np.int64)
        np.add.at(edge, x.span[order[goes]], 1)
        np.add.at(edge, x.until[order[goes]] + 1, -1)
        gone = np.cumsum(edge[:-1]) > 0
        per = np.searchsorted(x.row, np.arange(docs.num_rows + 1))
        raw = x.data.tobytes()
        out = []
        for i, (doc_id, a, b) in enumerate(zip(docs.column("doc_id").to_pylist(), per[:-1].tolist(), per[1:].tolist())):
            from_, to = int(x.offsets[i]), int(x.offsets[i + 1])
            spans, kept, at = [], [], from_
            mask = gone[a:b]
            if mask.any():
                e = np.diff(np.concatenate(([0], mask.view(np.int8), [0])))
                for s, t in zip(np.flatnonzero(e == 1).tolist(), np.flatnonzero(e == -1).tolist()):
                    first, stop = int(x.begin[a + s]), int(x.end[a + t - 1])
                    kept.append(raw[at:first])
                    spans.append({"first": first - from_, "length": stop - first})
                    at = stop
            kept.append(raw[at:to])
            out.append((doc_id, b - a, int(mask.sum()), len(spans), spans, b"".join(kept).decode("utf-8", "replace")))
        return pa.Table.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*out), fields)], schema=fields)

    return clean


def sentence_dedup(
    docs: DataFrame, sentences: int = 2, least_words: int = 20, longest: int = 20, group_bytes: int = 4 << 20, range_bytes: int = 16 << 20
) -> DataFrame:
    """(doc_id, n_sentences, n_removed, n_spans, removed byte spans, text as kept) of each row."""
    grouped, total = in_groups(docs, ["doc_id", "text"], group_bytes)
    bits, how = bits_for(total, range_bytes), (sentences, least_words, longest)
    asked = grouped.groupBy("g").applyInArrow(_ask(bits, *how), ASK)
    found = asked.groupBy("bucket").applyInArrow(_answer, ANSWER)
    return grouped.groupBy("g").cogroup(found.groupBy("g")).applyInArrow(_clean(bits, *how), RESULT)
