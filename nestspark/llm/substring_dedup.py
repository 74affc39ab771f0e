"""Exact substring dedup over a corpus, by suffix arrays of shards.

A byte goes if it lies in a string of ``length`` bytes that also starts anywhere else. Every
window of that length is dealt to a shard by its least hashed GRAM-gram, so equal windows meet;
neighbouring windows with the same least gram travel as one stretch of bytes. Grams are counted in a first consultation:
stretches whose least gram occurs once in the corpus cannot repeat and stay at home. A gram with more than ``hot`` places
deals no windows: they go by their least gram that is not hot, so that what surrounds a common line is spread; windows
all of whose grams are hot go by the least of these, and are few different ones. A group of documents sends equal stretches once.

A shard's rows are streamed into files of the task's own scratch folder; equal stretches are found by hash, compared byte by
byte and kept once. The suffixes of those whose least gram is in another stretch, too, or twice in its own, are sorted by external
induced sorting with common prefixes (``induced``); a window repeats if it shares ``length`` bytes with a neighbour in that
order, or if its whole stretch came more than once. Beside the files a shard has some 20 bytes for each stretch in memory.

Edge cases: null text is empty; texts shorter than ``length`` stay whole; repeated rows repeat each
other; matches never cross documents, and same-document repeats count, overlapping ones too. Hash
clashes only cost time, never a wrong byte. Other columns are ignored; empty tables give empty results.
"""

from __future__ import annotations

import hashlib
import os
import tempfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from nestspark.llm.induced import Space, suffix_array
from nestspark.llm.packed import (
    U64, bits_for, by_range, deltas, flat, in_groups, mixed, planes, powers, prefix_hash, runs, undeltas, unplanes,
)

GRAM = 32
ASK = pa.schema([("g", pa.int32()), ("bucket", pa.int32()), ("keys", pa.binary()), ("places", pa.binary())])
ASK2 = pa.schema([(x, pa.int32()) for x in ("g", "bucket")] + [(x, pa.binary()) for x in ("bytes", "sizes", "keys", "twice", "inner")])
ANSWER = pa.schema([(x, pa.int32()) for x in ("kind", "g", "bucket")] + [(x, pa.binary()) for x in ("a", "b", "c")])


def ddl(schema: pa.Schema) -> str:
    kinds = {pa.int32(): "int", pa.int64(): "long", pa.binary(): "binary", pa.string(): "string", pa.bool_(): "boolean", pa.float64(): "double"}
    return ", ".join(f"{f.name} {kinds[f.type]}" for f in schema)


def _made(rows: list[tuple], schema: pa.Schema) -> pa.Table:
    return pa.Table.from_arrays([pa.array(list(c), f.type) for c, f in zip(zip(*rows) if rows else [[]] * len(schema), schema)], schema=schema)


def _sliding(x: np.ndarray, width: int, op) -> np.ndarray:
    """op over each x[i : i + width], by doubling the width."""
    have = 1
    while 2 * have <= width:
        x = op(x[:-have], x[have:])
        have *= 2
    more = width - have
    return op(x[: len(x) - more], x[more:]) if more else x


def _stretches(data: np.ndarray, offsets: np.ndarray, length: int, hot: np.ndarray | None = None):
    """(first byte, windows, key, dealt anew) of the stretches of some documents, and all grams that are a window's least.

    ``hot``: sorted keys of grams that deal no windows, unless a window has no other.
    """
    start, n, width = int(offsets[0]), int(offsets[-1] - offsets[0]), length - GRAM + 1
    z = np.zeros(0, np.int64)
    none = (z, z, np.zeros(0, U64), np.zeros(0, bool), np.zeros(0, U64))
    if n < length:
        return none
    p = prefix_hash(data[start : start + n])
    _, down = powers(n + 1)
    grams = mixed((p[GRAM:] - p[:-GRAM]) * down[: n - GRAM + 1])
    least = _sliding(grams, width, np.minimum)
    ends = np.repeat(offsets[1:] - start, np.diff(offsets))
    ok = np.arange(len(least)) + length <= ends[: len(least)]
    at = np.flatnonzero(ok)
    if not len(at):
        return none
    value, anew = least[at], np.zeros(len(at), bool)
    if hot is not None and len(hot):
        place = np.minimum(np.searchsorted(hot, mixed(grams)), len(hot) - 1)
        cool = np.where(hot[place] == mixed(grams), ~U64(0), grams)
        other = _sliding(cool, width, np.minimum)[at]
        anew = (other != value) & (other != ~U64(0))
        value = np.where(anew, other, value)
    i = np.flatnonzero(np.append(True, (at[1:] != at[:-1] + 1) | (value[1:] != value[:-1]) | (anew[1:] != anew[:-1])))
    # A gram is the least of a window if the greatest of the minima around it is itself.
    around = np.zeros(len(least) + 2 * (width - 1), U64)
    around[width - 1 : width - 1 + len(least)] = np.where(ok, least, U64(0))
    most = _sliding(around, width, np.maximum)
    return at[i] + start, np.diff(np.append(i, len(at))), mixed(value[i]), anew[i], grams[grams == most[: len(grams)]]


class _Stretches:
    """The stretches of a group of documents: first byte, number of windows, and key of the least gram."""

    def __init__(self, docs: pa.Table, length: int, answers: list[dict] | None = None):
        self.data, self.offsets = flat(docs.column("text"))
        self.length = length
        self._cut(None)
        self.keys, self.places = self.counted()
        if answers is not None:
            got = sorted((r for r in answers if r["kind"] == 1), key=lambda r: r["bucket"])
            bits = lambda c: np.concatenate([np.unpackbits(np.frombuffer(r[c], np.uint8), count=r["g2"]) for r in got]) if got else np.zeros(0)
            self.again, hot = bits("a"), self.keys[bits("c") > 0]
            if len(hot):
                self._cut(hot)

    def _cut(self, hot: np.ndarray | None) -> None:
        columns = [[], [], [], [], []]
        for i, j in runs(self.offsets, 1 << 17):  # so many bytes that arrays over them stay in cache
            for column, part in zip(columns, _stretches(self.data, self.offsets[i : j + 1], self.length, hot)):
                column.append(part)
        kinds = (np.int64, np.int64, U64, bool, U64)
        self.first, self.windows, self.key, self.anew, self.grams = (np.concatenate(x) if x else np.zeros(0, k) for x, k in zip(columns, kinds))

    def counted(self) -> tuple[np.ndarray, np.ndarray]:
        """Sorted keys of the least grams, and at how many places of this group each stands."""
        return np.unique(mixed(self.grams), return_counts=True)

    def asked(self, bits: int):
        """Different stretches that may repeat, by shard, in the order of their bytes: rows of a group may come in any order.

        Gives {shard: (numbers of contents, contents, keys, came twice, least gram may occur twice in it)}
        and keeps each live stretch's shard and number. Of windows that are dealt anew, all may repeat.
        """
        at = np.minimum(np.searchsorted(self.keys, self.key), max(0, len(self.keys) - 1))
        old = ~self.anew
        inside = self.places > np.bincount(at[old], minlength=len(self.keys))
        live = np.flatnonzero(self.anew | (self.again[at] > 0)) if len(self.key) else np.zeros(0, np.int64)
        shard = (self.key[live] >> U64(64 - bits)).astype(np.int64) if bits else np.zeros(len(live), np.int64)
        inner = (self.anew[live] | inside[at[live]]).tolist() if len(live) else []
        firsts, ends = self.first[live].tolist(), (self.first[live] + self.windows[live] + self.length - 1).tolist()
        self.live, number = live, np.zeros(len(live), np.int64)
        view = self.data.tobytes()
        shards: dict[int, tuple] = {}
        for i, (s, a, b, k) in enumerate(zip(shard.tolist(), firsts, ends, self.key[live].tolist())):
            got = shards.get(s)
            if got is None:
                got = shards[s] = ({}, [], [], [], [])
            known, contents, own, twice, more = got
            content = view[a:b]
            j = known.get(content)
            if j is None:
                j = known[content] = len(contents)
                contents.append(content)
                own.append(k)
                twice.append(False)
                more.append(inner[i])
            else:
                twice[j] = True
            number[i] = j
        for s, (known, *columns) in shards.items():
            order = sorted(range(len(known)), key=columns[0].__getitem__)
            columns = [[c[i] for i in order] for c in columns]
            back = np.empty(len(order), np.int64)
            back[order] = np.arange(len(order))
            mine = shard == s
            number[mine] = back[number[mine]]
            shards[s] = (known, *columns)
        self.shard, self.number = shard, number
        return shards


def _count_grams(bits: int, length: int):
    def ask(docs: pa.Table) -> pa.Table:
        g, x = docs.column("g")[0].as_py(), _Stretches(docs, length)
        return _made([(g, k, deltas(x.keys[a:b]), planes(x.places[a:b].astype(np.uint32))) for k, a, b in by_range(x.keys, bits)], ASK)

    return ask


def _answer_grams(hot: int):
    def answer(table: pa.Table) -> pa.Table:
        """Per block, for each gram: whether it has a second place, and whether it has more than ``hot``."""
        rows = table.to_pylist()
        blocks = [undeltas(r["keys"]) for r in rows]
        keys, at = np.unique(np.concatenate(blocks), return_inverse=True)
        places = np.bincount(at, np.concatenate([unplanes(r["places"], np.uint32) for r in rows]), len(keys))
        out, i = [], 0
        for r, b in zip(rows, blocks):
            own = places[at[i : i + len(b)]]
            out.append((1, r["g"], r["bucket"], np.packbits(own > 1).tobytes(), np.array([len(b)]).tobytes(), np.packbits(own > hot).tobytes()))
            i += len(b)
        return _made(out, ANSWER)

    return answer


def _rows(answers: pa.Table) -> list[dict]:
    return [r | {"g2": int(np.frombuffer(r["b"], np.int64)[0]) if r["kind"] == 1 else 0} for r in answers.to_pylist()]


def _send_stretches(bits: int, length: int):
    def ask(docs: pa.Table, answers: pa.Table) -> pa.Table:
        if not docs.num_rows:
            return _made([], ASK2)
        g = docs.column("g")[0].as_py()
        rows = []
        for shard, (_, contents, keys, twice, inner) in _Stretches(docs, length, _rows(answers)).asked(bits).items():
            sizes = np.array([len(c) for c in contents], np.uint32)
            rows.append((g, shard, b"".join(contents), planes(sizes), planes(np.array(keys, U64)), np.packbits(np.array(twice)).tobytes(), np.packbits(np.array(inner)).tobytes()))
        return _made(rows, ASK2)

    return ask


class _Shard:
    """The different stretches of a shard: bytes in a file, some numbers of each in memory."""

    def __init__(self, batches, folder: str):
        name, at = os.path.join(folder, "stretches"), 0
        sizes, keys, twice, inner, self.asked = [], [], [], [], []
        with open(name, "wb") as f:
            for batch in batches:
                for r in batch.to_pylist():
                    n = unplanes(r["sizes"], np.uint32).astype(np.int64)
                    sizes.append(n)
                    keys.append(unplanes(r["keys"], U64))
                    for column, k in ((twice, "twice"), (inner, "inner")):
                        column.append(np.unpackbits(np.frombuffer(r[k], np.uint8), count=len(n)))
                    f.write(r["bytes"])
                    self.asked.append((r["g"], r["bucket"], at, at + len(n)))
                    at += len(n)
        size, key = np.concatenate(sizes), np.concatenate(keys)
        self.bytes = np.memmap(name, np.uint8, "r")
        first = np.cumsum(size) - size
        self.number = self._numbered(first, size, key)  # of each stretch that was sent, among the different ones
        _, one = np.unique(self.number, return_index=True)
        self.first, self.size, self.key = first[one], size[one], key[one]
        self.times = np.bincount(self.number, 1 + np.concatenate(twice))
        self.inner = np.bincount(self.number, np.concatenate(inner)) > 0

    def _numbered(self, first: np.ndarray, size: np.ndarray, key: np.ndarray) -> np.ndarray:
        print_ = np.empty(len(first), U64)
        for i, j in runs(np.append(first, len(self.bytes)), 1 << 20):
            p = prefix_hash(self.bytes[first[i] : first[j - 1] + size[j - 1]])
            a = first[i:j] - first[i]
            _, down = powers(len(p))
            print_[i:j] = (p[a + size[i:j]] - p[a]) * down[a]
        order = np.lexsort((print_, size, key))
        same = (key[order][1:] == key[order][:-1]) & (size[order][1:] == size[order][:-1]) & (print_[order][1:] == print_[order][:-1])
        number, lead, known = np.empty(len(first), np.int64), -1, []
        made = 0
        content = lambda i: self.bytes[first[i] : first[i] + size[i]].tobytes()
        for i, again in zip(order.tolist(), np.append(False, same).tolist()):
            if not again:
                lead, known = i, [(None, made)]
            else:  # equal hashes: bytes decide, so that a clash only makes another number
                if known[0][0] is None:
                    known[0] = (content(lead), known[0][1])
                own = content(i)
                hit = next((k for c, k in known if c == own), None)
                if hit is not None:
                    number[i] = hit
                    continue
                known.append((own, made))
            number[i] = made
            made += 1
        return number


def _sort_shard(length: int, budget: int):
    def answer(batches):
        """Runs of repeated window starts in each stretch that was sent."""
        with tempfile.TemporaryDirectory() as folder:
            x = _Shard(batches, folder)
            # A stretch whose least gram is in no other stretch, and once in it, has nothing to be compared with.
            _, at, n = np.unique(x.key, return_inverse=True, return_counts=True)
            sort = np.flatnonzero((n[at] > 1) | x.inner)
            space = Space(folder, budget)
            total = int((x.size[sort] + 1).sum())
            starts = np.cumsum(x.size[sort] + 1) - x.size[sort] - 1
            repeats = space.full(total, False, bool)
            if len(sort):
                text = space.full(total, 0, np.uint16)
                for to, i in zip(starts.tolist(), sort.tolist()):
                    text[to : to + x.size[i]] = x.bytes[x.first[i] : x.first[i] + x.size[i]]
                    text[to : to + x.size[i]] += 1
                order, shared = suffix_array(text, space, length)
                for a in range(0, total, 1 << 20):
                    deep = shared[a : a + (1 << 20) + 1] >= length
                    deep[:-1] |= deep[1:]
                    repeats[order[a : a + (1 << 20)][deep[: 1 << 20]]] = True
                del order, shared, text
            # Runs of repeated windows of each different stretch, some MB of them at a time.
            per, low, long = np.zeros(len(x.size), np.int64), [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
            windows = x.size - length + 1
            for i, j in runs(np.append(starts, total), 1 << 20):
                at, own = starts[i:j] - starts[i], windows[sort[i:j]]
                end = total if j == len(starts) else starts[j]
                inside = np.zeros(int(end - starts[i]) + 1, np.int8)
                inside[at] = 1
                inside[at + own] = -1
                mask = repeats[starts[i] : end] & (np.cumsum(inside, dtype=np.int8)[:-1] > 0)
                edge = np.diff(np.concatenate(([0], mask.view(np.int8), [0])))
                first = np.flatnonzero(edge == 1)
                of = np.searchsorted(at, first, "right") - 1
                per[sort[i:j]] = np.bincount(of, minlength=j - i)
                low.append(first - at[of])
                long.append(np.flatnonzero(edge == -1) - first)
            low, long = np.concatenate(low), np.concatenate(long)
            from_ = np.zeros(len(x.size), np.int64)
            from_[sort] = np.cumsum(per[sort]) - per[sort]
            whole = np.flatnonzero(x.times > 1)  # these came twice: all their windows repeat
            per[whole], from_[whole] = 1, len(low) + np.arange(len(whole))
            low, long = np.concatenate([low, np.zeros(len(whole), np.int64)]), np.concatenate([long, windows[whole]])
            for g, bucket, f, t in x.asked:
                own = x.number[f:t]
                n = per[own]
                pick = np.repeat(from_[own] - (np.cumsum(n) - n), n) + np.arange(n.sum())
                yield from _made([(2, g, bucket, planes(n.astype(np.uint32)), planes(low[pick].astype(np.uint32)), planes(long[pick].astype(np.uint32)))], ANSWER).to_batches()

    return answer


def _result(with_bytes: bool) -> pa.Schema:
    fields = [("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())]
    return pa.schema(fields + [("kept", pa.binary())] * with_bytes)


def _clean(bits: int, length: int, with_bytes: bool):
    schema = _result(with_bytes)

    def clean(docs: pa.Table, answers: pa.Table) -> pa.Table:
        if not docs.num_rows:
            return _made([], schema)
        rows = _rows(answers)
        x = _Stretches(docs, length, rows)
        x.asked(bits)
        edge = np.zeros(len(x.data) + 1, np.int32)
        for r in rows:
            if r["kind"] != 2:
                continue
            n, low, long = (unplanes(r[k], np.uint32).astype(np.int64) for k in "abc")
            mine = np.flatnonzero(x.shard == r["bucket"])
            number = x.number[mine]
            m = n[number]
            from_ = np.cumsum(n) - n
            pick = np.repeat(from_[number] - (np.cumsum(m) - m), m) + np.arange(m.sum())
            a = np.repeat(x.first[x.live[mine]], m) + low[pick]
            np.add.at(edge, a, 1)
            np.add.at(edge, a + long[pick] + length - 1, -1)
        gone = np.cumsum(edge[:-1]) > 0
        out = []
        for doc_id, a, b in zip(docs.column("doc_id").to_pylist(), x.offsets[:-1].tolist(), x.offsets[1:].tolist()):
            mask, own = gone[a:b], x.data[a:b]
            removed = int(np.count_nonzero(mask))
            kept = (own[~mask] if removed else own).tobytes()
            spans = int(np.count_nonzero(mask[1:] & ~mask[:-1])) + int(mask[0]) if removed else 0
            out.append((doc_id, b - a, removed, spans, hashlib.sha256(kept).hexdigest(), *[kept] * with_bytes))
        return _made(out, schema)

    return clean


def substring_dedup(
    docs: DataFrame, length: int = 200, with_bytes: bool = False, group_bytes: int = 4 << 20, shard_bytes: int = 2 << 20, budget: int = 16 << 20, hot: int = 100_000
) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256[, kept]) of each row.

    ``shard_bytes`` of text, on average, are dealt to one shard; what a shard gets beyond ``budget``
    in one array lies on disk. ``hot`` is the number of places from which a gram deals no windows.
    """
    grouped, total = in_groups(docs, ["doc_id", "text"], group_bytes)
    bits, shards = bits_for(total, 4 * shard_bytes), bits_for(total, shard_bytes)
    asked = grouped.groupBy("g").applyInArrow(_count_grams(bits, length), ddl(ASK))
    again = asked.groupBy("bucket").applyInArrow(_answer_grams(hot), ddl(ANSWER))
    sent = grouped.groupBy("g").cogroup(again.groupBy("g")).applyInArrow(_send_stretches(shards, length), ddl(ASK2))
    found = again.unionAll(sent.groupBy("bucket").applyInArrow(_typed(_sort_shard(length, budget)), ddl(ANSWER)))
    return grouped.groupBy("g").cogroup(found.groupBy("g")).applyInArrow(_clean(shards, length, with_bytes), ddl(_result(with_bytes)))


def _typed(work):
    """With the hints by which Spark knows a function that streams a group's batches."""

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return work(batches)

    stream.__annotations__ = {"batches": Iterator[pa.RecordBatch], "return": Iterator[pa.RecordBatch]}
    return stream
