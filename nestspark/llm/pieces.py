"""SentencePiece (BPE) encoding with seeded merge-dropout, and decoding.

Encoding follows an agenda: of all neighbouring symbols that make a piece, the best-scored pair, the
leftmost if several, is merged next. With dropout, a pair that comes up is skipped with the given probability; it
comes up again only if a neighbour's merge makes a new pair. Whether to skip is drawn for each pair that comes up,
by a keyed hash of the seed, the document's key and text, its copy, the number of the word in it, and how many pairs
came up in that word before (``drawn``). This rule is the same for words of any length, so reruns agree, and each place
of a word is split by itself. Without dropout the result is the library's own.

Agendas of many words run at once, over arrays: in each round every word merges or skips its best pair (``agenda``). Words
are split without dropout once, as long as they are remembered; places at which no draw of a word's agenda skips take that
split, all others run their own agenda. Words are forgotten between documents once there are ``MOST_WORDS``, which costs time only.

Decoding is exact for all texts: spaces are the pieces' mark, characters without a piece and a literal mark U+2581 are
bytes. Edge cases: null text has null ids; the empty text has none; control pieces in a text
are ordinary characters; a null key counts as 0. Very long texts cost in proportion. Models without byte pieces are refused.
Other columns are ignored; repeated rows of one key are split alike, unless their copy numbers differ.
"""

from __future__ import annotations

import hashlib
import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestspark.llm.packed import held, tidied

MARK = "▁"
FAR = (1 << 31) - 1
U64 = np.uint64
ALL = (1 << 64) - 1
PAIR = 0x9E3779B97F4A7C15
_SALT = np.array([PAIR, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0x9FB21C651E98DF25], U64)
SHORT = 48  # longer words run an agenda of their own, a heap
MOST_WORDS = 250_000
CHARS = 1 << 19  # texts that are encoded together have about so many characters
ROWS = 2048  # rows whose texts are Python strings at once


def default_model() -> str:
    """The file of the installed package of public tokenizers."""
    from nestspark import _tokenizer_assets

    return str(_tokenizer_assets.path("piece_bpe_32k.model"))


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


def places(key: int, text: str, copy: int, seed: int, words: int) -> np.ndarray:
    """The hash key of each word of a document."""
    own = _mix(np.array([key & ALL, zlib.crc32(text.encode("utf-8", "replace")), copy & ALL, seed & ALL], U64) + _SALT[:4])
    return _mix(np.arange(words, dtype=U64) * _SALT[4] + (own * _SALT[:4]).sum())


def drawn(place: np.ndarray, pair: int | np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """32-bit draws for the pairs that come up as number 2 * ``pair`` and 2 * ``pair`` + 1 at places."""
    step = (np.atleast_1d(np.asarray(pair, U64)) + U64(1)) * U64(PAIR)
    h = _mix(place + step)
    return h & U64(0xFFFFFFFF), h >> U64(32)


class _Column:
    """An array that grows at its end."""

    def __init__(self, kind):
        self.all, self.n = np.zeros(1 << 12, kind), 0

    def add(self, values) -> int:
        at, more = self.n, len(values)
        if at + more > len(self.all):
            grown = np.zeros(max(2 * len(self.all), at + more), self.all.dtype)
            grown[:at] = self.all[:at]
            self.all = grown
        self.all[at : at + more] = values
        self.n += more
        return at


class _Numbers(dict):
    """Numbers of words in the order in which they are first asked for; ``fresh`` are those since it was last emptied."""

    def __init__(self):
        super().__init__()
        self.fresh: list = []

    def __missing__(self, word):
        self.fresh.append(word)
        made = self[word] = len(self)
        return made


class _Pairs:
    """The pairs of symbols that make a symbol: an open hash table over arrays."""

    BITS = 20

    def __init__(self, left: np.ndarray, right: np.ndarray, rank: np.ndarray, made: np.ndarray):
        size = 1 << self.BITS
        while size < 4 * len(left):
            size *= 2
        self.shift, self.keys = U64(64 - size.bit_length() + 1), np.full(size, -1, np.int64)
        self.rank, self.made = np.full(size, FAR, np.int32), np.zeros(size, np.int32)
        key = left.astype(np.int64) << 32 | right
        slot, todo = self._slots(key), np.arange(len(key))
        while len(todo):  # of those that meet in a free slot one gets it, the others go on to the next
            free = todo[self.keys[slot[todo]] < 0]
            self.keys[slot[free]] = key[free]
            todo = todo[self.keys[slot[todo]] != key[todo]]
            slot[todo] = (slot[todo] + 1) & (size - 1)
        self.rank[slot], self.made[slot] = rank, made

    def _slots(self, key: np.ndarray) -> np.ndarray:
        return (key.view(U64) * U64(PAIR) >> self.shift).astype(np.int64)

    def find(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Slots of pairs; that of a pair that makes nothing is empty, its rank is FAR."""
        key = left.astype(np.int64) << 32 | right
        slot = self._slots(key)
        live = np.flatnonzero((self.keys[slot] != key) & (self.keys[slot] >= 0))
        while len(live):
            slot[live] = (slot[live] + 1) & (len(self.keys) - 1)
            live = live[(self.keys[slot[live]] != key[live]) & (self.keys[slot[live]] >= 0)]
        return slot


class Pieces:
    """A model's tables, read from its file."""

    def __init__(self, content: bytes):
        from sentencepiece import sentencepiece_model_pb2

        proto = sentencepiece_model_pb2.ModelProto()
        proto.ParseFromString(content)
        plain = [(i, p) for i, p in enumerate(proto.pieces) if p.type in (1, 4)]
        self.ids = {p.piece: i for i, p in plain}
        ranked = sorted((-p.score, i, p.piece) for i, p in plain if len(p.piece) > 1)
        place, self.rank = {}, {}
        for score, _, piece in ranked:  # equal scores share a rank: the leftmost pair goes first
            self.rank[piece] = place.setdefault(score, len(place))
        self.bytes = {int(p.piece[3:5], 16): i for i, p in enumerate(proto.pieces) if p.type == 6}
        if len(self.bytes) < 256:
            raise ValueError("the model has no piece for each byte")
        self.out = [b""] * len(proto.pieces)
        for i, p in plain:
            self.out[i] = p.piece.replace(MARK, " ").encode()
        for b, i in self.bytes.items():
            self.out[i] = bytes([b])
        joined = "".join(self.rank)
        inner = any(MARK in piece.lstrip(MARK) for piece in self.rank)
        lone = "".join(c for c in "\n\t\r" if c not in joined)
        # Where no piece reaches over a word's front, or over a line feed, words are encoded each by itself.
        self.cut = re.compile(r"(?s).+" if inner else rf"{MARK}*[^{MARK}{lone}]+|{MARK}+" + (f"|[{lone}]" if lone else ""))
        self.literal = [self.bytes[b] for b in MARK.encode()]
        # Symbols are characters and pieces. Characters met later are added; they are in no pair.
        self.symbols = sorted(set(joined) | set(self.ids))
        number = {s: i for i, s in enumerate(self.symbols)}
        made = [(number[a], number[b], r, number[p]) for p, r in self.rank.items() for k in range(1, len(p)) if (a := p[:k]) in number and (b := p[k:]) in number]
        self.pairs = _Pairs(*np.array(made, np.int64).T.reshape(4, -1))
        self.of_char = np.full(0x110000, -1, np.int32)
        self.symbol_at, self.symbol_long, self.symbol_ids = _Column(np.int64), _Column(np.int32), _Column(np.int32)
        for i, s in enumerate(self.symbols):
            self._symbol(i, s)
        self._forget()

    def _symbol(self, i: int, s: str) -> None:
        if len(s) == 1:
            self.of_char[ord(s)] = i
        ids = self._ids([s])
        self.symbol_at.add([self.symbol_ids.add(ids)])
        self.symbol_long.add([len(ids)])

    def _forget(self) -> None:
        self.words = _Numbers()
        #: By word: pairs that come up if none is skipped (-1: a long word), and where its pieces stand.
        self.met, self.at, self.long, self.pieces = _Column(np.int32), _Column(np.int64), _Column(np.int32), _Column(np.int32)

    def _rows(self, words: list[str], sizes: np.ndarray, wide: int) -> np.ndarray:
        """Symbols of words of at most ``wide`` characters, -1 behind their ends."""
        chars = np.frombuffer("".join(words).encode("utf-32-le", "surrogatepass"), np.uint32)
        found = self.of_char[chars]
        for c in np.unique(chars[found < 0]).tolist():
            self.symbols.append(chr(c))
            self._symbol(len(self.symbols) - 1, chr(c))
        rows = np.full((len(words), wide), -1, np.int32)
        rows[np.arange(wide) < sizes[:, None]] = self.of_char[chars]
        return rows

    def agenda(self, words: list[str], place: np.ndarray | None, bar) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(pairs that came up, number of ids of each word, all ids) of words, each with the draws of its place, if any."""
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        order = np.argsort(sizes, kind="stable")
        met, counts, where = np.zeros(len(words), np.int32), np.zeros(len(words), np.int64), np.zeros(len(words), np.int64)
        ids, total, a = [], 0, 0
        while a < len(order):
            wide = int(sizes[order[a]]) * 5 // 4 + 1
            b = min(a + 20_000, int(np.searchsorted(sizes[order], wide, "right")))
            own = order[a:b]
            rows = self._rows([words[i] for i in own.tolist()], sizes[own], wide)
            met[own] = self._merged(rows, None if place is None else place[own], bar)
            row, _ = np.nonzero(rows >= 0)
            syms = rows[rows >= 0]
            long = self.symbol_long.all[syms].astype(np.int64)
            end = np.cumsum(long)
            ids.append(self.symbol_ids.all[np.repeat(self.symbol_at.all[syms] - (end - long), long) + np.arange(end[-1] if len(end) else 0)])
            counts[own] = np.bincount(row, long, len(own)).astype(np.int64)
            where[own] = total + np.cumsum(counts[own]) - counts[own]
            total, a = total + len(ids[-1]), b
        ends = np.cumsum(counts)
        pick = np.repeat(where - (ends - counts), counts) + np.arange(ends[-1] if len(ends) else 0)
        return met, counts, (np.concatenate(ids) if ids else np.zeros(0, np.int32))[pick]

    def _merged(self, rows: np.ndarray, place: np.ndarray | None, bar) -> np.ndarray:
        """Runs the agendas of rows of symbols in place; what is merged into its left neighbour becomes -1."""
        n, wide = rows.shape
        met = np.zeros(n, np.int32)
        if wide < 2:
            return met
        rank = np.full((n, wide), FAR, np.int32)
        real = np.nonzero(rows[:, 1:] >= 0)
        rank[real] = self.pairs.rank[self.pairs.find(rows[real], rows[real[0], real[1] + 1])]
        # One column more on either side, so that ends have neighbours that make no pair.
        after = np.tile(np.arange(1, wide + 1, dtype=np.int32), (n, 1))
        before = np.tile(np.arange(-1, wide, dtype=np.int32), (n, 1))
        live = np.arange(n)
        while len(live):
            own = rank if len(live) == n else rank[live]
            i = own.argmin(axis=1)
            on = own[np.arange(len(live)), i] < FAR
            live, i = live[on], i[on]
            if place is not None and len(live):
                low, high = drawn(place[live], met[live] >> 1)
                skip = np.where(met[live] & 1, high, low) < bar
                met[live] += 1
                rank[live[skip], i[skip]] = FAR
                r, i = live[~skip], i[~skip]
            else:
                met[live] += 1
                r = live
            j = after[r, i]
            made = self.pairs.made[self.pairs.find(rows[r, i], rows[r, j])]
            rows[r, i], rows[r, j], rank[r, j] = made, -1, FAR
            k = after[r, j]
            after[r, i] = k
            inner = k < wide
            before[r[inner], k[inner]] = i[inner]
            rank[r, i] = FAR
            self._offer(rows, rank, r[inner], i[inner], k[inner])
            h = before[r, i]
            inner = h >= 0
            self._offer(rows, rank, r[inner], h[inner], i[inner])
        return met

    def _offer(self, rows, rank, r, i, j) -> None:
        """Ranks of the pairs (i, j) of rows ``r``; there is none behind a word's end."""
        real = rows[r, j] >= 0
        rank[r, i] = FAR
        r, i, j = r[real], i[real], j[real]
        rank[r, i] = self.pairs.rank[self.pairs.find(rows[r, i], rows[r, j])]

    def _ids(self, syms) -> list[int]:
        ids = []
        for s in syms:
            i = self.ids.get(s)
            if i is not None:
                ids.append(i)
            else:
                ids.extend(self.bytes[b] for b in s.encode())
        return ids

    def split(self, word: str, skipped) -> tuple[int, list[int]]:
        """The agenda of one word as a heap: how many pairs came up, and the ids; the t-th pair is skipped if t is in ``skipped``."""
        import heapq

        rank = self.rank
        syms = list(word)
        n = len(syms)
        left, right = list(range(-1, n - 1)), [*range(1, n), -1]
        t = 0
        heap = []

        def offer(i):
            j = right[i]
            if j >= 0 and (r := rank.get(syms[i] + syms[j])) is not None:
                heapq.heappush(heap, (r, i, len(syms[i]), len(syms[j])))

        for i in range(n - 1):
            offer(i)
        while heap:
            r, i, a, b = heapq.heappop(heap)
            j = right[i]
            if syms[i] is None or j < 0 or len(syms[i]) != a or len(syms[j]) != b:
                continue
            t += 1
            if t - 1 in skipped:
                continue
            syms[i] += syms[j]
            syms[j], right[i] = None, right[j]
            if right[j] >= 0:
                left[right[j]] = i
            if left[i] >= 0:
                offer(left[i])
            offer(i)
        return t, self._ids(s for s in syms if s is not None)

    def _found(self, text: str) -> list:
        """The words of a text, None for each literal mark."""
        found = []
        for n, part in enumerate(text.split(MARK)):
            if n:
                found.append(None)
            found += self.cut.findall((MARK if n == 0 else "") + part.replace(" ", MARK))
        return found

    def _long_word(self, word: str, place: np.ndarray, bar) -> list[int]:
        """At most 3 pairs come up for each character of a word: two new ones for each merge."""
        skipped = frozenset()
        if bar:
            low, high = drawn(place, np.arange(3 * len(word) // 2 + 1))
            skipped = frozenset(np.flatnonzero(np.stack([low, high], axis=1).reshape(-1) < bar).tolist())
        return self.split(word, skipped)[1]

    def _learn(self) -> None:
        """Splits words that were asked for the first time, with nothing skipped."""
        fresh, self.words.fresh = self.words.fresh, []
        short = [w is not None and len(w) <= SHORT for w in fresh]
        met, counts, ids = self.agenda([w for w, s in zip(fresh, short) if s], None, 0)
        base = self.pieces.add(ids)
        lone = self.pieces.add(self.literal)
        at, long, of = np.full(len(fresh), lone, np.int64), np.full(len(fresh), len(self.literal)), np.flatnonzero(short)
        all_met = np.array([0 if w is None else -1 for w in fresh], np.int32)
        at[of], long[of], all_met[of] = base + np.cumsum(counts) - counts, counts, met
        self.met.add(all_met)
        self.at.add(at)
        self.long.add(long)

    @staticmethod
    def _undisturbed(met: np.ndarray, place: np.ndarray, bar) -> np.ndarray:
        """Whether none of the first ``met`` draws of each place skips its pair."""
        out = np.ones(len(met), bool)
        live = np.flatnonzero(met > 0)
        pair = 0
        while len(live):
            low, high = drawn(place[live], pair)
            skip = (low < bar) | (high < bar) & (2 * pair + 1 < met[live])
            out[live[skip]] = False
            pair += 1
            live = live[~skip & (2 * pair < met[live])]
        return out

    def encode_all(self, texts: list[str], keys: list[int], copies: list[int], dropout: float = 0.0, seed: int = 0) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts, where each text's ids begin and end)."""
        if len(self.words) > MOST_WORDS:
            self._forget()
        bar = U64(int(dropout * (1 << 32)))
        found, counts, place = [], [], []
        for text, key, copy in zip(texts, keys, copies):
            own = self._found(text) if text else []
            found += own
            counts.append(len(own))
            if bar:
                place.append(places(key, text, copy, seed, len(own)))
        number = np.fromiter(map(self.words.__getitem__, found), np.int32, len(found))
        self._learn()
        place = np.concatenate(place) if place else np.zeros(len(found), U64)
        met, at, size = self.met.all[number], self.at.all[number], self.long.all[number].astype(np.int64)
        pool, own = [self.pieces.all[: self.pieces.n]], self.pieces.n
        varied = np.flatnonzero(~self._undisturbed(met, place, bar)) if bar else np.zeros(0, np.int64)
        if len(varied):
            _, n, ids = self.agenda([found[i] for i in varied.tolist()], place[varied], bar)
            at[varied], size[varied] = own + np.cumsum(n) - n, n
            pool.append(ids)
            own += len(ids)
        for i in np.flatnonzero(met < 0).tolist():
            ids = self._long_word(found[i], place[i : i + 1], bar)
            at[i], size[i] = own, len(ids)
            pool.append(np.array(ids, np.int32))
            own += len(ids)
        ends = np.concatenate(([0], np.cumsum(size)))
        pick = np.repeat(at - ends[:-1], size) + np.arange(ends[-1])
        pool = np.concatenate(pool) if len(pool) > 1 else pool[0]
        return pool[pick], ends[np.concatenate(([0], np.cumsum(counts, dtype=np.int64)))]

    def encode(self, text: str, key: int = 0, dropout: float = 0.0, seed: int = 0, copy: int = 0) -> np.ndarray:
        return self.encode_all([text], [key], [copy], dropout, seed)[0]

    def decode_bytes(self, ids: list[int]) -> bytes:
        raw = b"".join(map(self.out.__getitem__, ids))
        return raw[1:] if raw[:1] == b" " else raw

    def decode(self, ids) -> str:
        return self.decode_bytes(ids).decode("utf-8", "replace")


def encoded(docs: DataFrame, columns: str, make, dropout: float, seed: int, model: str | None, copy: str | None = None) -> DataFrame:
    """mapInArrow of ``make(doc_ids, texts, ids, ends, tables)`` for some rows at a time; the model's bytes are broadcast (under 1 MB).

    ``copy``, where it is not None, names a column of copy numbers, so that copies of a text are split in their own ways.
    """
    if not 0 <= dropout <= 1:
        raise ValueError("dropout is a probability")
    with open(model or default_model(), "rb") as f:  # a file of the driver; workers get its bytes
        content = f.read()
    shared, holds = docs.sparkSession.sparkContext.broadcast(content), ("pieces", hashlib.sha256(content).hexdigest())

    def encode(batches):
        tables = held(holds, lambda: Pieces(shared.value))
        for batch in (b.slice(i, ROWS) for b in batches for i in range(0, b.num_rows, ROWS)):
            doc_ids, texts, copies = (batch.column(n).to_pylist() for n in ("doc_id", "text", "copy"))
            a = 0
            while a < len(texts):
                b, chars = a, 0
                while b < len(texts) and (b == a or chars < CHARS):
                    chars += len(texts[b] or "")
                    b += 1
                ids, ends = tables.encode_all([t or "" for t in texts[a:b]], [i or 0 for i in doc_ids[a:b]], [c or 0 for c in copies[a:b]], dropout, seed)
                yield make(doc_ids[a:b], texts[a:b], ids, ends, tables)
                a = b

    return docs.select("doc_id", "text", (F.col(copy) if copy else F.lit(0)).cast("long").alias("copy")).mapInArrow(tidied(encode, holds), columns)


def encode_documents(docs: DataFrame, dropout: float = 0.1, seed: int = 1, model: str | None = None, copy: str | None = None) -> DataFrame:
    """(doc_id, ids) of each row."""

    def make(doc_ids, texts, ids, ends, tables):
        lists = pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(ids), mask=pa.array([t is None for t in texts], pa.bool_()))
        return pa.RecordBatch.from_arrays([pa.array(doc_ids, pa.int64()), lists], ["doc_id", "ids"])

    return encoded(docs, "doc_id long, ids array<int>", make, dropout, seed, model, copy)


def round_trips(docs: DataFrame, dropout: float = 0.1, seed: int = 1, model: str | None = None) -> DataFrame:
    """(doc_id, n_pieces, ids_sha256, decoded_sha256, lossless): each text encoded and decoded again."""
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.bool_()]
    names = ["doc_id", "n_pieces", "ids_sha256", "decoded_sha256", "lossless"]

    def make(doc_ids, texts, ids, ends, tables):
        rows = []
        for doc_id, text, a, b in zip(doc_ids, texts, ends[:-1].tolist(), ends[1:].tolist()):
            if text is None:
                rows.append((doc_id, None, None, None, True))
                continue
            own = ids[a:b]
            back = tables.decode_bytes(own.tolist())
            rows.append((doc_id, b - a, hashlib.sha256(own.tobytes()).hexdigest(), hashlib.sha256(back).hexdigest(), back == text.encode()))
        return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(zip(*rows), kinds)], names)

    return encoded(docs, "doc_id long, n_pieces long, ids_sha256 string, decoded_sha256 string, lossless boolean", make, dropout, seed, model)
