"""Texts as arrays, and hash exchanges in blocks.

Python operators here work on groups of documents of a few MB, as flat arrays. What groups must
tell each other goes through *consultations*: a group combines what it has to ask into sorted keys
(one entry a key, however often it occurs), cuts them by key range into blocks, and sends one row
a block; whoever owns a key range sees all groups' blocks, and answers each block by a row. So hot
keys arrive at most once from each group, blocks are balanced by the hash, and nothing is collected.
"""

from __future__ import annotations

import ctypes
import gc

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

U64 = np.uint64
_BASE = 0x5851F42D4C957F2D
_BACK = pow(_BASE, -1, 1 << 64)
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_powers: list = []


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit words."""
    x = (x ^ (x >> U64(30))) * U64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> U64(27))) * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of an odd base, and of its inverse, modulo 2**64."""
    if not _powers or len(_powers[0]) < n:
        m = max(n, 1 << 16)
        both = [np.full(m, b, U64) for b in (_BASE, _BACK)]
        for x in both:
            x[0] = 1
        _powers[:] = [np.multiply.accumulate(x) for x in both]
    return _powers[0][:n], _powers[1][:n]


def flat(column) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of a string column, and offsets of its rows; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.string())
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    column = column.cast(pa.large_binary())
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def runs(offsets: np.ndarray, most: int = 4 << 20):
    """Row ranges whose bytes stay under ``most``; a longer row is a range of its own."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + most, "right")) - 1)
        yield i, j
        i = j


def prefix_hash(data: np.ndarray) -> np.ndarray:
    """P with P[b] - P[a], times the inverse power at a, a polynomial hash of data[a:b]."""
    up, _ = powers(len(data) + 1)
    out = np.empty(len(data) + 1, U64)
    out[0] = 0
    np.cumsum((data.astype(U64) + U64(1)) * up[: len(data)], out=out[1:])
    return out


def words(data: np.ndarray, offsets: np.ndarray, lower: bool = True, breaks: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(hash, first byte, end, row) of each maximal run of bytes that are not white space, or flagged in ``breaks``."""
    cut = lambda i, j: None if breaks is None else breaks[offsets[i] : offsets[j]]
    parts = [(_words(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], lower, cut(i, j)), offsets[i], i) for i, j in runs(offsets, 1 << 17)]
    z = np.zeros(0, np.int64)
    if not parts:
        return np.zeros(0, U64), z, z, z
    h = np.concatenate([x[0] for x, _, _ in parts])
    a, b = (np.concatenate([x[k] + at for x, at, _ in parts]) for k in (1, 2))
    return h, a, b, np.concatenate([x[3] + i for x, _, i in parts])


def _words(data: np.ndarray, offsets: np.ndarray, lower: bool, breaks: np.ndarray | None):
    if not len(data):
        z = np.zeros(0, np.int64)
        return np.zeros(0, U64), z, z, z
    if lower:
        data = _LOWER[data]
    ink = ~_SPACE[data]
    if breaks is not None:
        ink &= ~breaks
    edge = np.zeros(len(data) + 1, bool)
    edge[offsets] = True
    first, last = ink.copy(), ink.copy()
    first[1:] &= ~ink[:-1] | edge[1:-1]
    last[:-1] &= ~ink[1:] | edge[1:-1]
    a, b = np.flatnonzero(first), np.flatnonzero(last) + 1
    p = prefix_hash(data)
    _, down = powers(len(data) + 1)
    h = mixed((p[b] - p[a]) * down[a] + (b - a).astype(U64) * U64(0x9E3779B97F4A7C15))
    counts = np.diff(np.searchsorted(a, offsets))
    return h, a, b, np.repeat(np.arange(len(offsets) - 1), counts)


def squeeze(b: bytes) -> bytes:
    """zstd, behind the length."""
    return len(b).to_bytes(8, "little") + pa.Codec("zstd", 1).compress(b, asbytes=True)


def unsqueeze(b: bytes) -> bytes:
    return pa.Codec("zstd").decompress(b[8:], int.from_bytes(b[:8], "little"), asbytes=True)


def raw_planes(x: np.ndarray) -> bytes:
    """Bytes of integers, transposed so that bytes of like weight stand together."""
    x = np.ascontiguousarray(x)
    return np.ascontiguousarray(x.view(np.uint8).reshape(len(x), x.itemsize).T).tobytes()


def raw_unplanes(b: bytes, kind) -> np.ndarray:
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(b, np.uint8).reshape(size, -1).T).reshape(-1).view(kind)


def planes(x: np.ndarray) -> bytes:
    return squeeze(raw_planes(x))


def unplanes(b: bytes, kind) -> np.ndarray:
    return raw_unplanes(unsqueeze(b), kind)


def deltas(sorted_keys: np.ndarray) -> bytes:
    return planes(np.diff(sorted_keys, prepend=sorted_keys.dtype.type(0)))


def undeltas(b: bytes, kind=np.uint64) -> np.ndarray:
    return np.cumsum(unplanes(b, kind), dtype=kind)


def by_range(keys: np.ndarray, bits: int):
    """(bucket, from, to) of sorted 64-bit keys by their highest ``bits``; empty ones are left out."""
    if bits == 0:
        if len(keys):
            yield 0, 0, len(keys)
        return
    top = (keys >> U64(64 - bits)).astype(np.int64)
    cuts = np.flatnonzero(np.diff(top, prepend=-1))
    ends = np.append(cuts[1:], len(keys))
    for a, b in zip(cuts.tolist(), ends.tolist()):
        yield int(top[a]), a, b


def bits_for(total: float, each: float) -> int:
    return max(0, int(np.ceil(np.log2(max(1.0, total / each)))))


def in_groups(docs: DataFrame, columns: list[str], each: int = 4 << 20) -> tuple[DataFrame, int]:
    """``docs`` with a group number ``g`` for about ``each`` bytes of text, and the bytes in all.

    The number is a hash of id, text and the partition that a row is read in, so a recomputed task deals rows alike, and
    equal rows of many partitions don't meet in one group. All consultations of a query read the same exchange.
    """
    total = docs.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0]
    groups = max(1, -(-total // each))
    g = F.pmod(F.xxhash64("doc_id", F.substring("text", 1, 64), F.length("text"), F.spark_partition_id()), F.lit(groups)).cast("int")
    return docs.select(*columns).withColumn("g", g), total


_held: dict = {}


def held(key, make):
    """What a worker keeps from task to task: one thing at a time, made where it isn't there."""
    if key not in _held:
        _held.clear()
        _held[key] = make()
    return _held[key]


def tidied(work, holds=None):
    """A mapInArrow function that hands memory back when its partition is done: workers live on, idle.

    ``holds`` is the key of what the function asks ``held`` for; all else that the worker still has is dropped first.
    """

    def tidy(batches):
        for key in [k for k in _held if k != holds]:
            del _held[key]
        try:
            yield from work(batches)
        finally:
            gc.collect()
            _returned()

    return tidy


def tidied_groups(work, least: int = 1 << 20):
    """An applyInArrow function of one group's table that drops what the worker holds first, and hands memory back after groups of ``least`` bytes."""

    def tidy(table):
        _held.clear()
        try:
            return work(table)
        finally:
            if table.nbytes >= least:
                _returned()

    return tidy


def _returned() -> None:
    """Gives memory that nothing uses back to the system."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (AttributeError, OSError):
        pass  # another C library


def values(column, each: int = 1024):
    """Python values of an Arrow column, of which ``each`` are there at once."""
    for i in range(0, len(column), each):
        yield from column.slice(i, each).to_pylist()
