"""Nearest neighbours by a block matrix join of int8 tiles with error bounds.

Queries and candidates are packed into blocks of quantised vectors: each vector is a scale times int8
components, and the norm of what rounding left over is kept. A tile is one block of each side; its
products are exact integers (in floats that hold them), so the distance of the quantised vectors is
known, and the true one differs from it by at most the two left-over norms. In a tile a query's k-th
smallest upper bound rules out all candidates whose lower bound is above it; the rest are recomputed in
double precision on the original vectors and kept in a heap of k. A last step merges heaps.

Blocks of candidates lie in parts of PART_BLOCKS; each query block is sent to every part once, not each query to each
candidate. So what moves is the candidates once, and the queries as many times as there are parts: both sides of a matrix
product over all candidates have to meet.

Edge cases: vectors that are null, empty, all zero, or hold null or non-finite components take no
part; vectors of different lengths are never compared; a row is not its own neighbour, which holds for all rows that
share its id; query rows that share an id are answered each by itself if their vectors differ, and once if they are equal; equal
distances go to the smaller id; fewer than k candidates are all given. Other columns are ignored; empty tables give empty results.
"""

from __future__ import annotations

import hashlib
import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

BLOCK = "block long, dims int, ids binary, floats binary"
HITS = "query_id long, query_print long, vec_id long, score double"
PART_BLOCKS = 16


def _valid(vector: Column) -> Column:
    """Not null, not empty, all components finite, one not zero."""
    bad = lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))
    return vector.isNotNull() & ~F.coalesce(F.exists(vector, bad), F.lit(True)) & F.exists(vector, lambda x: x != 0)


def _packed(rows: int):
    """Blocks of at most ``rows`` vectors of one length."""

    def pack(batches):
        for batch in batches:
            ids = batch.column("vec_id").to_numpy(zero_copy_only=False).astype(np.int64)
            vectors = batch.column("embedding")
            lengths = np.diff(vectors.offsets.to_numpy())
            values = vectors.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
            starts = np.cumsum(lengths) - lengths
            for dims in np.unique(lengths).tolist():
                own = np.flatnonzero(lengths == dims)
                for at in range(0, len(own), rows):
                    part = own[at : at + rows]
                    x = values[starts[part][:, None] + np.arange(dims)]
                    name = int(ids[part].min() * 1_000_003 + len(part)) & 0x7FFFFFFFFFFFFFFF
                    yield pa.RecordBatch.from_pydict({
                        "block": pa.array([name]), "dims": pa.array([dims], pa.int32()), "ids": pa.array([ids[part].tobytes()]),
                        "floats": pa.array([x.tobytes()]),
                    })

    return pack


def quantised(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(int8 components, scales, left-over norms, squared norms of the components)."""
    scale = np.abs(x).max(axis=1) / 127
    scale[scale == 0] = 1
    q = np.rint(x / scale[:, None])
    left = np.sqrt(((x - q * scale[:, None]) ** 2).sum(axis=1))
    return q.astype(np.int8), scale, left, (q * q).sum(axis=1)


def bounds(a, b) -> tuple[np.ndarray, np.ndarray]:
    """Lower and upper bounds of all distances between two sides of ``quantised``."""
    exact = np.float32 if a[0].shape[1] * 127 * 127 < 1 << 24 else np.float64
    dot = (a[0].astype(exact) @ b[0].astype(exact).T).astype(np.float64)
    s, t = a[1][:, None], b[1][None, :]
    square = s * s * a[3][:, None] + t * t * b[3][None, :] - 2 * s * t * dot
    d = np.sqrt(np.maximum(square, 0))
    # Rounding of this very sum: far below the quantisation, but a bound must hold. It is absolute in
    # the squares, so near zero its root is what counts.
    size = s * s * a[3][:, None] + t * t * b[3][None, :]
    slack = a[2][:, None] + b[2][None, :] + 1e-6 * np.sqrt(size)
    return d - slack, d + slack


def _distances(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Euclidean distances of pairs of rows, component after component."""
    total = np.zeros(len(x))
    for k in range(x.shape[1]):
        total += (x[:, k] - y[:, k]) ** 2
    return np.sqrt(total)


def _tiles(k: int):
    def tiles(batches):
        heaps: dict[tuple, list] = {}
        for batch in batches:
            for r in batch.to_pylist():
                dims = r["dims"]
                q_ids, c_ids = (np.frombuffer(r[n], np.int64) for n in ("q_ids", "ids"))
                q, c = (np.frombuffer(r[n], np.float64).reshape(-1, dims) for n in ("q_floats", "floats"))
                low, high = bounds(quantised(q), quantised(c))
                names = [(i, int.from_bytes(hashlib.blake2b(v.tobytes(), digest_size=7).digest(), "little")) for i, v in zip(q_ids.tolist(), q)]
                own = q_ids[:, None] == c_ids[None, :]
                low[own], high[own] = np.inf, np.inf
                worst = np.partition(high, k - 1, axis=1)[:, k - 1] if high.shape[1] > k else np.full(len(q_ids), np.inf)
                held = np.array([-heaps[i][0][0] if len(heaps.get(i, ())) == k else np.inf for i in names])
                i, j = np.nonzero((low <= np.minimum(worst, held)[:, None]) & ~own)
                for query, score, other in zip(i.tolist(), _distances(q[i], c[j]).tolist(), c_ids[j].tolist()):
                    heap = heaps.setdefault(names[query], [])
                    if len(heap) < k:
                        heapq.heappush(heap, (-score, -other))
                    elif (-score, -other) > heap[0]:
                        heapq.heapreplace(heap, (-score, -other))
            if len(heaps) > 100_000:  # what waits is merged later all the same
                yield from _drained(heaps)
        yield from _drained(heaps)

    return tiles


def _drained(heaps: dict[tuple, list]):
    rows = [(*q, -o, -s) for q, heap in heaps.items() for s, o in heap]
    heaps.clear()
    for i in range(0, len(rows), 50_000):
        columns = [pa.array(list(c), t) for c, t in zip(zip(*rows[i : i + 50_000]), [*[pa.int64()] * 3, pa.float64()])]
        yield pa.RecordBatch.from_arrays(columns, ["query_id", "query_print", "vec_id", "score"])


def nearest(vectors: DataFrame, queries: Column, k: int = 10, block_rows: int = 2048) -> DataFrame:
    """(query_id, rank, vec_id, score): the k nearest rows of each row for which ``queries`` holds.

    ``vectors`` has vec_id and embedding. Distances are those of the original vectors, in doubles.
    """
    rows = vectors.filter(_valid(F.col("embedding")) & F.col("vec_id").isNotNull()).select("vec_id", F.col("embedding").cast("array<double>").alias("embedding"))
    parts = max(1, -(-rows.count() // (PART_BLOCKS * block_rows)))
    spread = rows.repartition(parts, F.xxhash64("vec_id"))
    right = spread.mapInArrow(_packed(block_rows), BLOCK).withColumn("part", F.pmod(F.xxhash64("block"), F.lit(parts)))
    asked = rows.filter(queries).dropDuplicates(["vec_id", "embedding"])
    left = asked.repartition(parts, F.xxhash64("vec_id")).mapInArrow(_packed(block_rows), BLOCK)
    left = left.select(
        "dims", F.col("ids").alias("q_ids"), F.col("floats").alias("q_floats"), F.explode(F.sequence(F.lit(0), F.lit(parts - 1)).cast("array<long>")).alias("part")
    )
    tiles = left.join(right, ["part", "dims"]).select("dims", "q_ids", "q_floats", "ids", "floats")
    found = tiles.mapInArrow(_tiles(k), HITS)
    order = Window.partitionBy("query_id", "query_print").orderBy("score", "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
