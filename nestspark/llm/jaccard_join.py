"""Near duplicates: an exact Jaccard join of word shingles by PartEnum signatures.

Sets whose sizes lie in one band, or in neighbouring ones, and whose Jaccard similarity reaches 0.8 differ in at most k
elements, k fixed by their sizes. The hashed feature domain of a band is cut in two levels: into first parts, and each of them
into second parts. If there are (k+1)/(j+1) first parts, rounded up, in one of them the sets differ in at most j elements, so
if it has m second parts, some m - j of these are equal: the set's signatures are the hashes of all subsets of m - j second parts of
each first part. The parameters go by k (``PLANS``): small sets have one first part and all pairs of k + 2 second parts, middle ones
parts that aren't cut again (j = 0, m = 1), large ones the three pairs of three second parts (j = 1).

With z first parts more than needed, z + 1 of them have that property. So a set with at most z first parts that make an empty
subset leaves empty ones out, which loses no pair; one with more of them sends them, too.

1. Texts become sets, sets become classes of equal ones (copies need no comparison).
2. Signatures of classes travel in blocks of hash ranges; each map task sends a set once.
3. In each run of equal signatures all sets are paired with the least one only. Pairs that pass an
   exact bound (sizes, and parities of hashed elements) are verified on the whole sets.
4. In runs that still hold several components of verified links, all pairs across components that
   pass the bound are verified as well; a long run is dealt into chunks, and each pair of chunks is a group of its own. So
   components are right, and every link lies inside one.
5. All pairs inside each component are counted exactly, so no link is lost. A component of many sets is
   dealt into chunks by hash, and each pair of chunks is a group of its own; small ones share groups.

Edge cases: null and empty texts have no shingles, link with nothing and are their own component; fewer
words than a shingle make one shingle of the whole sequence, of its own kind; repeated rows are copies; a
null id never is a component's id unless alone. Other columns are ignored; empty tables give empty results.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestspark.functions.session import cut, released
from nestspark.llm.components import components
from nestspark.llm.packed import U64, bits_for, by_range, deltas, flat, mixed, planes, runs, tidied, tidied_groups, undeltas, unplanes, words

SETS = "doc_id long, carried long, n_shingles long, k1 long, k2 long, parity binary"
BLOCKS = "bucket int, sigs binary, owner binary, sets binary"
RUNS = "run long, lead long, members array<long>"
RUN_CHUNK = 1024  # so many members of a run are in one row
ACROSS_CHUNK = 2048  # so many of an open run are compared with as many others in one task
PARITIES = 1024


def bands(most: int) -> tuple[np.ndarray, np.ndarray]:
    """First and last sizes of bands; a set may reach 0.8 with sets of its own or a neighbouring band."""
    low, high = [1], [1]
    while high[-1] < most:
        low.append(high[-1] + 1)
        high.append(low[-1] * 5 // 4)
    return np.array(low), np.array(high)


_LOW, _HIGH = bands(1 << 40)


#: (greatest k, elements j that may differ in a first part or None for all k, second parts m or None for k + 2, first parts to
#: spare for k): the plan of a set is the first one whose k is not below its own.
PLANS = ((3, None, None, None), (15, 0, 1, (4, 8)), (1 << 60, 1, 3, (2, 16)))


def _firsts(k: np.ndarray, j: int) -> np.ndarray:
    return (k + j + 1) // (j + 1)


def shingle_sets(column, words_each: int = 5, seed: int = 0):
    """Yields (first row, sizes, elements) for ranges of rows: sorted, distinct hashes, row after row."""
    data, offsets = flat(column)
    for i, j in runs(offsets):
        own = offsets[i : j + 1]
        h, _, _, row = words(data[own[0] : own[-1]], own - own[0])
        n = np.bincount(row, minlength=j - i)
        begin = np.cumsum(n) - n
        powers = mixed(np.arange(1, words_each + 1, dtype=U64) + U64(seed * 1000)) | U64(1)
        count = np.where(n >= words_each, n - words_each + 1, np.minimum(n, 1))
        full = np.zeros(max(0, len(h) - words_each + 1), U64)
        for k in range(words_each):
            full += h[k : k + len(full)] * powers[k]
        full = mixed(full)
        out = np.empty(int(count.sum()), U64)
        at = np.cumsum(count) - count
        for r in range(j - i):
            a, b = int(at[r]), int(at[r] + count[r])
            if n[r] >= words_each:
                out[a:b] = np.sort(full[begin[r] : begin[r] + count[r]])
            elif n[r]:
                part = h[begin[r] : begin[r] + n[r]]
                out[a] = mixed(np.sum(part * powers[: n[r]], dtype=U64, keepdims=True) + U64(int(n[r]) + 77))[0]
        owner = np.repeat(np.arange(j - i), count)
        new = np.append(True, (out[1:] != out[:-1]) | (owner[1:] != owner[:-1])) if len(out) else np.zeros(0, bool)
        yield i, np.bincount(owner[new], minlength=j - i), out[new]


def _keys(sizes: np.ndarray, elements: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit hashes of each set."""
    out = []
    at = np.cumsum(sizes) - sizes
    for salt in (U64(0xA0761D6478BD642F), U64(0xE7037ED1A0B428DB)):
        sums = np.concatenate(([U64(0)], np.cumsum(mixed(elements ^ salt))))
        out.append(mixed(sums[at + sizes] - sums[at] + sizes.astype(U64) * salt).view(np.int64))
    return out[0], out[1]


def signatures(sizes: np.ndarray, elements: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(signature, set number) of all sets, in their own band and, where it matters, in the one below."""
    sigs, owners = [np.zeros(0, U64)], [np.zeros(0, np.int64)]
    band = np.searchsorted(_HIGH, sizes)
    starts = np.cumsum(sizes) - sizes
    for below in (0, 1):
        level = band - below
        top = _HIGH[np.maximum(level, 0)]
        use = (sizes > 0) & (level >= 0)
        if below:
            use &= 4 * sizes <= 5 * top
        k = top // 4
        use &= k > 0  # smaller sets reach it with equal ones only, which are one class
        # No partner that reaches the similarity differs from a set in more elements than this.
        own_k = np.where(below, 2 * sizes // 9, sizes // 4)
        least = 0
        for most, j, m, spare in PLANS:
            for step in [most] if j is not None else range(least + 1, most + 1):
                those = np.flatnonzero(use & (k > least) & (k <= step))
                least = step
                if len(those):
                    plan = (j, m, spare) if j is not None else (step, step + 2, None)
                    h, of = _enumerated(sizes[those], starts[those], elements, level[those], k[those], own_k[those], *plan)
                    sigs.append(h)
                    owners.append(those[of])
    return np.concatenate(sigs), np.concatenate(owners)


def _enumerated(sizes, starts, elements, level, k, own_k, j: int, m: int, spare) -> tuple[np.ndarray, np.ndarray]:
    """(signature, set number) of sets of one plan: all subsets of m - j of the m second parts of each first part."""
    z = spare[0] + k // spare[1] if spare else np.zeros_like(k)
    firsts = _firsts(k, j) + z
    sent = np.minimum(firsts, _firsts(own_k, j) + z)  # as many of them do for this set's partners
    owner = np.repeat(np.arange(len(sizes)), sizes)
    e = elements[np.arange(len(owner)) + np.repeat(starts - (np.cumsum(sizes) - sizes), sizes)]
    x = mixed(e + (level[owner].astype(U64) + U64(1)) * U64(0x9E3779B97F4A7C15))
    first = ((x >> U64(32)) * firsts[owner].astype(U64) >> U64(32)).astype(np.int64)
    inside = first < sent[owner]
    base = np.cumsum(sent) - sent
    n = int(sent.sum())
    cell = (base[owner] + first)[inside]
    x = x[inside]
    if m > 1:
        second = ((mixed(x + U64(0xA0761D6478BD642F)) >> U64(32)) * U64(m) >> U64(32)).astype(np.int64)
        cell = cell * m + second
    # Sums of 22 bits are exact in doubles; three of them tell sets of elements apart.
    pieces = [np.bincount(cell, ((x >> U64(shift)) & U64((1 << 22) - 1)).astype(float), n * m).reshape(n, m) for shift in (0, 22, 43)]
    count = np.bincount(cell, minlength=n * m).reshape(n, m)
    cell_owner = np.repeat(np.arange(len(sizes)), sent)
    number = np.arange(n) - base[cell_owner]
    salt = mixed((level[cell_owner].astype(U64) << U64(40)) + number.astype(U64) + U64(1))
    made, empty = [], np.zeros(n, bool)
    for i, some in enumerate(itertools.combinations(range(m), m - j)):
        some, own = list(some), U64((i + 1) * 0xC2B2AE3D27D4EB4F & ((1 << 64) - 1))
        size = count[:, some].sum(axis=1)
        h = np.zeros(n, U64)
        for q, piece in enumerate(pieces):
            h = mixed(h + piece[:, some].sum(axis=1).astype(U64) + U64(q + 1))
        made.append((mixed(h + size.astype(U64) * U64(0xD6E8FEB86659FD93) + salt + own), size))
        empty |= size == 0
    all_sent = (np.bincount(cell_owner[empty], minlength=len(sizes)) > z)[cell_owner] if spare else np.ones(n, bool)
    keep = [(size > 0) | all_sent for _, size in made]
    return np.concatenate([h[w] for (h, _), w in zip(made, keep)]), np.concatenate([cell_owner[w] for w in keep])


def _sets(seed: int):
    def sets(batches):
        for batch in batches:
            for i, sizes, elements in shingle_sets(batch.column("text"), seed=seed):
                own = {c: batch.column(c).slice(i, len(sizes)) for c in ("doc_id", "carried")}
                k1, k2 = _keys(sizes, elements)
                yield pa.RecordBatch.from_pydict(own | {"k1": pa.array(k1), "k2": pa.array(k2)} | _parity(sizes, elements)).select(["doc_id", "carried", "n_shingles", "k1", "k2", "parity"])

    return sets


def _blocks(bits: int, seed: int):
    def blocks(batches):
        seen: set[int] = set()
        for batch in batches:
            for _, sizes, elements in shingle_sets(batch.column("text"), seed=seed):
                key, _ = _keys(sizes, elements)
                fresh = np.zeros(len(sizes), bool)
                for i, k in enumerate(key.tolist()):
                    if k not in seen and sizes[i]:
                        fresh[i] = True
                        if len(seen) > 500_000:
                            seen.clear()
                        seen.add(k)
                elements = elements[np.repeat(fresh, sizes)]
                sizes, key = sizes[fresh], key[fresh]
                if not len(sizes):
                    continue
                sig, owner = signatures(sizes, elements)
                order = np.argsort(sig)
                sig, owner = sig[order], owner[order]
                rows = []
                for b, f, t in by_range(sig, bits):
                    used, local = np.unique(owner[f:t], return_inverse=True)
                    rows.append((b, deltas(sig[f:t]), planes(local.astype(np.uint32)), planes(key[used])))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), [pa.int32(), *[pa.binary()] * 3])], ["bucket", "sigs", "owner", "sets"])

    return blocks


def _runs(table: pa.Table) -> pa.Table:
    """Runs of equal signatures of at least two sets, each different one once: its least member, and members in order, in chunks."""
    rows = table.to_pylist()
    sig = np.concatenate([undeltas(r["sigs"]) for r in rows])
    key = np.concatenate([unplanes(r["sets"], np.int64)[unplanes(r["owner"], np.uint32)] for r in rows])
    del rows
    order = np.argsort(sig, kind="stable")
    sig = sig[order]
    equal = sig[1:] == sig[:-1]
    near = np.append(equal, False) | np.append(False, equal)
    sig, key = sig[near], key[order[near]]  # most signatures occur once: their keys are not copied
    order = np.lexsort((key, sig))
    sig, key = sig[order], key[order]
    new = np.append(True, sig[1:] != sig[:-1]) if len(sig) else np.zeros(0, bool)
    other = new | np.append(True, key[1:] != key[:-1]) if len(sig) else new
    sig, key = sig[other], key[other]  # one set, sent by several tasks, counts once
    at = np.flatnonzero(np.append(True, sig[1:] != sig[:-1])) if len(sig) else np.zeros(0, np.int64)
    sizes = np.diff(np.append(at, len(sig)))
    keep = sizes > 1
    key, sizes = key[np.repeat(keep, sizes)], sizes[keep]
    at = np.cumsum(sizes) - sizes
    # Members name a run: two runs of the same sets say the same.
    sums = np.add.reduceat(mixed(key.view(U64)), at) if len(at) else np.zeros(0, U64)
    name = mixed(sums + sizes.astype(U64)).view(np.int64)
    name, one = np.unique(name, return_index=True)
    sizes = sizes[one]
    pick = np.repeat(at[one] - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())
    chunks = -(-sizes // RUN_CHUNK)
    of = np.repeat(np.arange(len(one)), chunks)
    nth = np.arange(len(of)) - np.repeat(np.cumsum(chunks) - chunks, chunks)
    ends = np.minimum((nth + 1) * RUN_CHUNK, sizes[of]) + (np.cumsum(sizes) - sizes)[of]
    offsets = np.concatenate(([0], ends)).astype(np.int32)
    members = pa.ListArray.from_arrays(pa.array(offsets), pa.array(key[pick]))
    return pa.table({"run": pa.array(name[of]), "lead": pa.array(key[at[one]][of]), "members": members})


def _across(table: pa.Table) -> pa.Table:
    """Pairs across components within runs that pass the bound, of (run, k1, component, n_shingles, parity, chunk) rows.

    Rows of two chunks of one run are compared across the chunks only: those of one chunk are in that chunk's own group.
    """
    run, key, comp, n, chunk = (table.column(c).to_numpy() for c in ("run", "k1", "component", "n_shingles", "chunk"))
    apart = table.column("lo")[0].as_py() != table.column("hi")[0].as_py()
    bit = np.frombuffer(b"".join(table.column("parity").to_pylist()), U64).reshape(-1, PARITIES // 64)
    order = np.lexsort((comp, run))
    a_out, b_out = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    cuts = np.flatnonzero(np.append(True, run[order][1:] != run[order][:-1]))
    for f, t in zip(cuts.tolist(), [*cuts[1:].tolist(), len(order)]):
        p = order[f:t]
        c = comp[p]
        for i, behind in enumerate(np.searchsorted(c, c, "right").tolist()):
            rest = p[behind:]  # members of later components
            if apart:
                rest = rest[chunk[rest] != chunk[p[i]]]
            ok = rest[passes(n[p[i]], n[rest], bit[p[i]], bit[rest])]
            b_out.append(key[ok])
            a_out.append(np.full(len(ok), key[p[i]]))
    pairs = np.sort(np.stack([np.concatenate(a_out), np.concatenate(b_out)], axis=1), axis=1)
    pairs = np.unique(pairs, axis=0)
    return pa.table({"a": pa.array(pairs[:, 0]), "b": pa.array(pairs[:, 1])})


def passes(na, nb, pa_, pb) -> np.ndarray:
    """A necessary condition: sizes, and parities that no more elements than allowed could make differ."""
    differ = np.bitwise_count(pa_ ^ pb).sum(axis=-1)
    return (5 * np.minimum(na, nb) >= 4 * np.maximum(na, nb)) & (9 * differ.astype(np.int64) <= na + nb)


def _of_wanted(seed: int, make):
    """Rows (k1, ...) of the texts that really are the wanted set; others may share an id with one."""

    def rows(batches):
        for batch in batches:
            for i, sizes, elements in shingle_sets(batch.column("text"), seed=seed):
                k1 = batch.column("k1").slice(i, len(sizes))
                right = _keys(sizes, elements)[0] == k1.to_numpy()
                own = elements[np.repeat(right, sizes)]
                yield pa.RecordBatch.from_pydict({"k1": k1.filter(pa.array(right))} | make(sizes[right], own))

    return rows


def _parity(sizes: np.ndarray, elements: np.ndarray) -> dict:
    owner = np.repeat(np.arange(len(sizes)), sizes)
    bits = np.bincount(owner * PARITIES + (elements % U64(PARITIES)).astype(np.int64), minlength=len(sizes) * PARITIES) & 1
    packed = np.packbits(bits.astype(np.uint8).reshape(len(sizes), PARITIES), axis=1)
    return {"n_shingles": pa.array(sizes.astype(np.int64)), "parity": pa.array([x.tobytes() for x in packed], pa.binary())}


def _whole(sizes: np.ndarray, elements: np.ndarray) -> dict:
    at = (np.cumsum(sizes) - sizes).tolist()
    return {"elements": pa.array([elements[a : a + n].tobytes() for a, n in zip(at, sizes.tolist())], pa.binary())}


WHOLE = "k1 long, elements binary"


def _verify(batches):
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            part, keep = batch.slice(at, 256), []
            for x, y in zip(part.column("x"), part.column("y")):
                x, y = (np.frombuffer(v.as_buffer(), U64) for v in (x, y))
                i = np.searchsorted(y, x)
                i[i == len(y)] = 0
                both = int(np.count_nonzero(y[i] == x))
                keep.append(100 * both >= 80 * (len(x) + len(y) - both))
            keep = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([part.column("a").filter(keep), part.column("b").filter(keep)], ["a", "b"])


def _pairs_inside(chunk: np.ndarray, sizes: np.ndarray, elements: list[np.ndarray], across: bool):
    """Yields (i, others): the sets j, later in order of size, that reach the similarity with set i.

    ``across``: of pairs of different chunks only; those of one chunk are in that chunk's own group.
    """
    order = np.argsort(sizes, kind="stable")
    n, c = sizes[order], chunk[order]
    at = np.concatenate(([0], np.cumsum(n)))
    vocabulary, local = np.unique(np.concatenate([elements[i] for i in order.tolist()]), return_inverse=True)
    mark = np.zeros(len(vocabulary), np.int64)
    until = np.searchsorted(4 * n, 5 * n, "right")  # 4 x the larger is at most 5 x the smaller
    for i in range(len(n) - 1):
        j = int(until[i])
        if j <= i + 1:
            continue
        own = local[at[i] : at[i + 1]]
        mark[own] = 1
        both = np.add.reduceat(mark[local[at[i + 1] : at[j]]], at[i + 1 : j] - at[i + 1])
        mark[own] = 0
        near = 100 * both >= 80 * (n[i] + n[i + 1 : j] - both)
        if across:
            near &= c[i + 1 : j] != c[i]
        if near.any():
            yield int(order[i]), order[i + 1 : j][near]


def _inside(pairs: bool):
    """Links of a group of (k1, component, chunk, lo, hi, elements) rows: (a, b), or the number of links of each k1."""

    def inside(table: pa.Table) -> pa.Table:
        key, comp, chunk = (table.column(c).to_numpy() for c in ("k1", "component", "chunk"))
        _, one = np.unique(key, return_index=True)  # repeated rows may bring a set twice
        one = one[np.argsort(comp[one], kind="stable")]
        key, comp, chunk = key[one], comp[one], chunk[one]
        across = table.column("lo")[0].as_py() != table.column("hi")[0].as_py()
        blobs = table.column("elements").combine_chunks()
        elements = [np.frombuffer(blobs[i].as_buffer(), U64) for i in one.tolist()]
        sizes = np.array([len(e) for e in elements], np.int64)
        count, a, b = np.zeros(len(key), np.int64), [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        cuts = np.flatnonzero(np.append(True, comp[1:] != comp[:-1]))
        for f, t in zip(cuts.tolist(), [*cuts[1:].tolist(), len(key)]):
            for i, others in _pairs_inside(chunk[f:t], sizes[f:t], elements[f:t], across):
                count[f + i] += len(others)
                count[f + others] += 1
                if pairs:
                    a.append(np.full(len(others), key[f + i]))
                    b.append(key[f + others])
        if not pairs:
            return pa.table({"k1": pa.array(key[count > 0]), "n": pa.array(count[count > 0])})
        ends = np.sort(np.stack([np.concatenate(a), np.concatenate(b)], axis=1), axis=1)
        return pa.table({"a": pa.array(ends[:, 0]), "b": pa.array(ends[:, 1])})

    return inside


def _links_inside(texts: DataFrame, sets: DataFrame, known: DataFrame, seed: int, bits: int, pairs: bool, chunk_sets: int) -> DataFrame:
    """All links, by exact counts within components: (a, b), or (k1, n) in one row a group."""
    sized = known.join(sets.select("k1", "n_shingles").dropDuplicates(["k1"]), "k1")
    chunks = F.greatest(F.ceil(F.sum("n_shingles") / (1 << 20)), F.least(F.ceil(F.count(F.lit(1)) / chunk_sets), F.lit(64)))
    dealt = sized.groupBy("component").agg(chunks.cast("long").alias("chunks"))
    own = known.join(dealt, "component").withColumn("chunk", F.pmod(F.xxhash64("k1"), "chunks"))
    # A component in one chunk shares a group with others; else each pair of chunks is a group.
    part = F.when(F.col("chunks") == 1, F.pmod(F.xxhash64("component"), F.lit(64 << bits))).otherwise(F.col("component"))
    own = own.withColumn("part", part).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("chunks") - 1)))
    own = own.select("k1", "component", "chunk", "part", F.least("chunk", "other").alias("lo"), F.greatest("chunk", "other").alias("hi"), (F.col("chunks") > 1).alias("dealt"))
    whole = _of_sets(texts, sets, known).mapInArrow(tidied(_of_wanted(seed, _whole)), WHOLE)
    grouped = own.join(whole, "k1").groupBy("dealt", "part", "lo", "hi")
    return grouped.applyInArrow(tidied_groups(_inside(pairs)), "a long, b long" if pairs else "k1 long, n long")


def near_links(docs: DataFrame, range_bytes: int = 8 << 20, chunk_sets: int = 256) -> DataFrame:
    """(a, b, doc_a, doc_b): each link of two different sets once, a < b; with the least doc_id of either set."""
    texts, sets, nodes, known, seed, bits = _resolved(docs, range_bytes)
    x, y = (nodes.select(F.col("k1").alias(k), F.col("least").alias(f"doc_{k}")) for k in ("a", "b"))
    links = _links_inside(texts, sets, known, seed, bits, True, chunk_sets)
    return links.join(x, "a").join(y, "b").select("a", "b", "doc_a", "doc_b")


def near_classes(docs: DataFrame, carried: str, range_bytes: int = 8 << 20) -> DataFrame:
    """(doc_id, carried, n_shingles, class) of each row: rows of one class reach each other by links; null without shingles.

    ``carried`` names a long column that tells rows of one doc_id apart.
    """
    _, sets, _, known, _, _ = _resolved(docs, range_bytes, carried)
    named = sets.join(known, "k1", "left")
    return named.select("doc_id", F.col("carried").alias(carried), "n_shingles", F.when(F.col("n_shingles") > 0, F.coalesce("component", "k1")).alias("class"))


def near_duplicates(docs: DataFrame, range_bytes: int = 8 << 20, chunk_sets: int = 256) -> DataFrame:
    """(doc_id, n_shingles, component_id, n_links) of each row.

    ``n_links`` is the number of different sets that the row's set reaches the similarity with: the rows
    of ``near_links`` that have it, counted where they are found, so that they need not travel.
    """
    texts, sets, nodes, known, seed, bits = _resolved(docs, range_bytes)
    found = _links_inside(texts, sets, known, seed, bits, False, chunk_sets)
    ends = found.groupBy("k1").agg(F.sum("n").alias("n_links"))
    named = nodes.join(known, "k1", "left").select("k1", "least", F.coalesce("component", "k1").alias("component"))
    ids = named.groupBy("component").agg(F.min("least").alias("component_id"))
    named = named.join(ids, "component").join(ends, "k1", "left").select("k1", "component_id", "n_links")
    lone = F.when(F.col("n_shingles") == 0, F.col("doc_id"))
    return sets.join(named, "k1", "left").select(
        "doc_id", "n_shingles", F.coalesce(lone, "component_id").alias("component_id"), F.coalesce("n_links", F.lit(0)).alias("n_links")
    )


def _resolved(docs: DataFrame, range_bytes: int, carried: str | None = None):
    """(texts, sets, nodes, components of nodes with a link, seed, bits)."""
    texts = docs.select("doc_id", "text", (F.col(carried) if carried else F.lit(None)).cast("long").alias("carried"))
    for seed in range(8):
        sets = cut(texts.mapInArrow(tidied(_sets(seed)), SETS))
        classes = sets.filter("n_shingles > 0").groupBy("k1").agg(
            F.min("doc_id").alias("least"), F.max("n_shingles").alias("n_shingles"), F.min("k2").alias("k2"), F.max("k2").alias("other"),
        )
        if classes.filter("k2 <> other").isEmpty():  # no 64-bit name stands for two sets
            break
    total = sets.agg(F.coalesce(F.sum("n_shingles"), F.lit(0))).first()[0] * 6
    bits = bits_for(total, range_bytes)
    blocks = texts.mapInArrow(tidied(_blocks(bits, seed)), BLOCKS)
    met = cut(blocks.groupBy("bucket").applyInArrow(tidied_groups(_runs), RUNS).distinct())
    released(docs.sparkSession)
    sketches = sets.filter("n_shingles > 0").select("k1", "n_shingles", "parity").dropDuplicates(["k1"])
    nodes = classes.select("k1", "least")
    # The least member with each other one.
    stars = met.select(F.col("lead").alias("a"), F.explode("members").alias("b")).filter("a <> b").distinct()
    x, y = (sketches.select(F.col("k1").alias(k), F.col("n_shingles").alias(f"n{k}"), F.col("parity").alias(v)) for k, v in (("a", "x"), ("b", "y")))
    stars = cut(stars.join(x, "a").join(y, "b").select("a", "b", "na", "nb", "x", "y").mapInArrow(tidied(_bound), "a long, b long"))
    links = cut(_linked(texts, sets, stars, seed), release=True)
    released(docs.sparkSession)
    known = _components_of(links)
    # Runs that hold several components yet: all pairs across them.
    members = met.select("run", F.explode("members").alias("k1")).join(known, "k1", "left")
    members = members.select("run", "k1", F.coalesce("component", "k1").alias("component"))
    sized = F.ceil(F.count(F.lit(1)) / ACROSS_CHUNK).cast("long").alias("chunks")
    open_runs = members.groupBy("run").agg(F.min("component").alias("low"), F.max("component").alias("high"), sized).filter("low <> high")
    left = members.join(open_runs.select("run", "chunks"), "run").join(sketches, "k1").withColumn("chunk", F.pmod(F.xxhash64("k1", "run"), "chunks"))
    # Short runs share groups; of a long one each pair of chunks is a group.
    part = F.when(F.col("chunks") == 1, F.pmod("run", F.lit(4 << bits))).otherwise(F.col("run"))
    left = left.withColumn("part", part).withColumn("other", F.explode(F.sequence(F.lit(0).cast("long"), F.col("chunks") - 1)))
    left = left.select(
        "run", "k1", "component", "n_shingles", "parity", "chunk", "part", F.least("chunk", "other").alias("lo"), F.greatest("chunk", "other").alias("hi"),
        (F.col("chunks") > 1).alias("dealt"),
    )
    across = left.groupBy("dealt", "part", "lo", "hi").applyInArrow(tidied_groups(_across), "a long, b long").distinct()
    across = cut(across.join(stars, ["a", "b"], "left_anti"))
    if not across.isEmpty():
        links = cut(links.unionAll(_linked(texts, sets, across, seed)), release=True)
        known = _components_of(links)
    return texts, sets, nodes, known, seed, bits


def _components_of(links: DataFrame) -> DataFrame:
    return components(links).select(F.col("node").alias("k1"), "component")


def _of_sets(texts: DataFrame, sets: DataFrame, wanted: DataFrame) -> DataFrame:
    """(k1, text): the text of the least id of each wanted set, and other texts of that id if there are any."""
    one = sets.join(wanted, "k1", "left_semi").groupBy("k1").agg(F.min("doc_id").alias("least"))
    return texts.join(one, texts["doc_id"].eqNullSafe(one["least"])).select("k1", "text")


def _linked(texts: DataFrame, sets: DataFrame, pairs: DataFrame, seed: int) -> DataFrame:
    """The pairs that reach the similarity, by their whole sets."""
    ends = pairs.select(F.explode(F.array("a", "b")).alias("k1")).distinct()
    whole = cut(_of_sets(texts, sets, ends).mapInArrow(tidied(_of_wanted(seed, _whole)), WHOLE), release=True)
    x = whole.select(F.col("k1").alias("a"), F.col("elements").alias("x"))
    y = whole.select(F.col("k1").alias("b"), F.col("elements").alias("y"))
    return pairs.join(x, "a").join(y, "b").select("a", "b", "x", "y").mapInArrow(tidied(_verify), "a long, b long").distinct()


def _bound(batches):
    for batch in batches:
        n = [batch.column(c).to_numpy() for c in ("na", "nb")]
        p = [np.frombuffer(b"".join(batch.column(c).to_pylist()), U64).reshape(-1, PARITIES // 64) for c in ("x", "y")]
        keep = pa.array(passes(*n, *p), pa.bool_())
        yield pa.RecordBatch.from_arrays([batch.column("a").filter(keep), batch.column("b").filter(keep)], ["a", "b"])
