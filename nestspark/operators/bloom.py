"""Bloom filters at the root of records: which records can't answer a query, told from a few bits.

A filter is an array of 64-bit words for each level (``levels``), one for all levels (``root``), or one over
(parent atom, child atom) pairs (``paths``). Which test is sound depends on the join and the embedding;
where none is, ``survivors`` refuses.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nestspark.operators.index import SetIndex
from nestspark.operators.query import QueryBatch


def position(atom: Column, m: int, hash: str, nth: int = 0) -> Column:
    if hash == "md5":
        salted = F.concat(F.lit(f"{nth}#"), atom) if nth else atom
        return F.pmod(F.conv(F.substring(F.md5(salted.cast("binary")), 1, 8), 16, 10).cast("long"), F.lit(m)).cast("int")
    return F.pmod(F.xxhash64(atom, F.lit(nth)), F.lit(m)).cast("int")


def words(position_col: str, m: int) -> list[Column]:
    """Aggregates that set a bit at each position, in 64-bit words."""
    bit = F.expr(f"shiftleft(1L, {position_col} % 64)")
    return [F.coalesce(F.bit_or(F.when(F.floor(F.col(position_col) / 64) == w, bit)), F.lit(0).cast("long")).alias(f"w{w}") for w in range(-(-m // 64))]


@dataclass(frozen=True)
class Filters:
    """``bits``: (rec_id[, depth], w0, w1, ...) of the collection; queries are filtered by the same expressions."""

    bits: DataFrame
    kind: str
    m: int
    k: int
    hash: str
    rare: DataFrame | None


def _atoms(pairs: DataFrame, keys: list[str], m: int, k: int, hash: str) -> DataFrame:
    placed = pairs.select(*keys, F.explode(F.array(*[position(F.col("atom"), m, hash, i) for i in range(k)])).alias("p"))
    return placed.groupBy(*keys).agg(*words("p", m))


def _paths(leaves: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, atom) of parent-child atom pairs; ``leaves`` has keys, node, parent and atom."""
    up = leaves.select(*keys, F.col("node").alias("parent"), F.col("atom").alias("above"))
    return leaves.join(up, [*keys, "parent"]).select(*keys, F.concat_ws("\x1f", "above", "atom").alias("atom"))


def attach(index: SetIndex, m: int = 20, k: int = 1, kind: str = "root", atoms: str = "all", rare_fraction: float = 0.5, hash: str = "xx") -> Filters:
    """Filters of all records. With ``atoms="rare"`` only the least frequent part of the atoms enters, of data and queries alike."""
    if kind not in ("root", "levels", "paths") or atoms not in ("all", "rare") or k < 1 or m < 1:
        raise ValueError("unknown kind of filter")
    postings, rare = index.postings, None
    if atoms == "rare":
        stats = index.postings.groupBy("atom").agg(F.count(F.lit(1)).alias("n_postings"))
        limit = stats.agg(F.percentile("n_postings", rare_fraction)).first()[0] or 0
        rare = stats.filter(F.col("n_postings") <= limit).select("atom")
        postings = postings.join(rare, "atom", "left_semi")
    if kind == "paths":
        own = postings.select("rec_id", F.col("pre").alias("node"), F.col("parent_pre").alias("parent"), "atom")
        bits = _atoms(_paths(own, ["rec_id"]), ["rec_id"], m, k, hash)
    else:
        bits = _atoms(postings, ["rec_id"] + ["depth"] * (kind == "levels"), m, k, hash)
    return Filters(bits, kind, m, k, hash, rare)


def sound(kind: str, join_type: str, embedding: str, rare: bool, superset: str = "definition", leaf_axis: str = "child") -> bool:
    """Whether the test that ``survivors`` makes keeps all answers."""
    if kind == "paths":
        return join_type in ("subset", "equality") and embedding != "homeo"
    if join_type == "superset":
        return superset == "definition"
    if join_type == "overlap":
        return not rare and embedding != "homeo"
    return leaf_axis == "child" or kind == "root"


def survivors(filters: Filters, batch: QueryBatch, index: SetIndex, join_type: str = "subset", embedding: str = "hom", superset: str = "definition") -> DataFrame:
    """(qid, rec_id) that pass. Every record is tested against every query of the batch, which is broadcast."""
    if not sound(filters.kind, join_type, embedding, filters.rare is not None, superset):
        raise ValueError(f"a filter of kind {filters.kind} may lose answers of {join_type} under {embedding}")
    if not batch.small:
        raise ValueError("filters are for batches of values; join tables without")
    atoms = batch.atoms.join(batch.nodes.select("qid", "qn", "parent_qn", F.col("depth").alias("depth")), ["qid", "qn"])
    if filters.rare is not None:
        atoms = atoms.join(filters.rare, "atom", "left_semi")
    n = -(-filters.m // 64)
    w = [f"w{i}" for i in range(n)]
    if filters.kind == "paths":
        own = atoms.select("qid", F.col("qn").alias("node"), F.col("parent_qn").alias("parent"), "atom")
        asked = _atoms(_paths(own, ["qid"]), ["qid"], filters.m, filters.k, filters.hash)
    else:
        asked = _atoms(atoms, ["qid"] + ["depth"] * (filters.kind == "levels"), filters.m, filters.k, filters.hash)
    every = batch.nodes.select("qid").distinct()
    records = index.nodes.filter("depth = 0").select("rec_id")
    data = filters.bits
    if filters.kind == "levels":
        # Columns for each level of the query. Under homeo what stands at level i may be found at any level from i on.
        top = batch.depth + 1
        deep = embedding == "homeo"
        asked = _by_level(asked, "qid", w, top, deep and join_type == "superset")
        data = _by_level(data, "rec_id", w, top, deep and join_type != "superset")
        w = [f"{x}_{i}" for i in range(top) for x in w]
    q = every.join(asked, "qid", "left").select("qid", *[F.coalesce(c, F.lit(0)).alias(f"q_{c}") for c in w])
    s = records.join(data, "rec_id", "left").select("rec_id", *[F.coalesce(c, F.lit(0)).alias(c) for c in w])
    test = F.lit(True)
    hit = F.lit(False)
    for c in w:
        a, b = F.col(f"q_{c}"), F.col(c)
        if join_type == "superset":
            test = test & (b.bitwiseAND(F.bitwise_not(a)) == 0)
        elif join_type == "overlap":
            hit = hit | (a.bitwiseAND(b) != 0)
        else:
            test = test & (a.bitwiseAND(F.bitwise_not(b)) == 0)
    if join_type == "overlap":
        test = hit
    return s.crossJoin(F.broadcast(q)).filter(test).select("qid", "rec_id")


def _by_level(bits: DataFrame, key: str, w: list[str], top: int, deep: bool) -> DataFrame:
    """Columns w_i of level i, or, with ``deep``, of all levels from i on."""
    at = lambda i: (F.col("depth") >= i) if deep else (F.col("depth") == i)
    return bits.groupBy(key).agg(*[F.coalesce(F.bit_or(F.when(at(i), F.col(x))), F.lit(0).cast("long")).alias(f"{x}_{i}") for i in range(top) for x in w])
