"""Benchmark queries: records of a collection, half of them distorted so that they have no answer."""

from __future__ import annotations

import hashlib

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from nestspark.functions.model import NestedSet
from nestspark.operators.naive import value_of
from nestspark.sources.shred import Shredded

FRESH = "~found nowhere~"


def pick(shredded: Shredded, n: int = 100, seed: int = 42) -> dict[int, NestedSet]:
    """The first ``n`` records in the order of a hash of their key, as values on the driver."""
    roots = shredded.nodes.filter("depth = 0").select("rec_id")
    keys = roots.orderBy(F.md5(F.concat_ws("/", F.lit(str(seed)), "rec_id").cast("binary")), "rec_id").limit(n)
    chosen = Shredded(shredded.nodes.join(F.broadcast(keys), "rec_id", "left_semi")).packed()
    return {r["rec_id"]: value_of(r["tree"]) for r in chosen.collect()}


def _spot(value: NestedSet, at: str) -> NestedSet:
    """The set to change: the root, the first deepest set, or one that a hash of the value picks."""
    if at == "root":
        return value
    sets = list(value.walk())
    if at == "deepest":
        depth = {value: 0}
        for s in sets:
            for c in s.children:
                depth[c] = max(depth.get(c, 0), depth[s] + 1)
        return max(sets, key=lambda s: (depth[s], s.canonical()))
    return sets[int(hashlib.md5(value.canonical().encode()).hexdigest()[:8], 16) % len(sets)]


def _put(value: NestedSet, spot: NestedSet, new: NestedSet) -> NestedSet:
    """``value`` with one set like ``spot`` exchanged."""
    if value == spot:
        return new
    for c in value.ordered():
        if any(s == spot for s in c.walk()):
            return NestedSet(value.leaves, (value.children - {c}) | {_put(c, spot, new)})
    return value


def distort(value: NestedSet, how: str = "fresh", at: str = "root", other: NestedSet | None = None) -> NestedSet:
    """A value with an atom found nowhere (``fresh``), or with one of ``other``'s atoms in place of its own (``structural``),
    in its root, its first deepest set, or a set picked by a hash (``at``: root, deepest, random). Whether a structural query
    has no answer is for ``without_answers`` to say."""
    if at not in ("root", "deepest", "random") or how not in ("fresh", "structural"):
        raise ValueError("unknown way to distort")
    spot = _spot(value, at)
    if how == "fresh":
        return _put(value, spot, NestedSet(spot.leaves | {FRESH}, spot.children))
    theirs = sorted(a for s in other.walk() for a in s.leaves if a not in spot.leaves)
    if not theirs or not spot.leaves:
        return _put(value, spot, NestedSet(spot.leaves | set(theirs[:1]), spot.children))
    return _put(value, spot, NestedSet((spot.leaves - {min(spot.leaves)}) | {theirs[0]}, spot.children))


def without_answers(spark: SparkSession, index, queries: dict[int, NestedSet], **options) -> dict[int, NestedSet]:
    """The queries that have no answer in a collection: what structural distortion gives must be checked."""
    from nestspark.operators.contain import contain
    from nestspark.operators.query import QueryBatch

    found = contain(QueryBatch.of(spark, queries), index, **options).select("qid").distinct()
    answered = {r["qid"] for r in found.collect()}  # one row a query of a batch that the driver holds
    return {k: v for k, v in queries.items() if k not in answered}


def benchmark(shredded: Shredded, n: int = 100, seed: int = 42, how: str = "fresh", at: str = "root") -> tuple[dict, dict]:
    """(positive, negative) halves of ``n`` picked queries."""
    values = sorted(pick(shredded, n, seed).items())
    good, bad = values[::2], values[1::2]
    spare = [v for _, v in values]
    return dict(good), {k: distort(v, how, at, spare[(i * 2) % len(spare)]) for i, (k, v) in enumerate(bad)}
