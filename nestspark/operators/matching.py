"""Distinct images for sibling query sets: a bipartite matching at each pair of sets.

Sets of a tree have distinct children, so an embedding is injective as soon as siblings' images are distinct.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType

#: Hall's condition looks at all subsets of the query's children; beyond so many, paths are augmented instead.
MOST_SUBSETS = 10


def injective(images: DataFrame, matcher: str, most_children: int) -> DataFrame:
    """(qid, qn, rec_id, pre, matched): the greatest number of query children with distinct images.

    By Hall's theorem all c children can be matched iff each subset of them has as many images in all;
    ``hall`` reports c or 0, in built-in functions alone while no query set has more than MOST_SUBSETS children.
    ``kuhn`` augments paths, ``backtrack`` tries assignments.
    """
    keys = ["qid", "qn", "rec_id", "pre"]
    if most_children > 62 or matcher in ("kuhn", "backtrack"):
        pairs = images.groupBy(*keys).agg(F.array_sort(F.collect_set(F.struct("child_no", "image"))).alias("pairs"))
        count = _kuhn if matcher != "backtrack" else _backtrack
        return pairs.select(*keys, count("pairs.child_no", "pairs.image").alias("matched"))
    bit = F.expr("shiftleft(1L, child_no)")
    masks = images.groupBy(*keys, "image").agg(F.bit_or(bit).alias("m")).groupBy(*keys).agg(F.collect_list("m").alias("ms"), F.bit_or("m").alias("all"))
    # Subsets of the children that have any image; children without one make ``matched`` too small anyway.
    subsets = F.expr("sequence(1L, shiftleft(1L, length(bin(all))) - 1)")
    enough = F.forall(subsets, lambda s: (s.bitwiseAND(F.col("all")) != s) | (F.size(F.filter("ms", lambda m: m.bitwiseAND(s) != 0)) >= F.bit_count(s)))
    if most_children <= MOST_SUBSETS:
        return masks.select(*keys, F.when(enough, F.bit_count("all")).otherwise(0).cast("int").alias("matched"))
    small = F.length(F.bin("all")) <= MOST_SUBSETS
    done = masks.filter(small).select(*keys, F.when(enough, F.bit_count("all")).otherwise(0).cast("int").alias("matched"))
    rest = masks.filter(~small).select(*keys, _kuhn_masks("ms").alias("matched"))
    return done.unionAll(rest)


def augment(options: dict[int, list[int]]) -> int:
    """Size of a greatest matching of left vertices to the right ones they may have: paths are grown breadth first."""
    owner: dict[int, int] = {}  # of each right vertex that is taken
    for start in options:
        came: dict[int, tuple] = {}  # right vertex: (left vertex it was reached from, that one's own right vertex)
        queue, end = [(start, None)], None
        for left, own in queue:
            for right in options[left]:
                if right not in came:
                    came[right] = (left, own)
                    if right not in owner:
                        end = right
                        break
                    queue.append((owner[right], right))
            if end is not None:
                break
        while end is not None:  # turn the path over
            left, before = came[end]
            owner[end] = left
            end = before
    return len(owner)


def assign(options: list[list[int]], used: frozenset[int] = frozenset()) -> int:
    """Most left vertices that get distinct right ones, by trying all assignments."""
    if not options:
        return 0
    best = assign(options[1:], used)
    for w in options[0]:
        if w not in used:
            best = max(best, 1 + assign(options[1:], used | {w}))
        if best == len(options):
            break
    return best


def _options(children, images) -> dict[int, list[int]]:
    out: dict[int, list[int]] = {}
    for c, i in zip(children, images):
        out.setdefault(int(c), []).append(int(i))
    return out


@F.pandas_udf(IntegerType())
def _kuhn(children: pd.Series, images: pd.Series) -> pd.Series:
    return pd.Series([augment(_options(c, i)) for c, i in zip(children, images)])


@F.pandas_udf(IntegerType())
def _backtrack(children: pd.Series, images: pd.Series) -> pd.Series:
    return pd.Series([assign(list(_options(c, i).values())) for c, i in zip(children, images)])


@F.pandas_udf(IntegerType())
def _kuhn_masks(masks: pd.Series) -> pd.Series:
    def one(ms) -> int:
        return augment({b: [i for i, m in enumerate(ms) if int(m) >> b & 1] for b in range(63) if any(int(m) >> b & 1 for m in ms)})

    return pd.Series([one(ms) for ms in masks])
