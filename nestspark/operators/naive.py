"""Baselines without an index: every record is read and tested against every query."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType

from nestspark.functions.model import NestedSet, contains
from nestspark.operators.query import QueryBatch


def value_of(tree) -> NestedSet:
    """A value from its packed rows, children before parents."""
    kids: dict[int, list] = {}
    out = NestedSet()
    for n in sorted(tree, key=lambda n: -n["pre"]):
        out = NestedSet.of([*n["leaves"], *kids.pop(n["pre"], [])])
        kids.setdefault(n["parent"], []).append(out)
    return out


def per_pair(batch: QueryBatch, packed: DataFrame, embedding: str = "hom", join_type: str = "subset", eps: int = 1) -> DataFrame:
    """(qid, key): a subtree test on each pair, in Arrow batches of records. The batch of values goes with the function."""
    queries = dict(batch.values)

    @F.pandas_udf(ArrayType(LongType()))
    def test(trees: pd.Series) -> pd.Series:
        found = []
        for tree in trees:
            s = value_of(tree)
            found.append([i for i, q in queries.items() if contains(q, s, join_type, embedding, eps)])
        return pd.Series(found)

    return packed.select(F.col("rec_id").alias("key"), F.explode(test("tree")).alias("qid")).select("qid", "key")


def _node(q: NestedSet, tree: Column, at: Column) -> Column:
    """Whether the set ``at`` of a packed tree is an image of q."""
    test = F.lit(True) if not q.leaves else F.size(F.array_except(F.array(*map(F.lit, sorted(q.leaves))), at["leaves"])) == 0
    for c in q.ordered():
        test = test & F.exists(tree, _child(c, tree, at))
    return test


def _child(c: NestedSet, tree: Column, at: Column):
    return lambda n: (n["parent"] == at["pre"]) & _node(c, tree, n)


def compiled_scan(batch: QueryBatch, packed: DataFrame) -> DataFrame:
    """(qid, key): each query as one predicate over the packed record, in built-in functions."""
    tree = F.col("tree")
    hits = [F.when(_node(q, tree, tree[0]), F.lit(i).cast("long")) for i, q in batch.values.items()]
    return packed.select(F.col("rec_id").alias("key"), F.explode(F.array_compact(F.array(*hits))).alias("qid")).select("qid", "key")
