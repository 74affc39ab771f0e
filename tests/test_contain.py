"""Every join type and embedding against the brute-force checker, over random sets."""

import random

import pytest
from random_sets import one

from nestspark.functions.model import NestedSet, contains, held_by
from nestspark.operators.contain import contain
from nestspark.operators.index import build
from nestspark.operators.query import QueryBatch
from nestspark.sources.shred import from_values


@pytest.fixture(scope="module")
def world(spark):
    rng = random.Random(7)
    data = {i: one(rng) for i in range(150)}
    queries = {i: one(rng, 2) for i in range(12)}
    data[150] = NestedSet.parse("{a,{b,{c}},{b,{d}}}")
    data[151] = NestedSet.parse("{a,{b,{c}}}")
    queries[25] = NestedSet.parse("{a,{b,{c},{d}}}")
    queries[26] = NestedSet.parse("{a,{c}}")
    queries[27] = NestedSet.parse("{}")
    queries[28] = NestedSet.parse("{a,{a},{b},{c},{a,b},{b,c},{a,c},{},{a,b,c},{a,{a}},{b,{a}},{c,{a}}}")  # 11 children
    data[152] = queries[28]
    index = build(from_values(spark, data))
    for df in (index.nodes, index.postings):
        df.cache()
    return QueryBatch.of(spark, queries), index, queries, data


def pairs(df):
    return {(r["qid"], r["key"]) for r in df.collect()}


def truth(queries, data, test):
    return {(i, j) for i, q in queries.items() for j, s in data.items() if test(q, s)}


@pytest.mark.parametrize("embedding", ["hom", "iso", "homeo"])
@pytest.mark.parametrize("join_type", ["subset", "equality", "superset", "overlap"])
def test_matrix(world, join_type, embedding):
    """Algorithms take turns, so that each meets each embedding and each join type."""
    batch, index, queries, data = world
    turn = ["subset", "equality", "superset", "overlap"].index(join_type) + ["hom", "iso", "homeo"].index(embedding)
    algorithm = "top_down" if turn % 2 else "bottom_up"
    got = pairs(contain(batch, index, join_type, embedding, algorithm, equality="per_node", superset="per_node"))
    assert got == truth(queries, data, lambda q, s: contains(q, s, join_type, embedding))


@pytest.mark.parametrize("embedding", ["hom", "iso", "homeo"])
def test_superset_by_definition(world, embedding):
    batch, index, queries, data = world
    got = pairs(contain(batch, index, "superset", embedding))
    assert got == truth(queries, data, lambda q, s: held_by(s, q, embedding))


def test_equality_by_definition(world):
    batch, index, queries, data = world
    assert pairs(contain(batch, index, "equality")) == truth(queries, data, lambda q, s: q == s)


def test_record_executor_and_rarest_first(world):
    batch, index, queries, data = world
    want = truth(queries, data, contains)
    assert pairs(contain(batch, index, executor="record")) == want
    assert pairs(contain(batch, index, strategy="rarest_first")) == want
    assert pairs(contain(batch, index, strategy="leaf_sets")) == pairs(contain(batch, index, strategy="leaf_sets", algorithm="top_down")) == want


@pytest.mark.parametrize("matcher", ["kuhn", "backtrack"])
def test_matchers_agree(world, matcher):
    batch, index, queries, data = world
    assert pairs(contain(batch, index, embedding="iso", matcher=matcher)) == truth(queries, data, lambda q, s: contains(q, s, "subset", "iso"))


def test_range_equals_path(world):
    batch, index, queries, data = world
    assert pairs(contain(batch, index, embedding="homeo", structural="range")) == truth(queries, data, lambda q, s: contains(q, s, "subset", "homeo"))


def test_heads_hold_the_truth_and_more(world):
    batch, index, queries, data = world
    heads = pairs(contain(batch, index, algorithm="top_down", branching="heads"))
    want = truth(queries, data, contains)
    assert want <= heads and (25, 150) in heads - want


def test_anchor_any(world):
    batch, index, queries, data = world
    got = {(r["qid"], r["key"]) for r in contain(batch, index, anchor="any").collect()}
    assert got == truth(queries, data, lambda q, s: any(contains(q, d) for d in s.walk()))


def test_overlap_and_fraction(world):
    batch, index, queries, data = world
    assert pairs(contain(batch, index, "overlap", eps=2)) == truth(queries, data, lambda q, s: contains(q, s, "overlap", eps=2))
    got = pairs(contain(batch, index, min_fraction=0.5))
    assert got == truth(queries, data, lambda q, s: contains(q, s, fraction=0.5))


def test_table_of_queries(world, spark):
    batch, index, queries, data = world
    table = QueryBatch.from_table(from_values(spark, queries))
    assert pairs(contain(table, index)) == truth(queries, data, contains)


def test_bad_options(world):
    batch, index, _, _ = world
    for bad in ({"branching": "heads"}, {"leaf_axis": "descendant"}, {"eps": 0}, {"join_type": "x"}):
        with pytest.raises(ValueError):
            contain(batch, index, **bad)
