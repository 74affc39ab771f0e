"""The worked example, the traps, filters, baselines, sources and streams on small inputs."""

import random

import pytest
from random_sets import one

from nestspark.functions.model import NestedSet, contains
from nestspark.operators import bloom, contain as con, flat, naive
from nestspark.operators.cache import HotLists
from nestspark.operators.contain import candidates, contain
from nestspark.operators.index import build, store
from nestspark.operators.matching import augment
from nestspark.operators.query import QueryBatch
from nestspark.plans import metrics
from nestspark.sources.shred import from_literals, from_values, html_value, json_value

# The collection and query of the worked example.
PEOPLE = {
    1: "{London, UK, {UK, {A, B, C, car, motorbike}}}",
    2: "{Boston, USA, {USA, VA, {A, B, car}}, {UK, {A, motorbike}}}",
}


@pytest.fixture(scope="module")
def people(spark):
    return build(from_literals(spark, PEOPLE))


def keys(df):
    return sorted((r["qid"], r["key"]) for r in df.collect())


def test_worked_example(spark, people):
    batch = QueryBatch.of(spark, {1: "{USA,{UK,{A,motorbike}}}"})
    for algorithm in ("bottom_up", "top_down"):
        assert keys(contain(batch, people, algorithm=algorithm)) == [(1, 2)]
    lists = {r["atom"]: len(r["list"]) for r in people.as_inverted_lists().collect()}
    assert lists == {"London": 1, "UK": 3, "A": 3, "B": 2, "C": 1, "car": 2, "motorbike": 2, "Boston": 1, "USA": 2, "VA": 1}
    inner = [r for r in candidates(batch, people).collect() if r["depth_s"] == 2]
    assert len(inner) == 2  # one set of each person holds both A and motorbike


def test_lists_of_the_worked_runs(spark, people):
    """What each step of the two runs holds. Tim is record 2, Sue 1; sets are told by their atoms."""
    name = {("Boston", "USA"): "tim", ("USA", "VA"): "m1", ("A", "B", "car"): "m2", ("UK",): "m3", ("A", "motorbike"): "m4"}
    name |= {("London", "UK"): "sue", ("A", "B", "C", "car", "motorbike"): "n2"}
    at = {}
    for r in people.nodes.collect():
        own = name[tuple(r["leaves"])]
        at[r["rec_id"], r["pre"]] = "n1" if r["rec_id"] == 1 and own == "m3" else own
    batch = QueryBatch.of(spark, {1: "{USA,{UK,{A,motorbike}}}"})
    depth = {r["qn"]: r["depth"] for r in batch.nodes.collect()}
    covers = candidates(batch, people)
    named = lambda df: {d: {at[r["rec_id"], r["pre"]] for r in df.collect() if depth[r["qn"]] == d} for d in range(3)}
    # Lists of the query's sets before any structure: USA; UK; A and motorbike.
    assert named(covers) == {0: {"tim", "m1"}, 1: {"sue", "n1", "m3"}, 2: {"m4", "n2"}}
    levels = [con._level(batch, covers, d) for d in range(3)]
    # Top-down: the paths from USA on; a child below a kept set at each step.
    down = con._reduce(batch, levels, "hom")
    assert [named(x)[d] for d, x in enumerate(down)] == [{"tim", "m1"}, {"m3"}, {"m4"}]
    # Bottom-up: heads with children in the lists below.
    up = con._up_step(levels[2], None, "hom", "path", "hall", 1)
    assert named(up)[2] == {"m4", "n2"}
    up = con._up_step(levels[1], up, "hom", "path", "hall", 1)
    assert named(up)[1] == {"m3", "n1"}
    up = con._up_step(levels[0], up, "hom", "path", "hall", 1)
    assert named(up)[0] == {"tim"}
    # One step of list joins: UK below London.
    step = contain(QueryBatch.of(spark, {1: "{London,{UK}}"}), people, anchor="any")
    assert {at[r["key"], r["pre"]] for r in step.collect()} == {"sue"}


def test_anchoring(spark, people):
    batch = QueryBatch.of(spark, {1: "{USA,{A,B}}"})
    assert keys(contain(batch, people)) == []
    assert len(contain(batch, people, anchor="any").collect()) == 1


@pytest.mark.parametrize("kind", ["root", "levels", "paths"])
@pytest.mark.parametrize("atoms", ["all", "rare"])
def test_filters_lose_nothing(spark, kind, atoms):
    rng = random.Random(3)
    data, queries = {i: one(rng, 2) for i in range(60)}, {i: one(rng, 1) for i in range(8)}
    index, batch = build(from_values(spark, data)), QueryBatch.of(spark, queries)
    filters = bloom.attach(index, 70, k=2, kind=kind, atoms=atoms)
    for join_type, embedding in (("subset", "hom"), ("subset", "homeo"), ("superset", "hom"), ("overlap", "hom")):
        if not bloom.sound(kind, join_type, embedding, atoms == "rare"):
            with pytest.raises(ValueError):
                bloom.survivors(filters, batch, index, join_type, embedding)
            continue
        passed = {(r["qid"], r["rec_id"]) for r in bloom.survivors(filters, batch, index, join_type, embedding).collect()}
        assert set(keys(contain(batch, index, join_type, embedding))) <= passed


def test_baselines_and_cache_agree(spark):
    rng = random.Random(5)
    data, queries = {i: one(rng, 2) for i in range(50)}, {i: one(rng, 1) for i in range(6)}
    sets = from_values(spark, data)
    index, batch = build(sets), QueryBatch.of(spark, queries)
    want = sorted((i, j) for i, q in queries.items() for j, s in data.items() if contains(q, s))
    assert keys(naive.per_pair(batch, sets.packed())) == want
    assert keys(naive.compiled_scan(batch, sets.packed())) == want
    hot = HotLists(index, 2)
    assert keys(contain(batch, index, cache=hot)) == want
    hot.close()


def test_flat_ways_agree(spark):
    sets = spark.createDataFrame([(1, ["a", "b"]), (2, ["a"]), (3, [])], "key long, atoms array<string>")
    asked = spark.createDataFrame([(1, ["a"]), (2, ["a", "b"]), (3, ["z"]), (4, [])], "qid long, atoms array<string>")
    want = [(1, 1), (1, 2), (2, 1), (4, 1), (4, 2), (4, 3)]
    assert keys(flat.subset_join(asked, sets)) == keys(flat.signature_join(asked, sets)) == keys(flat.hash_join(asked, sets)) == want


def test_literals():
    assert NestedSet.parse('{a, "b, c", {d}, {d}}') == NestedSet.of(["a", "b, c", NestedSet.of(["d"])])
    for bad in ("{a", "a", "{a}}", ""):
        with pytest.raises(ValueError):
            NestedSet.parse(bad)


def test_json_and_html_values():
    assert json_value({"a": 1, "b": {"c": True}, "d": None}) == NestedSet.parse("{a:1,{b,c:true}}")
    assert json_value([1, 1], multiset=True) == NestedSet.parse("{1,1#2}")
    page = html_value("<html><body><p>Hi <br>you<div class=x>there</body></html>")
    assert page.leaves == {"tag:html"} and contains(NestedSet.parse("{tag:html,{tag:body,{tag:p,hi,{tag:br}}}}"), page)


def test_index_round_trip(spark, people, tmp_path):
    from nestspark.operators.index import SetIndex

    people.write(str(tmp_path))
    back = SetIndex.read(spark, str(tmp_path))
    assert (back.buckets, back.stored) == (people.buckets, True)
    batch = QueryBatch.of(spark, {1: "{UK}"})
    assert keys(contain(batch, back)) == [(1, 1)]
    assert {r["rec_id"] for r in back.lists(spark.createDataFrame([("car",)], "atom string")).collect()} == {1, 2}
    plan = back.asked_by(batch)._jdf.queryExecution().toString()
    assert "PartitionFilters: [atom_bucket" in plan.replace("#", " #").replace("isnotnull(", "") or "atom_bucket" in plan.split("PartitionFilters")[1][:200]


def test_filters_and_hot_lists_read_less(spark):
    """Survivors of a filter are what postings are read of; hot lists serve most list accesses."""
    rng = random.Random(9)
    data = {i: one(rng, 2, "abcdefghij", 1) for i in range(200)}
    queries = {i: NestedSet.of([*data[i].leaves, f"only{i}"]) for i in range(0, 200, 20)}
    index, batch = build(from_values(spark, data)), QueryBatch.of(spark, queries)
    passed = bloom.survivors(bloom.attach(index, 256), batch, index)
    few = passed.select("rec_id").distinct().count()
    assert few < 100
    plan = contain(batch, index, survivors=passed)
    assert plan.collect() == []
    hot = HotLists(index, 5)
    lists, hits = hot.hits(batch).first()
    hot.close()
    assert hits and lists > hits


def test_bags_and_lists(spark):
    from pyspark.sql import functions as F

    from nestspark.sources.shred import bag, positions

    df = spark.createDataFrame([(["b", "a", "b", None, "b"],), ([],), (None,)], "x array<string>")
    got = [tuple(r) for r in df.select(F.array_sort(bag(F.col("x"))), positions(F.col("x"))).collect()]
    assert got == [(["a", "b", "b#2", "b#3"], ["0:b", "1:a", "2:b", None, "4:b"]), ([], []), (None, None)]


def test_stream_equals_table(spark, sf, tmp_path):
    from nestspark.functions.session import table
    from nestspark.streaming import standing

    events = table(spark, sf, "events")
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    batch = QueryBatch.of(spark, {1: "{purchase}"})
    run = standing.standing_queries(stream, batch).writeStream.format("memory").queryName("standing").trigger(availableNow=True).start()
    run.awaitTermination()
    assert keys(spark.table("standing")) == keys(standing.standing_queries(events, batch))


@pytest.mark.parametrize("options", [{}, {"embedding": "iso"}, {"embedding": "homeo"}, {"algorithm": "top_down"}, {"strategy": "leaf_sets"}])
def test_plans_stay_native(spark, people, options):
    plan = contain(QueryBatch.of(spark, {1: "{USA,{UK,{A}},{VA}}"}), people, **options)
    text = plan._jdf.queryExecution().toString()
    assert "Python" not in text and "CartesianProduct" not in text and "NestedLoop" not in text
    counts = metrics.plan_counts(plan)
    assert counts["Exchange"] <= (70 if options.get("strategy") else 40) and counts["BroadcastHashJoin"] >= 1


def test_long_matchings():
    """Paths through a thousand children, for which recursion would be too deep."""
    n = 1500
    assert augment({i: [i, i + 1] if i else [0, 1] for i in range(n)}) == n
    chain = {i: [i + 1, i] for i in range(n)} | {n: [1]}
    assert augment(chain) == n + 1
    assert augment({0: [0], 1: [0], 2: [0, 1]}) == 2


def test_long_lists_are_in_parts(spark, tmp_path):
    data = {i: NestedSet.of(["all", f"a{i}"]) for i in range(300)}
    index = store(from_values(spark, data), str(tmp_path), buckets=2, rows_a_file=50)
    files = {}
    for f in index.postings.inputFiles():
        files.setdefault(f.split("atom_bucket=")[1].split("/")[0], []).append(f)
    assert index.buckets == 2 and max(map(len, files.values())) >= 3
    assert len(contain(QueryBatch.of(spark, {1: "{all}"}), index).collect()) == 300


def test_counters_stay_below_their_bound(spark):
    rng = random.Random(4)
    index = build(from_values(spark, {i: one(rng, 3) for i in range(80)}))
    for seed in range(5):
        r = metrics.counters(QueryBatch.of(spark, {1: one(random.Random(seed), 2, least=1)}), index).first()
        assert r["postings_read"] <= r["bound"]


def test_pages_and_negative_queries(spark, sf):
    from nestspark.plans import workload
    from nestspark.sources import collections as col
    from nestspark.sources.shred import Shredded

    rows = {r["page_id"]: html_value(r["html"]) for r in spark.read.parquet(f"{sf}/pages.parquet").limit(30).collect()}
    index = build(from_values(spark, rows))
    batch = QueryBatch.of(spark, {1: "{tag:html,{tag:body,{tag:nav}}}"} | dict(list(rows.items())[:3]))
    want = sorted((i, k) for i, q in batch.values.items() for k, s in rows.items() if contains(q, s))
    assert keys(contain(batch, index)) == want and want
    spots = set()
    for i in list(rows)[:10]:
        for at in ("root", "deepest", "random"):
            changed = workload.distort(rows[i], at=at)
            found = [s for s in changed.walk() if workload.FRESH in s.leaves]
            assert len(found) == 1 and not any(contains(changed, s) for s in rows.values())
            spots.add((at, changed.height - found[0].height))
    assert len({d for a, d in spots if a == "random"}) > 2
    asked = {1: "{tag:html}", 2: "{nowhere}"}
    assert list(workload.without_answers(spark, index, {k: NestedSet.parse(v) for k, v in asked.items()})) == [2]
