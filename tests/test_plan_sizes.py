"""Plans and intermediate results that stay small where a collection is deep or large."""

import pytest

from nestspark import experiments
from nestspark.functions.model import NestedSet
from nestspark.operators import contain as con
from nestspark.operators.index import build
from nestspark.operators.query import QueryBatch
from nestspark.sources import generator, synth
from nestspark.sources.shred import NODES, from_literals, from_values, tree_rows


@pytest.mark.parametrize("kind, depth", [("deep", 4), ("wide", 3), ("deep", 7)])
def test_synthetic_levels_are_read_once(spark, kind, depth):
    """A level's rows are made by one explosion for each level above, and each level is in the plan once."""
    n = 20
    made = synth.nested_sets(spark, n, kind, "zipf", 0.7, max_depth=depth, max_nodes=1 << 30, hash="md5").nodes
    plan = made._jdf.queryExecution().analyzed().toString()
    assert plan.count("Generate explode") == depth * (depth + 1) // 2
    names = [f.split()[0] for f in NODES.split(", ")]
    options = generator.DEFAULTS | {"kind": kind, "dist": "zipf", "depth": str(depth)}
    want = [r for rec in range(n) for r in tree_rows(rec, generator.value(rec, options))]
    assert sorted(tuple(r[c] for c in names) for r in made.collect()) == sorted(want)


@pytest.mark.parametrize("algorithm", ["bottom_up", "top_down"])
def test_deep_batches_in_steps(spark, algorithm):
    """A batch of four levels: what is left to run at the end has no postings in it any more, only frames that were written."""
    sets = {1: "{a,{b,{c,{d,{e}}}}}", 2: "{a,{b,{c,{d}}}}", 3: "{a,x,{b,{c,{d,{e,f},{g}}},y}}"}
    got = con.contain(QueryBatch.of(spark, {7: "{a,{b,{c,{d,{e}}}}}"}), build(from_literals(spark, sets)), algorithm=algorithm)
    assert got._jdf.queryExecution().analyzed().toString().count("Generate") == 0
    assert sorted(map(tuple, got.collect())) == [(7, 1), (7, 3)]


def test_candidates_lie_as_deep_as_their_query_set(spark):
    index = build(from_literals(spark, {1: "{a,{b,{a},{b}}}", 2: "{b,{a,{b}}}"}))
    batch = QueryBatch.of(spark, {1: "{a,{b}}"})
    at = lambda how: sorted((r["rec_id"], r["qn"], r["depth_s"]) for r in con.candidates(batch, index, at=how).collect())
    assert at("same") == [(1, 0, 0), (1, 1, 1)]
    assert at("below") == [(1, 0, 0), (1, 1, 1), (1, 1, 2), (2, 1, 2)]
    assert sorted(map(tuple, con.contain(batch, index).collect())) == [(1, 1)]


def test_relational_levels_are_shuffled_once(spark, sf):
    """Lines, orders and customers meet by one exchange for each side of each join; node rows are not dealt again when they are stored."""
    from nestspark.sources import collections as col

    made = col.customers(spark, sf)
    plan = made.nodes._jdf.queryExecution().analyzed().toString()
    assert made.by_record and plan.count("lineitem.parquet") <= 1 and plan.count("Generate posexplode") == 1 and plan.count("Union") == 0


def test_large_collections_store_nodes_alone(spark, tmp_path, monkeypatch):
    """Postings read out of the nodes are the same as written ones, and the hashes left out come back."""
    from nestspark.operators import index as ix

    sets = from_literals(spark, {1: "{a,{b,{c}},{d}}", 2: "{a,{b}}", 3: "{x,{}}"})
    monkeypatch.setattr(ix, "MOST_WRITTEN", 3)
    got = ix.store(sets, str(tmp_path / "large"))
    assert not (tmp_path / "large" / "postings").exists()
    rows = lambda df: sorted(map(str, df.drop("atom_bucket").collect()))
    assert rows(got.nodes.select(sets.nodes.columns)) == rows(sets.nodes) and rows(got.postings) == rows(build(sets).postings)
    assert sorted(map(tuple, con.contain(QueryBatch.of(spark, {1: "{a,{b}}"}), got).collect())) == [(1, 1), (1, 2)]


def test_batches_of_values_run_no_job(spark):
    """Queries that the driver knows are rows in the plan; a table of the same sets gives the same batch by a window."""
    values = {5: NestedSet.parse("{a,{b,{c},{d}},{},{x,y}}"), 9: NestedSet.parse("{}")}
    batch, table = QueryBatch.of(spark, values), QueryBatch.from_table(from_values(spark, values))
    for own, other in ((batch.nodes, table.nodes), (batch.atoms, table.atoms), (batch.canons, table.canons)):
        plan = own._jdf.queryExecution().optimizedPlan().toString()
        assert "LocalRelation" in plan and "Window" not in plan and "RDD" not in plan
        assert own.dtypes == other.dtypes and sorted(own.collect()) == sorted(other.collect())
    assert (batch.depth, batch.most_children, batch.bare) == (table.depth, table.most_children, table.bare)
    assert QueryBatch.of(spark, {}).nodes.collect() == []


@pytest.mark.parametrize("cached", [False, True])
@pytest.mark.parametrize("algorithm", ["bottom_up", "top_down"])
def test_halves_of_deep_batches_share_their_steps(spark, monkeypatch, algorithm, cached):
    index = build(synth.nested_sets(spark, 30, "deep", max_depth=4, domain=40, hash="md5"))
    monkeypatch.setattr(experiments, "halves", lambda index, both=experiments.halves(index, n=10): both)
    runs, contain = [], con.contain
    monkeypatch.setattr(con, "contain", lambda *a, **o: runs.append(1) or contain(*a, **o))
    got = sorted(map(tuple, experiments.answers(spark, index, cached, algorithm=algorithm).collect()))
    assert len(runs) == 1 and {half for half, _, _ in got} == {"positive"} and len({qid for _, qid, _ in got}) == 5
    monkeypatch.setattr(experiments, "MOST_VALUES", 1)
    assert sorted(map(tuple, experiments.answers(spark, index, cached, algorithm=algorithm).collect())) == got and len(runs) == 3


COMMON = {1: "{en,{the,of,rare},{the}}", 2: "{en,{the,of},{}}", 3: "{fr,{the,of,rare}}", 4: "{en,{{the,x},the,of}}"}


def dealt(df):
    """What a plan's exchanges deal rows by, broadcasts left out."""
    return [line for line in df._jdf.queryExecution().executedPlan().toString().splitlines() if "Exchange" in line and "Broadcast" not in line]


@pytest.mark.parametrize("join_type", ["subset", "equality"])
def test_long_lists_of_common_atoms_are_not_shuffled(spark, join_type):
    batch, index = QueryBatch.of(spark, {1: "{en,{the,of}}", 2: "{en,{the,rare},{}}", 3: "{en,{the,nowhere}}"}), build(from_literals(spark, COMMON))
    got = con.candidates(batch, index, join_type, at="same")
    assert dealt(got) and not any("rec_id" in line for line in dealt(got))
    counted = con.candidates(batch, index, join_type, postings=index.postings, at="same")
    assert sorted(map(str, got.collect())) == sorted(map(str, counted.collect()))


def test_few_pairs_of_leaf_sets_leave_the_data_in_place(spark):
    batch, index = QueryBatch.of(spark, {1: "{en,{the,of}}", 2: "{{}}"}), build(from_literals(spark, COMMON))
    got = con.candidates(batch, index, strategy="leaf_sets", at="same")
    assert not any("s_key" in line or "rec_id" in line for line in dealt(got))
    assert sorted(map(str, got.collect())) == sorted(map(str, con.candidates(batch, index, at="same").collect()))


def test_leaves_below_a_lone_root_meet_roots_only(spark):
    batch, index = QueryBatch.of(spark, {1: "{en,the,rare}"}), build(from_literals(spark, COMMON))
    got = con.candidates(batch, index, leaf_axis="descendant", at="below")
    joined = [line for line in got._jdf.queryExecution().optimizedPlan().toString().splitlines() if "Filter" in line and "n_leaves" not in line and "depth#" in line and "= 0" in line]
    assert len(joined) >= 2 and [(r["rec_id"], r["pre"]) for r in got.collect()] == [(1, 0)]


def test_tables_of_queries_go_by_chains_of_leaf_sets(spark, monkeypatch):
    """Roots are not paired with all that could match them: candidates of each query set by itself are not asked for."""
    sets = COMMON | {5: "{en,{the,{a},{b,c}},{of}}", 6: "{en,{the,x,{a,b,c}},{of,{}}}", 7: "{en}", 8: "{}", 9: "{en,{the,{a}},{the,{b}}}"}
    made = from_literals(spark, sets)
    batch, index = QueryBatch.from_table(made), build(made)
    want = sorted(map(tuple, con.contain(batch, index).collect()))
    assert (6, 5) not in want and {(5, 6), (9, 5), (9, 6), (7, 1), (8, 3)} <= set(want)
    monkeypatch.setattr(con, "candidates", None)
    assert sorted(map(tuple, con.containment_join(batch, index, algorithm="top_down", strategy="leaf_sets").collect())) == want


def test_deep_collections_are_stored_in_two_steps(spark, sf, tmp_path):
    from nestspark.operators import index as ix
    from nestspark.sources import collections as col

    made, seen = col.customers(spark, sf), []
    stepped = made.steps(lambda rows: seen.append(rows.columns) or rows)
    assert seen == [["key", "parent", "raw"]]  # atoms alone travel: no hashes, sizes or numbers
    rows = lambda df: sorted(map(str, df.select(made.nodes.columns).collect()))
    want = rows(made.nodes)
    assert rows(stepped.nodes) == want and rows(ix.store(made, str(tmp_path / "two")).nodes) == want
    assert not (tmp_path / "two" / "step").exists() and dict(spark.read.parquet(str(tmp_path / "two" / "nodes")).dtypes)["canon"] == "binary"


def test_large_deep_collections_are_stored_in_passes(spark, sf, tmp_path, monkeypatch):
    """Each pass shuffles its own share of the records: it is picked out below every exchange, and each record is stored once and whole."""
    from nestspark.operators import index as ix
    from nestspark.sources import collections as col

    made, ran = col.customers(spark, sf), []
    monkeypatch.setattr(ix, "A_PASS", 500)
    monkeypatch.setattr(ix, "released", lambda spark: ran.append(1))
    rows = lambda df: sorted(map(str, df.select(made.nodes.columns).collect()))
    assert rows(ix.store(made, str(tmp_path / "passes")).nodes) == rows(made.nodes)
    assert len(ran) == 1 + 2 + 1  # after the first step (1,500 orders), between three passes, at the end
    share = made.steps(lambda rows: rows).nodes.filter("pmod(xxhash64(rec_id), 3) = 1")
    below = [part for part in share._jdf.queryExecution().optimizedPlan().toString().split("RepartitionByExpression")[1:]]
    assert "pmod(xxhash64(" in below[0]
    by_file = spark.read.parquet(str(tmp_path / "passes" / "nodes")).selectExpr("rec_id", "input_file_name() AS file").distinct().collect()
    assert len({r["rec_id"] for r in by_file}) == len(by_file)


def test_deep_synthetic_collections_are_stored_in_two_steps(spark, tmp_path):
    """No plan has the joins of all eight levels: the lower half is written before the upper one is planned."""
    from nestspark.functions.session import cut
    from nestspark.operators import index as ix

    make = lambda depth: synth.nested_sets(spark, 30, "deep", max_depth=depth, max_nodes=300, hash="md5")
    made, joins = make(7), []
    plan = lambda df: df._jdf.queryExecution().analyzed().toString().count("Join ")
    stepped = made.steps(lambda rows: joins.append(plan(rows)) or cut(rows))
    assert joins == [3] and plan(stepped.nodes) == 4 and plan(made.nodes) == 7 and make(4).steps is None
    rows = lambda df: sorted(map(str, df.select(made.nodes.columns).collect()))
    want = rows(made.nodes)
    assert want and rows(stepped.nodes) == want and rows(ix.store(made, str(tmp_path / "two")).nodes) == want
