"""The data source, sinks, SQL table functions, and early stop."""

import pytest

from nestspark.functions import sqlapi
from nestspark.operators.contain import contain
from nestspark.operators.index import build
from nestspark.operators.query import QueryBatch
from nestspark.sources import sinks, synth
from nestspark.sources.generator import SyntheticSets
from nestspark.sources.shred import from_literals

VALUES = {1: "{a,{b,{c}},{d}}", 2: '{"q,\\"x",{é}}', 3: "{}"}


@pytest.mark.parametrize("kind", ["wide", "deep"])
def test_data_source(spark, kind):
    spark.dataSource.register(SyntheticSets)
    read = spark.read.format("synthetic_sets").options(records=40, kind=kind, dist="zipf", theta=0.5, domain=50, depth=3, partitions=3).load()
    made = synth.nested_sets(spark, 40, kind, "zipf", 0.5, 50, max_depth=3, hash="md5").nodes
    roots = lambda df: sorted((r["rec_id"], r["canon"], r["n_children"]) for r in df.filter("depth = 0").collect())
    assert roots(read) == roots(made) and read.count() == made.count() and read.rdd.getNumPartitions() == 3


def test_json_lines(spark, tmp_path):
    sets = from_literals(spark, VALUES)
    sinks.to_json_lines(sets).write.json(str(tmp_path / "out"))
    back = sinks.from_json_lines(spark.read.schema("key long, value string").json(str(tmp_path / "out")))
    assert sorted(map(tuple, back.nodes.select("rec_id", "pre", "canon").collect())) == sorted(map(tuple, sets.nodes.select("rec_id", "pre", "canon").collect()))


def test_tables_by_record(spark):
    index = build(from_literals(spark, VALUES))
    saved = sinks.save_by_record(index, "by_record_test", 4)
    try:
        batch = QueryBatch.of(spark, {1: "{a,{b}}"})
        assert [tuple(r) for r in contain(batch, saved).collect()] == [(1, 1)]
        joined = saved.postings.hint("merge").join(saved.nodes.select("rec_id", "canon"), "rec_id")
        assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString()
    finally:
        for kind in ("nodes", "postings"):
            spark.sql(f"DROP TABLE by_record_test_{kind}")


def test_table_functions(spark):
    sqlapi.register(spark)
    one = lambda sql: sorted((r["depth"], tuple(r["leaves"])) for r in spark.sql(sql).collect())
    assert one("""SELECT * FROM shred_json('{"a": 1, "b": {"c": true}}')""") == [(0, ("a:1",)), (1, ("b", "c:true"))]
    assert one("SELECT * FROM shred_html('<p>Hi <b>you</b></p>')") == [(0, ("hi", "tag:p")), (1, ("tag:b", "you"))]
    assert one("SELECT * FROM shred_json('{broken')") == []


def test_early_stop(spark):
    index = build(from_literals(spark, VALUES))
    for query, want in (("{a,{b,{c}}}", [(1, 1)]), ("{zzz,{b,{c}}}", []), ("{a,{zzz,{c}}}", [])):
        batch = QueryBatch.of(spark, {1: query})
        got = {stop: [tuple(r) for r in contain(batch, index, algorithm="top_down", early_stop=stop).collect()] for stop in ("aqe", "driver")}
        assert got["aqe"] == got["driver"] == want
    with pytest.raises(ValueError):
        contain(batch, index, early_stop="driver")
