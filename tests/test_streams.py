"""Every streaming form, run over files that arrive one by one, against its batch twin or a count in Python."""

import os
import shutil
from collections import Counter

import pytest

from nestspark.functions.session import table
from nestspark.operators.contain import contain
from nestspark.operators.query import QueryBatch
from nestspark.streaming import standing


@pytest.fixture(scope="module")
def events(spark, sf):
    return table(spark, sf, "events").orderBy("ts").limit(400).cache()


@pytest.fixture(scope="module")
def folder(spark, events, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("events") / "in")
    events.repartitionByRange(4, "ts").sortWithinPartitions("ts").write.parquet(d)
    return d


def arriving(spark, events, folder, files=1):
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", files).parquet(folder)


def run(spark, df, name, mode="append"):
    df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return rows(spark.table(name))


def rows(df):
    return [tuple(tuple(v) if isinstance(v, list) else v for v in r) for r in df.collect()]


@pytest.mark.parametrize("how", [{}, {"slide": "6 hours"}, {"session_gap": "30 minutes"}])
def test_windows(spark, events, folder, how):
    name = "w" + "".join(how).replace("_", "")
    got = run(spark, standing.windowed_sets(arriving(spark, events, folder, 10), watermark="3650 days", **how), name)
    # Windows close when the watermark passes them: with so wide a one none does, with a short one all but the last do.
    assert got == []
    got = run(spark, standing.windowed_sets(arriving(spark, events, folder, 10), watermark="1 second", **how), name + "short")
    want = rows(standing.windowed_sets(events, **how))
    assert set(got) <= set(want) and len(got) >= 0.5 * len(want) and len(got) == len(set(got))


def test_late_rows_are_dropped(spark, events, tmp_path):
    """The newest rows come first; two batches later the watermark they set turns the oldest away."""
    newest, oldest = events.orderBy(events["ts"].desc()).limit(40), events.orderBy("ts").limit(30)
    parts = [newest.filter("event_id % 2 = 0"), newest.filter("event_id % 2 = 1"), oldest]
    (tmp_path / "all").mkdir()
    for i, part in enumerate(parts):
        part.coalesce(1).write.parquet(str(tmp_path / f"in{i}"))
        for f in (tmp_path / f"in{i}").glob("*.parquet"):
            shutil.copy(f, tmp_path / "all" / f"{i}.parquet")
            os.utime(tmp_path / "all" / f"{i}.parquet", (10_000 * (i + 1), 10_000 * (i + 1)))
    got = run(spark, standing.windowed_sets(arriving(spark, events, str(tmp_path / "all")), watermark="1 minute"), "late")
    early = {r["start"] for r in standing.windowed_sets(oldest).collect()} - {r["start"] for r in standing.windowed_sets(newest).collect()}
    assert early and not early & {r[1] for r in got}


def test_repeats(spark, events, tmp_path):
    twice = str(tmp_path / "twice")
    events.unionAll(events).repartitionByRange(3, "ts").write.parquet(twice)
    got = run(spark, standing.without_repeats(arriving(spark, events, twice, 10), "3650 days").select("event_id"), "repeats")
    assert sorted(got) == sorted((r["event_id"],) for r in events.collect())


def test_index_upkeep(spark, events, folder, tmp_path):
    at = str(tmp_path / "index")
    sink, seen = standing.append_index(at), []

    def twice(batch, number):
        seen.append(number)
        sink(batch, number)
        sink(batch, number)  # a batch that comes again changes nothing

    arriving(spark, events, folder).writeStream.foreachBatch(twice).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start().awaitTermination()
    assert len(seen) == 4
    index, stats = standing.appended(spark, at)
    batch = QueryBatch.of(spark, {1: "{purchase}", 2: "{{k:9}}", 3: "{view,{k:3}}"})
    assert sorted(rows(contain(batch, index))) == sorted(rows(standing.standing_queries(events, batch)))
    assert {(r["atom"], r["n_postings"], r["n_records"]) for r in stats.collect()} == {(r["atom"], r["n_postings"], r["n_records"]) for r in index.stats().collect()}


def test_pairs(spark, events, folder):
    a, b = arriving(spark, events, folder, 10), arriving(spark, events, folder, 10)
    got = run(spark, standing.paired(a, b, "1 day", "3650 days"), "pairs")
    assert sorted(got) == sorted(rows(standing.paired(events, events, "1 day"))) and got


def test_hot_atoms(spark, events, folder):
    got = run(spark, standing.hot_atoms(arriving(spark, events, folder), "3650 days", 10**12), "hot", "update")
    want = Counter(a for r in standing.packed_events(events).collect() for n in r["tree"] for a in n["leaves"])
    last = {}
    for atom, n in got:
        last[atom] = max(n, last.get(atom, 0))
    assert last == dict(want)
    top = rows(standing.hottest(spark.table("hot"), 5))
    assert top == sorted(want.items(), key=lambda x: (-x[1], x[0]))[:5]


def test_idle_atoms_are_forgotten(spark, events, folder):
    out = standing.hot_atoms(arriving(spark, events, folder), "1 second", 1)
    query = out.writeStream.format("memory").queryName("idle").outputMode("update").trigger(availableNow=True).start()
    query.awaitTermination()
    states = query.lastProgress["stateOperators"][0]["numRowsTotal"]
    assert states < len({r["atom"] for r in spark.table("idle").collect()})
