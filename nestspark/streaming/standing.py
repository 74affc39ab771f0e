"""Nested sets on streams: standing queries, windowed sets, index upkeep, duplicates, hot atoms."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from nestspark.operators import naive
from nestspark.operators.query import QueryBatch

NODE = "struct<pre:int,last:int,parent:int,depth:int,leaves:array<string>>"


def _tree() -> F.Column:
    """The packed rows of {type, day, user, {k:n}} of an event."""
    leaves = F.array_sort(F.array_distinct(F.array("event_type", F.date_format("ts", "yyyy-MM-dd"), F.concat(F.lit("user:"), F.col("user_id").cast("string")))))
    k = F.array(F.concat(F.lit("k:"), F.get_json_object("props", "$.k")))
    node = lambda pre, last, parent, depth, own: F.struct(F.lit(pre).alias("pre"), F.lit(last).alias("last"), F.lit(parent).alias("parent"), F.lit(depth).alias("depth"), own.alias("leaves"))
    return F.array(node(0, 1, -1, 0, leaves), node(1, 1, 0, 1, k)).cast(f"array<{NODE}>")


def packed_events(events: DataFrame) -> DataFrame:
    """(rec_id, tree) of each event, record by record: no state, no exchange."""
    return events.select(F.col("event_id").alias("rec_id"), _tree().alias("tree"))


def standing_queries(events: DataFrame, batch: QueryBatch) -> DataFrame:
    """(qid, key) of each arriving event that answers a query; stateless, for streams and tables alike."""
    return naive.compiled_scan(batch, packed_events(events))


def timed(events: DataFrame) -> DataFrame:
    """Events with a time that can carry a watermark (the session's zone is taken to be UTC)."""
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def windowed_sets(events: DataFrame, window: str = "1 day", slide: str | None = None, session_gap: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """(user_id, start, atoms): one set of type and k pairs for each user and window; rows behind the watermark are dropped."""
    span = F.session_window("ts", session_gap) if session_gap else F.window("ts", window, slide) if slide else F.window("ts", window)
    rows = timed(events)
    if events.isStreaming:
        rows = rows.withWatermark("ts", watermark)
    atom = F.concat_ws("/", "event_type", F.get_json_object("props", "$.k"))
    sets = rows.groupBy("user_id", span.alias("w")).agg(F.array_sort(F.collect_set(atom)).alias("atoms"))
    return sets.select("user_id", F.date_format(F.col("w.start"), "yyyy-MM-dd HH:mm:ss").alias("start"), "atoms")


def without_repeats(events: DataFrame, watermark: str = "1 hour") -> DataFrame:
    """Each event_id once; on a stream, within the watermark."""
    if events.isStreaming:
        return timed(events).withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])
    return events.dropDuplicates(["event_id"])


def append_index(path: str):
    """A foreachBatch sink: nodes, postings and counts of each micro-batch in folders named by its number, so that a batch that
    comes again overwrites itself. ``appended`` reads them back as one index with merged statistics."""

    def sink(batch: DataFrame, number: int) -> None:
        packed = packed_events(batch).select("rec_id", "tree", F.explode("tree").alias("n")).select("rec_id", "tree", "n.*")
        kids = F.size(F.filter("tree", lambda t: t["parent"] == F.col("pre")))
        above = F.transform(F.filter("tree", lambda t: (t["pre"] < F.col("pre")) & (t["last"] >= F.col("last"))), lambda t: t["pre"])
        nodes = packed.select(
            "rec_id", "pre", "last", F.col("parent").alias("parent_pre"), "depth", above.alias("path"), F.size("leaves").alias("n_leaves"), kids.alias("n_children"), "leaves",
            F.lit(None).cast("string").alias("canon"),
        )
        nodes.write.mode("overwrite").parquet(f"{path}/nodes/batch={number}")
        written = batch.sparkSession.read.parquet(f"{path}/nodes/batch={number}")
        atoms = written.select(F.explode("leaves").alias("atom"), "rec_id")
        stats = atoms.groupBy("atom").agg(F.count(F.lit(1)).alias("n_postings"), F.countDistinct("rec_id").alias("n_records"))
        stats.write.mode("overwrite").parquet(f"{path}/stats/batch={number}")

    return sink


def appended(spark, path: str):
    """(index, stats) of all micro-batches in ``path``; a record is in one batch, so counts of records add up."""
    from nestspark.operators.index import build
    from nestspark.sources.shred import Shredded

    nodes = spark.read.parquet(f"{path}/nodes").drop("batch")
    stats = spark.read.parquet(f"{path}/stats").groupBy("atom").agg(F.sum("n_postings").alias("n_postings"), F.sum("n_records").alias("n_records"))
    return build(Shredded(nodes)), stats


def paired(left: DataFrame, right: DataFrame, within: str = "1 hour", watermark: str = "2 hours") -> DataFrame:
    """(user_id, a, b): pairs of a view and a purchase of one user, the purchase at most ``within`` later; state is bounded."""
    a = timed(left).filter("event_type = 'view'").select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ta"))
    b = timed(right).filter("event_type = 'purchase'").select(F.col("user_id").alias("u"), F.col("event_id").alias("b"), F.col("ts").alias("tb"))
    if left.isStreaming:
        a, b = a.withWatermark("ta", watermark), b.withWatermark("tb", watermark)
    return a.join(b, F.expr(f"user_id = u and tb >= ta and tb <= ta + interval {within}")).select("user_id", "a", "b")


def hot_atoms(events: DataFrame, watermark: str = "1 hour", forget_ms: int = 24 * 3_600_000) -> DataFrame:
    """(atom, n): running counts of atoms, updated in each micro-batch; one small state an atom.

    An atom that does not come again for ``forget_ms`` of event time is forgotten, so states follow the atoms in use.
    """

    def count(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        n, last = state.get if state.exists else (0, 0)
        for b in batches:
            n, last = n + len(b), max(last, int(b["at"].max()))
        state.update((n, last))
        state.setTimeoutTimestamp(max(last + forget_ms, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"atom": [key[0]], "n": [n]})

    rows = timed(events)
    if events.isStreaming:
        rows = rows.withWatermark("ts", watermark)
    at = F.unix_millis("ts").alias("at")
    atoms = rows.select("ts", at, F.explode(F.flatten(F.transform(_tree(), lambda n: n["leaves"]))).alias("atom"))
    return atoms.groupBy("atom").applyInPandasWithState(count, "atom string, n long", "n long, last long", "update", GroupStateTimeout.EventTimeTimeout)


def hottest(updates: DataFrame, most: int = 250) -> DataFrame:
    """(atom, n) of the ``most`` frequent atoms, from what ``hot_atoms`` has put out: the greatest count of each is its last."""
    last = updates.groupBy("atom").agg(F.max("n").alias("n"))
    return last.orderBy(F.desc("n"), "atom").limit(most)
