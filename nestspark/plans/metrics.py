"""Measures: times, ratios, list accesses, and the quality of filters and of approximate answers."""

from __future__ import annotations

import re
import time
from collections import Counter
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestspark.operators.index import SetIndex
from nestspark.operators.query import QueryBatch


def trimmed_mean(run: Callable[[], object], runs: int = 10) -> float:
    """Seconds of ``run``: the mean without the least and the greatest of ``runs``."""
    times = []
    for _ in range(runs):
        began = time.perf_counter()
        run()
        times.append(time.perf_counter() - began)
    kept = sorted(times)[1:-1] if runs > 2 else times
    return sum(kept) / len(kept)


def per_query(seconds: float, queries: int) -> float:
    """Milliseconds a query."""
    return 1000 * seconds / max(1, queries)


def speedup(without: float, having: float) -> float:
    return without / having


def counters(batch: QueryBatch, index: SetIndex) -> DataFrame:
    """(lists_fetched, postings_read, bound): one list for each atom of each query set; the bound is |q| |S|."""
    per = index.postings.groupBy("atom").agg(F.count(F.lit(1)).alias("n"))
    read = batch.atoms.join(per, "atom", "left").agg(F.count(F.lit(1)).alias("lists_fetched"), F.coalesce(F.sum("n"), F.lit(0)).alias("postings_read"))
    size = batch.nodes.agg((F.count(F.lit(1)) + F.coalesce(F.sum("q_leaves"), F.lit(0))).alias("q"))
    sets = index.nodes.agg(F.count(F.lit(1)).alias("s"))
    return read.crossJoin(F.broadcast(size)).crossJoin(F.broadcast(sets)).select("lists_fetched", "postings_read", (F.col("q") * F.col("s")).alias("bound"))


def precision_recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(found, truth, both, false_pairs, missed_pairs) of (qid, key) pairs."""
    a = found.select("qid", "key").distinct().withColumn("f", F.lit(1))
    b = truth.select("qid", "key").distinct().withColumn("t", F.lit(1))
    n = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    both = a.join(b, ["qid", "key"], "full")
    return both.agg(n("f").alias("found"), n("t").alias("truth"), n(F.col("f") * F.col("t")).alias("both")).selectExpr("*", "found - both as false_pairs", "truth - both as missed_pairs")


def bloom_quality(survivors: DataFrame, truth: DataFrame, records: int) -> DataFrame:
    """(qid, passed, truth, records, false_positive_rate) of a filter."""
    passed = survivors.groupBy("qid").agg(F.count(F.lit(1)).alias("passed"))
    true = truth.groupBy("qid").agg(F.count(F.lit(1)).alias("truth"))
    joined = passed.join(true, "qid", "full").fillna(0, ["passed", "truth"]).withColumn("records", F.lit(records))
    return joined.withColumn("false_positive_rate", F.try_divide(F.col("passed") - F.col("truth"), F.col("records") - F.col("truth")))


def plan_counts(df: DataFrame) -> dict[str, int]:
    """How many operators of each kind the physical plan has: what a query costs before it runs."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return dict(Counter(re.findall(r"(?m)^[\s:+\-*()\d]*([A-Z][A-Za-z]+)", text.replace("\u00a0", " "))))
