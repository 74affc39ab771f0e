"""Synthetic collections: wide or deep sets, uniform or Zipf atoms, from hashes alone.

Level by level, each set draws its number of atoms, whether it stops, and its number of children from
hashes of (seed, record, path, purpose), so any part can be made again anywhere. With children drawn
up to 3 and a stopping probability of 0.2 the process would seldom end; ``max_depth`` and ``max_nodes`` bound it.
"""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nestspark.sources.shred import Shredded, trees, unpacked

#: Most atoms a set, most children, probability to stop.
KINDS = {"wide": (12, 6, 0.8), "deep": (2, 3, 0.2)}
#: Collections of more levels are stored in two steps, the lower half first: planning all joins at once, anew after each, takes much of the driver's memory.
ONE_PLAN = 5


def draw(hash: str, *parts: Column) -> Column:
    """A double in [0, 1) from a hash; ``md5`` is the same in other engines, too."""
    text = F.concat_ws("/", *[p.cast("string") for p in parts])
    if hash == "md5":
        return F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("double") / float(1 << 32)
    return F.pmod(F.xxhash64(text), F.lit(1 << 40)).cast("double") / float(1 << 40)


def _levels(spark: SparkSession, n: int, kind: str, dist: str, theta: float, domain: int, max_depth: int, seed: int, hash: str) -> list[DataFrame]:
    most_leaves, most_children, stop = KINDS[kind]
    s = F.lit(seed)
    rows = spark.range(n).select(F.col("id").alias("rec_id"), F.lit("").alias("at"), F.lit(None).cast("string").alias("up"))
    levels = []
    for depth in range(max_depth + 1):
        key = [s, F.col("rec_id"), F.col("at")]
        count = (F.lit(1) + F.floor(draw(hash, *key, F.lit("n")) * most_leaves)).cast("int")
        u = lambda i: draw(hash, *key, F.lit("a"), i)
        label = (lambda i: F.floor(u(i) * domain)) if dist == "uniform" else (lambda i: F.floor(domain * F.pow(u(i), F.lit(1 / (1 - theta)))))
        leaves = F.transform(F.sequence(F.lit(1), count), lambda i: label(i).cast("long").cast("string"))
        levels.append(rows.select("rec_id", "at", "up", F.array_sort(F.array_distinct(leaves)).alias("leaves")))
        grows = draw(hash, *key, F.lit("s")) >= stop
        kids = (F.lit(1) + F.floor(draw(hash, *key, F.lit("c")) * most_children)).cast("int")
        rows = rows.filter(grows).select("rec_id", F.col("at").alias("up"), F.explode(F.sequence(F.lit(1), kids)).alias("i"))
        rows = rows.select("rec_id", F.concat("up", F.lit("."), F.col("i")).alias("at"), "up")
    return levels


def nested_sets(spark: SparkSession, n: int, kind: str = "wide", dist: str = "uniform", theta: float = 0.7, domain: int = 10_000_000, max_depth: int = 6, max_nodes: int = 2000, seed: int = 42, hash: str = "xx") -> Shredded:
    """``n`` records; those of more than ``max_nodes`` sets are left out."""
    if dist == "zipf" and not 0 < theta < 1:
        raise ValueError("theta lies between 0 and 1")
    levels = _levels(spark, n, kind, dist, theta, domain, max_depth, seed, hash)

    def put(keep=None) -> Shredded:
        roots = trees(levels, ["rec_id", "at"], ["rec_id", "up"], keep=keep, keep_at=len(levels) // 2)
        return unpacked(roots.filter(F.col("size") <= max_nodes), len(levels))

    return replace(put(), steps=put if len(levels) > ONE_PLAN else None)
