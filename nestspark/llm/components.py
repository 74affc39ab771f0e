"""Connected components of an edge table, by alternating stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestspark.functions.session import cut


def components(edges: DataFrame) -> DataFrame:
    """(node, component) of every node in ``edges`` (a long, b long); a component is its least node.

    Large stars tie each node's greater neighbours to its least one, small stars the others; both keep
    components as they are, and the edges end as one star for each. Rounds grow with the logarithm of
    the longest path. Each round is written to the checkpoint folder. Self loops and repeats do no harm.
    """
    now = cut(edges.filter("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())
    print_of = lambda e: e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    before = print_of(now)
    while before[0]:
        both = now.unionAll(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct("u", "m"), F.struct(F.col("v").alias("u"), "m"))).alias("e"))
        now = cut(small.select(F.col("e.u").alias("u"), F.col("e.m").alias("v")).filter("u > v").distinct())
        after = print_of(now)
        if after == before:
            break
        before = after
    own = now.select("v").distinct().select(F.col("v").alias("node"), F.col("v").alias("component"))
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionAll(own)
