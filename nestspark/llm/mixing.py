"""Mixing sources to target weights by Pareto order sampling.

Each source has a target number of words. A source that must be repeated gives every document that many certain whole
copies. The rest of its target, ``wanted`` words, is a sample without replacement in which document i has the inclusion
probability p(i) = min(1, rate * size(i)); the rate is the one number of a source for which the expected words, the sum of
p(i) * size(i), are ``wanted``. Documents with p = 1 are certain. The others are ranked by random odds over inclusion odds,
(u/(1-u)) / (p/(1-p)), and taken in that order until the words wanted are there: the sample's size is fixed in words, which is
what targets are given in. u is a keyed hash of the document id, so reruns agree. Long documents are likelier to be in the
sample than short ones; ``inclusion`` gives all a source's documents the same probability instead.

The rate is found from one row for each source and size. The running sum over a source never meets in one task: ranks, which
lie around 1 at the end of any sample, are mapped onto BINS intervals whose sums are added up first (a row for each source and
interval); the interval in which a source reaches its target is cut into BINS finer ones in the same way, and only the one of
these in which it does, a millionth of the ranks, is put in order row by row.

Edge cases: a null text has size 0; null is a source of its own, last in order; sources with no
words have target 0; a null id hashes like the empty text; rows that share an id share their draw. Of
documents that tie at the very end of a sample, the smaller (id, size) goes first. Empty tables give empty results;
other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nestspark.functions.session import cut

WORD = r"[^\x20\x09-\x0D]+"
BINS = 1 << 10


def sizes(docs: DataFrame, carried: str | None = None) -> DataFrame:
    words = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")
    return docs.select("doc_id", "source", words.alias("size"), *([carried] if carried else []))


def targets(sized: DataFrame, weights: tuple[float, ...] = (1.0, 2.0, 3.0), most: float = 3.0) -> DataFrame:
    """(source, source_size, target): all words shared by weight, no source above ``most`` times its size.

    What a source can't take is shared again by weight. In closed form: sources stand in order of
    most * size / weight; those that come below the level left for the rest are full. One row a source.
    """
    per = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    order = Window.orderBy(F.col("source").asc_nulls_last())
    nth = F.pmod(F.row_number().over(order) - 1, F.lit(len(weights)))
    weight = F.element_at(F.array(*map(F.lit, weights)), nth + 1)
    per = per.withColumn("weight", weight).withColumn("cap", F.col("source_size") * F.lit(most))
    fill = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    after = fill.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    before = fill.rowsBetween(Window.unboundedPreceding, -1)
    total = F.sum("source_size").over(Window.partitionBy())
    level = (total - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / F.sum("weight").over(after)
    per = per.withColumn("level", level).withColumn("full", F.col("cap") <= F.col("level") * F.col("weight"))
    # The level of the first source that is not full holds for all behind it; levels fall from there.
    rest = F.max(F.when(~F.col("full"), F.col("level"))).over(Window.partitionBy())
    target = F.when(F.col("full"), F.col("cap")).otherwise(rest * F.col("weight"))
    return per.withColumn("rest", rest).select("source", "source_size", F.coalesce(target, F.lit(0.0)).alias("target"))


def uniform(key: Column, seed: str) -> Column:
    """A double strictly between 0 and 1 from 52 bits of a hash of seed and key."""
    digits = F.substring(F.md5(F.concat_ws(":", F.lit(seed), key.cast("string")).cast("binary")), 1, 13)
    return (F.conv(digits, 16, 10).cast("double") + 0.5) / F.lit(float(1 << 52))


def rates(sized: DataFrame, goal: DataFrame, inclusion: str) -> DataFrame:
    """``goal`` with the columns rate (of inclusion for each unit of weight) and certain (words of certain documents).

    From the greatest size down, all sizes that a rate would give a probability of 1 or more are certain and the rate for
    the rest is found anew; the first size for which it is below that fixes it. A document weighs its size, or 1.
    """
    one = F.lit(1).cast("long")
    per = sized.filter("size > 0").groupBy("source", "size").agg(F.count(one).alias("n"))
    weight = F.col("size") if inclusion == "size" else one
    words, products = F.col("n") * F.col("size"), F.col("n").cast("decimal(38,0)") * (weight * F.col("size"))
    fill = Window.partitionBy("source").orderBy(F.desc("size"))
    per = per.withColumn("above", F.coalesce(F.sum(words).over(fill.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    per = per.withColumn("below", F.sum(products).over(fill.rowsBetween(Window.currentRow, Window.unboundedFollowing)).cast("double"))
    per = per.withColumnRenamed("source", "s").join(goal.select(F.col("source").alias("own"), "wanted"), F.col("s").eqNullSafe(F.col("own")))
    per = per.withColumn("rate", (F.col("wanted") - F.col("above")) / F.col("below"))
    fits = F.col("rate") * weight < 1
    found = per.groupBy("s").agg(F.max_by(F.when(fits, F.struct("rate", "above")), F.when(fits, F.col("size"))).alias("at"))
    joined = goal.join(found, F.col("source").eqNullSafe(F.col("s")), "left")
    return joined.select(*goal.columns, F.coalesce("at.rate", F.lit(0.0)).alias("rate"), F.coalesce("at.above", F.lit(0)).alias("certain"))


def _edges(ranked: DataFrame, bin_: str) -> DataFrame:
    """(source, edge, before): the interval in which each source's sample ends, and the words before it; a row a source at most."""
    sums = ranked.filter("rank is not null").groupBy("source", bin_).agg(F.sum("size").alias("words"), F.first("still").alias("still"), F.first("before").alias("start"))
    upto = Window.partitionBy("source").orderBy(bin_).rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.withColumn("so_far", F.col("start") + F.coalesce(F.sum("words").over(upto), F.lit(0)))
    ends = sums.filter(F.col("so_far") + F.col("words") > F.col("still")).groupBy("source").agg(F.min(F.struct(bin_, "so_far")).alias("at"))
    return cut(ends.select("source", F.col(f"at.{bin_}").alias("edge"), F.col("at.so_far").alias("before")))


def _beside(ranked: DataFrame, edges: DataFrame, name: str) -> DataFrame:
    edges = edges.select(F.col("source").alias(f"{name}_source"), F.col("edge").alias(f"{name}_edge"), F.col("before").alias(f"{name}_before"))
    return ranked.join(edges, F.col("source").eqNullSafe(F.col(f"{name}_source")), "left")


def mix(
    docs: DataFrame, seed: str = "mix", weights: tuple[float, ...] = (1.0, 2.0, 3.0), most: float = 3.0, inclusion: str = "size", carried: str | None = None
) -> DataFrame:
    """(doc_id, source, size, source_size, target, inclusion, copies, taken[, carried]) for each row of ``docs``.

    ``inclusion`` is "size" or "equal"; the column of that name is the probability of being in the sample beside the whole
    copies. ``carried`` names a column that is passed on.
    """
    if inclusion not in ("size", "equal"):
        raise ValueError("inclusion goes by size or is equal")
    sized = cut(sizes(docs, carried))
    goal = targets(sized, weights, most)
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    goal = goal.withColumn("whole", whole).withColumn("wanted", F.col("target") - F.col("whole") * F.col("source_size"))
    goal = cut(rates(sized, goal, inclusion))  # a row a source
    u = uniform(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), seed)
    weight = F.col("size") if inclusion == "size" else F.lit(1)
    p = F.col("inclusion")
    own = ["source_size", "target", "whole", "wanted", "rate", "certain"]
    ranked = (
        sized.join(goal.select(F.col("source").alias("s"), *own), F.col("source").eqNullSafe(F.col("s")), "left")
        .withColumn("inclusion", F.when(F.col("size") > 0, F.least(F.lit(1.0), F.col("rate") * weight)).otherwise(0.0))
        .withColumn("rank", F.when((p > 0) & (p < 1), (u / (1 - u)) / (p / (1 - p))))
        .withColumn("still", F.col("wanted") - F.col("certain"))
        .withColumn("fine", F.floor(F.lit(BINS * BINS) * (F.col("rank") / (F.col("rank") + 1))).cast("int"))
        .withColumn("bin", F.floor(F.col("fine") / BINS).cast("int"))
    )
    coarse = _edges(ranked.withColumn("before", F.lit(0).cast("long")), "bin")
    placed = _beside(ranked, coarse, "bin")
    last = _edges(placed.filter("bin = bin_edge").withColumn("before", F.col("bin_before")), "fine")
    placed = _beside(placed, last, "fine")
    edge = placed.filter("fine = fine_edge")
    run = Window.partitionBy("source").orderBy("rank", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    so_far = F.col("fine_before") + F.coalesce(F.sum("size").over(run), F.lit(0))
    # A document enters while at least half of it is still wanted.
    edge = edge.withColumn("chosen", so_far + F.col("size") / 2 <= F.col("still"))
    early = F.col("rank").isNotNull() & (F.col("bin_edge").isNull() | (F.col("fine") < F.coalesce("fine_edge", F.col("fine") + 1)))
    rest = placed.filter("fine_edge is null or fine is null or fine <> fine_edge").withColumn("chosen", (F.col("inclusion") >= 1) | early)
    columns = ["doc_id", "source", "size", "source_size", "target", "inclusion", "whole", "chosen", *([carried] if carried else [])]
    chosen = edge.select(columns).unionByName(rest.select(columns))
    copies = F.col("whole") + F.col("chosen").cast("long")
    return chosen.select(
        "doc_id", "source", "size", "source_size", "target", "inclusion", copies.alias("copies"), (copies * F.col("size")).alias("taken"), *([carried] if carried else [])
    )
