"""The flat special case, and two families of methods for it.

In each way what meets on an atom is narrow: keys and atoms, never a whole set beside each of its atoms. Sets are joined back by
key for the pairs that are left to verify. A query without atoms is in every set; that product is planned only if there is one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: So many queries, and so many atoms of theirs, may be sent to every set.
MOST_QUERIES, MOST_ATOMS = 10_000, 1_000_000


def _with_empty(some: DataFrame, queries: DataFrame, sets: DataFrame) -> DataFrame:
    empty = queries.filter(F.size("atoms") == 0).select("qid")
    return some if empty.isEmpty() else some.unionAll(empty.crossJoin(sets.select("key")))


def _verified(pairs: DataFrame, queries: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs (qid, key) whose query is really in the set."""
    whole = pairs.join(queries.select("qid", F.col("atoms").alias("q_atoms")), "qid").join(sets.select("key", "atoms"), "key")
    return whole.filter(F.size(F.array_except("q_atoms", "atoms")) == 0).select("qid", "key")


def subset_join(queries: DataFrame, sets: DataFrame) -> DataFrame:
    """(qid, key) with all atoms of the query in the set; inputs are (qid, atoms) and (key, atoms).

    By counting: postings of both sides meet on the atom.
    """
    q = queries.select("qid", F.array_distinct("atoms").alias("atoms"))
    asked = q.select("qid", F.size("atoms").alias("n"), F.explode("atoms").alias("atom"))
    held = sets.select("key", F.explode(F.array_distinct("atoms")).alias("atom"))
    some = asked.join(held, "atom").groupBy("qid", "key", "n").agg(F.count(F.lit(1)).alias("have")).filter("have = n")
    return _with_empty(some.select("qid", "key"), q, sets)


def signature_join(queries: DataFrame, sets: DataFrame, m: int = 256) -> DataFrame:
    """As ``subset_join``, by bit signatures: those of the queries are broadcast and filter every set, then pairs are verified.

    For queries of a checked size only; others are refused.
    """
    n, atoms = queries.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.size("atoms")), F.lit(0))).first()
    if n > MOST_QUERIES or atoms > MOST_ATOMS:
        raise ValueError("too many queries to send to every set")
    from nestspark.operators.bloom import position, words

    def signed(df, key):
        bits = df.select(key, F.explode(F.array_distinct("atoms")).alias("atom")).withColumn("p", position(F.col("atom"), m, "xx"))
        return bits.groupBy(key).agg(*words("p", m))

    w = range(-(-m // 64))
    q = signed(queries, "qid").select("qid", *[F.col(f"w{i}").alias(f"q{i}") for i in w])
    test = F.lit(True)
    for i in w:
        test = test & (F.col(f"q{i}").bitwiseAND(F.bitwise_not(F.col(f"w{i}"))) == 0)
    pairs = signed(sets, "key").crossJoin(F.broadcast(q)).filter(test).select("qid", "key")
    return _with_empty(_verified(pairs, queries, sets), queries, sets)


def hash_join(queries: DataFrame, sets: DataFrame) -> DataFrame:
    """As ``subset_join``, by one join on each query's rarest atom, then verification of whole sets."""
    held = sets.select("key", F.explode(F.array_distinct("atoms")).alias("atom"))
    counts = held.groupBy("atom").agg(F.count(F.lit(1)).alias("n"))
    asked = queries.select("qid", F.explode(F.array_distinct("atoms")).alias("atom"))
    # An atom that is in no set has no count, and its query no answer.
    rarest = asked.join(counts, "atom", "left").groupBy("qid").agg(F.min_by("atom", F.struct(F.coalesce("n", F.lit(0)), "atom")).alias("atom"))
    return _with_empty(_verified(rarest.join(held, "atom").select("qid", "key"), queries, sets), queries, sets)
