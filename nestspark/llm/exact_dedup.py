"""Exact dedup by content-defined chunk recipes, in DataFrame functions alone.

A text is normalised, then cut where its own content says so, so that equal texts are cut alike
wherever they lie. In prose the places are those of CUT. A stretch of more than MOST characters without such a place (other
scripts, code, numbers) is cut by its UTF-8 bytes instead: behind two bytes of a form that one pair in some 256 has, LEAST
bytes or more behind the cut before, so cuts fall in step again after a change, whatever the script. Chunks get identifiers that
are *verified*: a 64-bit fingerprint plus the rank of the chunk among different chunks of that fingerprint. Two texts are equal
exactly when their ordered identifier lists are. After that first step only lists of numbers move, never texts.

Edge cases: a null text counts as the empty one; texts of white space only normalise to one
space; a null ``doc_id`` is kept as a row and compared like any id; a group's smallest id is its smallest one that is not
null; rows that share one ``doc_id`` and one text stay or go together. ``id_col`` may be a struct. Other columns are ignored,
so clashing names do no harm. An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nestspark.functions.session import cut

WHITE = r"[\x20\x09-\x0D]+"
#: A chunk ends where the characters before it have this form, some hundred characters apart in
#: prose of many languages.
CUT = r"(?<=[.,] [AEIOTae])"
MOST = 4096
LEAST = 64
#: Of bytes as pairs of hexadecimal digits: LEAST of them, then up to MOST until two have these low digits, or the text ends.
BYTES = rf"(?:..){{{LEAST},{MOST}}}?(?:.[3B].[59]|$)|(?:..){{{MOST}}}|(?:..)+"


def normalised(text: Column) -> Column:
    return F.regexp_replace(F.coalesce(text, F.lit("")), WHITE, " ")


def chunks(norm: Column) -> Column:
    """Content-defined pieces that concatenate to ``norm``, those of long stretches in hexadecimal digits behind two spaces.

    Normalised text has no two spaces in a row, so the two kinds of pieces never look alike.
    """
    pieces = F.split(norm, CUT)
    by_bytes = lambda p: F.transform(F.regexp_extract_all(F.hex(F.encode(p, "UTF-8")), F.lit(BYTES), 0), lambda c: F.concat(F.lit("  "), c))
    parts = F.transform(pieces, lambda p: F.when(F.length(p) <= MOST, F.array(p)).otherwise(by_bytes(p)))
    return F.when(F.length(norm) <= MOST, pieces).otherwise(F.flatten(parts))


def exact_duplicates(
    docs: DataFrame,
    id_col: str = "doc_id",
    text_col: str = "text",
    fingerprint: Callable[[Column], Column] = lambda c: F.xxhash64(c),
) -> DataFrame:
    """(doc_id, keep_id, group_size, kept, text_sha256, n_chunks), one row per input row.

    Of rows with equal normalised texts the smallest ``doc_id`` stays. ``fingerprint`` may clash
    as often as it likes: clashing chunks are told apart by their contents.
    """
    norm = docs.select(F.col(id_col).alias("doc_id"), normalised(F.col(text_col)).alias("norm"))
    rows = norm.select("doc_id", F.sha2("norm", 256).alias("text_sha256"), chunks(F.col("norm")).alias("chunks"))
    several = cut(_several(norm, fingerprint))
    if several.isEmpty():
        listed = rows.select("doc_id", "text_sha256", F.transform("chunks", lambda c: fingerprint(c)).alias("recipe"))
    else:
        listed = _told_apart(rows, _ranked(norm, several, fingerprint), fingerprint)
    listed = cut(listed)  # texts are cut up once, not for each use of their recipes
    groups = listed.groupBy("recipe").agg(F.min("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
    return listed.join(groups, "recipe").select(
        "doc_id",
        "keep_id",
        "group_size",
        F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"),
        "text_sha256",
        F.size("recipe").alias("n_chunks"),
    )


def _seen(norm: DataFrame, fingerprint: Callable[[Column], Column]) -> DataFrame:
    """Each different chunk once. A map task sends each of its chunks once, however many copies it holds."""
    seen = norm.select(F.explode(chunks(F.col("norm"))).alias("chunk")).distinct()
    return seen.withColumn("print", fingerprint(F.col("chunk")))


def _several(norm: DataFrame, fingerprint: Callable[[Column], Column]) -> DataFrame:
    """Fingerprints that stand for more than one content; as good as none with 64 bits."""
    return _seen(norm, fingerprint).groupBy("print").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("print")


def _ranked(norm: DataFrame, several: DataFrame, fingerprint: Callable[[Column], Column]) -> DataFrame:
    nth = F.row_number().over(Window.partitionBy("print").orderBy("chunk"))
    return _seen(norm, fingerprint).join(several, "print", "left_semi").select("print", "chunk", nth.alias("nth"))


def _told_apart(rows: DataFrame, clashing: DataFrame, fingerprint: Callable[[Column], Column]) -> DataFrame:
    """Recipes of (fingerprint, rank) pairs, by joining chunks with the clashing contents."""
    placed = rows.select("doc_id", "text_sha256", F.posexplode("chunks").alias("pos", "chunk"))
    placed = placed.withColumn("print", fingerprint(F.col("chunk"))).join(clashing, ["print", "chunk"], "left")
    mark = F.struct("pos", "print", F.coalesce("nth", F.lit(0)).alias("nth"))
    lists = placed.groupBy("doc_id", "text_sha256").agg(F.array_sort(F.collect_set(mark)).alias("marks"))
    lists = lists.select(
        F.col("doc_id").alias("own_id"), F.col("text_sha256").alias("own_sha256"), F.transform("marks", lambda m: F.struct(m["print"], m["nth"])).alias("recipe")
    )
    same = F.col("doc_id").eqNullSafe(F.col("own_id")) & (F.col("text_sha256") == F.col("own_sha256"))
    return rows.select("doc_id", "text_sha256").join(lists, same).select("doc_id", "text_sha256", "recipe")
