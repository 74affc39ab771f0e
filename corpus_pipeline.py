"""A corpus pipeline: language ID, exact dedup, near duplicates, mixing, encoding.

``run`` applies STAGES to ``documents``; what a stage decides takes effect at once, and each stage's
rows are written to the checkpoint folder and read again. All stages but the last keep the columns of documents; mixing adds mix_copy.

Stages decide and act by row, not by doc_id: a row is told by its id and a 64-bit hash of all its columns, so rows that share
an id, or have none, are kept apart. Rows that are equal in all columns can't be told apart: the dedup stages keep one of them.
In all stages a null text counts as empty (encoding gives it null ids), other columns pass through whatever their names, and an empty
table gives an empty one. Of equal or near texts the row with the smallest doc_id stays, null ids last, then the smallest hash.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestspark.functions.session import cut, workers_can_import
from nestspark.llm import exact_dedup, jaccard_join, language, mixing, pieces

#: Parts of it can't be said in SQL (language scores, merge hashes): tests/llm/test_pipeline.py compares each stage with brute force.
ORACLE_SQL = None


def _free(name: str, df: DataFrame) -> str:
    """``name``, longer if the table has such a column."""
    while name in df.columns:
        name += "_"
    return name


def _marked(docs: DataFrame) -> tuple[DataFrame, str]:
    """The rows with a hash of all their columns, and its name."""
    name = _free("row_hash", docs)
    return docs.withColumn(name, F.xxhash64(*docs.columns)), name


def _one_each(docs: DataFrame, mark: str) -> DataFrame:
    """(id, hash, row) of rows that differ in any column; map tasks send equal rows once."""
    own = [c for c in docs.columns if c != mark]
    return docs.groupBy(_id().alias("own_id"), F.col(mark).alias("own_hash")).agg(F.first(F.struct(*own)).alias("own"))


def _id() -> F.Column:
    """The id without nulls: the hash tells a null from a 0, and a plain equality keeps the partitioning."""
    return F.coalesce("doc_id", F.lit(0))


def _taken(docs: DataFrame, mark: str, keys: DataFrame, *more: str) -> DataFrame:
    """Rows of ``docs``, one of equal ones, whose (doc_id, hash) is among ``keys``; with the columns ``more`` of ``keys``."""
    keys = keys.select(_id().alias("own_id"), F.col("hash").alias("own_hash"), *more)
    return _one_each(docs, mark).join(keys, ["own_id", "own_hash"]).select("own.*", *more)


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents without a letter, or whose best language has less than an even chance.

    The prediction is a column of the same pass over the rows, so no join is needed and repeated ids do no harm.
    """
    workers_can_import(spark)
    return language.keep_identified(docs, language.fit(docs), least=0.5)


def _order(mark: str) -> F.Column:
    return F.struct(F.col("doc_id").isNull().alias("no_id"), F.col("doc_id").alias("doc_id"), F.col(mark).alias("hash"))


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of equal normalised texts stays."""
    marked, mark = _marked(docs)
    found = exact_dedup.exact_duplicates(marked.select(_order(mark).alias("row"), "text"), id_col="row")
    keys = found.filter("kept").select("doc_id.doc_id", "doc_id.hash").distinct()
    return _taken(marked, mark, keys)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates stays, and every document without words."""
    workers_can_import(spark)
    marked, mark = _marked(docs)
    found = jaccard_join.near_classes(marked, mark)
    first = found.filter("class is not null").groupBy("class").agg(F.min(_order(mark)).alias("row")).select("row.doc_id", "row.hash")
    bare = found.filter("class is null").select("doc_id", F.col(mark).alias("hash")).distinct()
    return _taken(marked, mark, first.unionByName(bare))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as many times as the mix takes it; mix_copy numbers its copies, over all its equal rows."""
    marked, mark = _marked(docs)
    copies = mixing.mix(marked, carried=mark).filter("copies > 0").groupBy("doc_id", F.col(mark).alias("hash")).agg(F.sum("copies").alias(times := _free("mix_copy", docs)))
    rows = _taken(marked, mark, copies, times)
    return rows.withColumn(times, F.explode(F.sequence(F.lit(1), F.col(times).cast("int"))))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece ids of each document; copies that the mix made are split in their own ways."""
    workers_can_import(spark)
    coded = pieces.encode_documents(docs, copy="mix_copy" if "mix_copy" in docs.columns else None)
    return coded.select("doc_id", F.size("ids").cast("long").alias("n_pieces"), "ids")


STAGES = [
    ("language ID", identify_language),
    ("exact dedup", drop_exact_copies),
    ("near duplicates", drop_near_copies),
    ("mixing", mix_sources),
    ("encoding", encode),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
