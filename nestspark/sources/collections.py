"""Nested-set collections over the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestspark.functions.session import table
from nestspark.sources.shred import Level, Shredded, bag, from_arrays, from_html, from_json, from_relational, trees, unpacked


def _lines(spark: SparkSession, d: str) -> DataFrame:
    lines = table(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_returnflag", "l_linestatus")
    parts = table(spark, d, "part").select("p_partkey", "p_brand", "p_type")
    return lines.join(parts, F.col("l_partkey") == F.col("p_partkey"))


LINE = ("p_brand", "p_type", "l_returnflag", "l_linestatus")


def orders(spark: SparkSession, d: str, year: bool = True) -> Shredded:
    """{status, priority, year, {brand, type, flag, status}...} of each order."""
    rows = table(spark, d, "orders").withColumn("year", F.year("o_orderdate"))
    atoms = ("o_orderstatus", "o_orderpriority") + (("year",) if year else ())
    return from_relational([Level(rows, "o_orderkey", None, atoms), Level(_lines(spark, d), None, "l_orderkey", LINE)])


def order_flags(spark: SparkSession, d: str) -> Shredded:
    """{status, {return flags, as a bag}} of each order: the nth copy of an atom is named atom#n."""
    flags = table(spark, d, "lineitem").select("l_orderkey", F.col("l_returnflag").alias("flag"))
    bags = flags.groupBy("l_orderkey").agg(bag(F.collect_list("flag")).alias("flags"))
    return from_arrays(table(spark, d, "orders").select("o_orderkey", "o_orderstatus").join(bags, F.col("l_orderkey") == F.col("o_orderkey"), "left"), "o_orderkey", ["o_orderstatus"], ["flags"])


def customers(spark: SparkSession, d: str) -> Shredded:
    """{segment, nation, {status, priority, {brand, type, flag, status}...}...} of each customer."""
    top = table(spark, d, "customer").join(table(spark, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    return from_relational([
        Level(top, "c_custkey", None, ("c_mktsegment", "n_name")),
        Level(table(spark, d, "orders"), "o_orderkey", "o_custkey", ("o_orderstatus", "o_orderpriority")),
        Level(_lines(spark, d), None, "l_orderkey", LINE),
    ])


def regions(spark: SparkSession, d: str) -> Shredded:
    """{region, {nation, {supplier}..., {customer, segment}...}...}: few, giant records."""
    people = table(spark, d, "supplier").select(F.col("s_nationkey").alias("nation"), F.col("s_name").alias("who"), F.lit(None).cast("string").alias("segment"))
    people = people.unionAll(table(spark, d, "customer").select("c_nationkey", "c_name", "c_mktsegment"))
    return from_relational([
        Level(table(spark, d, "region"), "r_regionkey", None, ("r_name",)),
        Level(table(spark, d, "nation"), "n_nationkey", "n_regionkey", ("n_name",)),
        Level(people, None, "nation", ("who", "segment")),
    ], giant=True)


def _events(spark: SparkSession, d: str) -> DataFrame:
    """The one known field of ``props`` by JSON path; other shapes go through ``from_json``."""
    k = F.concat(F.lit("k:"), F.get_json_object("props", "$.k"))
    rows = table(spark, d, "events").withColumn("day", F.date_format("ts", "yyyy-MM-dd")).withColumn("k", k)
    return rows.withColumn("who", F.concat(F.lit("user:"), F.col("user_id").cast("string")))


def user_events(spark: SparkSession, d: str) -> Shredded:
    """{user, {type, day, {k:n}}...} of each user."""
    rows = _events(spark, d)
    users = rows.select("user_id", "who").distinct()
    return from_relational([
        Level(users, "user_id", None, ("who",)), Level(rows, "event_id", "user_id", ("event_type", "day")), Level(rows, None, "event_id", ("k",)),
    ])


def events(spark: SparkSession, d: str) -> Shredded:
    """{type, day, user, {k:n}} of each event."""
    rows = _events(spark, d)
    return from_relational([Level(rows, "event_id", None, ("event_type", "day", "who")), Level(rows, None, "event_id", ("k",))])


def event_json(spark: SparkSession, d: str) -> Shredded:
    """The props text of each event, by the general JSON way."""
    return from_json(table(spark, d, "events"), "event_id", "props")


def pages(spark: SparkSession, d: str) -> Shredded:
    return from_html(table(spark, d, "pages"), "page_id", "html")


WORDS = r"[^a-z]+"


def words_of(text) -> F.Column:
    return F.array_remove(F.array_distinct(F.split(F.lower(F.coalesce(text, F.lit(""))), WORDS)), "")


def conversations(spark: SparkSession, d: str) -> Shredded:
    """{{role, words}...}: no atom at the root."""
    rows = table(spark, d, "conversations").withColumn("said", F.concat(F.lit("role:"), F.col("role"))).withColumn("words", words_of(F.col("text")))
    return _levels_of_arrays(rows, "conv_id", F.array().cast("array<string>"), F.array_union(F.array("said"), F.col("words")))


def document_lines(spark: SparkSession, d: str) -> Shredded:
    """{lang, source, {words of a line}...}: naturally skewed."""
    rows = table(spark, d, "documents").select("doc_id", "lang", "source", F.explode(F.split(F.coalesce("text", F.lit("")), "\n")).alias("line"))
    root = F.array(F.concat(F.lit("lang:"), F.col("lang")), F.concat(F.lit("source:"), F.col("source")))
    return _levels_of_arrays(rows, "doc_id", root, words_of(F.col("line")))


def _levels_of_arrays(rows: DataFrame, key: str, root, child) -> Shredded:
    """Two levels whose atoms are array expressions over child rows."""
    kids = rows.select(F.col(key).cast("long").alias("rec_id"), F.array_sort(F.array_compact(F.array_distinct(root))).alias("top"), F.array_sort(F.array_compact(child)).alias("leaves"))
    tops = kids.groupBy("rec_id").agg(F.min("top").alias("leaves")).withColumn("up", F.lit(None).cast("long"))
    low = kids.select(F.lit(None).cast("long").alias("rec_id"), F.col("rec_id").alias("up"), "leaves").repartition("up")
    return unpacked(trees([tops, low], ["rec_id"], ["up"], True), 2)


def embeddings(spark: SparkSession, d: str, most: int = 8) -> Shredded:
    """{label, {dim:sign of the largest dims}} of each vector; ties go to smaller dims."""
    rows = table(spark, d, "embeddings").filter("embedding is not null")
    dims = F.transform("embedding", lambda x, i: F.struct((-F.abs(x)).alias("size"), i.alias("i"), x.alias("x")))
    signs = F.transform(F.slice(F.array_sort(dims), 1, most), lambda s: F.concat(s["i"].cast("string"), F.when(s["x"] < 0, ":-").otherwise(":+")))
    return from_arrays(rows.withColumn("signs", signs).withColumn("label", F.concat(F.lit("label:"), F.col("label"))), "vec_id", ["label"], ["signs"])


def labels(spark: SparkSession, d: str) -> Shredded:
    """{source, {quality, toxic}?}: the child is there for labelled documents only."""
    own = table(spark, d, "labels").select("doc_id", F.array(F.concat(F.lit("quality:"), F.col("quality")), F.concat(F.lit("toxic:"), F.col("toxic"))).alias("label"))
    return from_arrays(table(spark, d, "documents").select("doc_id", "source").join(own, "doc_id", "left"), "doc_id", ["source"], ["label"])
