"""Registered queries of the nested-set methods, each with SQL over the base tables where SQL can say it.

The SQL never uses node or posting tables: it groups and quantifies over the base tables themselves.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestspark.functions.session import cut, table, workers_can_import
from nestspark.functions.model import NestedSet
from nestspark.operators import bloom, contain as con, flat, kinds, naive
from nestspark.operators.cache import HotLists
from nestspark.operators.query import QueryBatch
from nestspark.plans import catalog, metrics, workload
from nestspark.sources import collections as col, synth
from nestspark.sources.shred import Shredded

ONE = "{F,{Brand#4,R}}"
TWO = "{F,{Brand#4,R},{Brand#2,N}}"
KIDS = "{F,{Brand#4},{R}}"
DEEP = "{BUILDING,{F,{Brand#4},{Brand#2}}}"
SKIP = "{BUILDING,{Brand#4,R}}"
PER_NODE = "{P,1-URGENT,1996,{Brand#7,ECONOMY,R,O}}"
_A = ",".join([f"Brand#{i}" for i in range(1, 13)] + ["PROMO", "SMALL", "LARGE", "R", "A", "O", "F"])
_B = ",".join([f"Brand#{i}" for i in range(1, 26)] + ["MEDIUM", "STANDARD", "N", "O"])
SUPER = "{F,1-URGENT,2-HIGH,3-MEDIUM,1995,1996,1997,1998,1999,{" + _A + "},{" + _B + "}}"
OVER = "{F,1-URGENT,{Brand#4,R,PROMO},{Brand#2,N,SMALL}}"

Q: dict = {}
SQL: dict[str, str] = {}


def _add(name: str, sql: str | None = None):
    def keep(f):
        def run(spark: SparkSession, d: str) -> DataFrame:
            workers_can_import(spark)
            return f(spark, d)

        run.__name__ = name
        Q[name] = run
        if sql:
            SQL[name] = sql
        return f

    return keep


def _ask(name: str, collection, query: str, sql: str | None = None, **options) -> None:
    @_add(name, sql)
    def run(spark, d):
        got = con.contain(QueryBatch.of(spark, {1: query}), catalog.collection(spark, collection, d), **options)
        return got.withColumn("qid", F.col("qid").cast("int"))


LINE = "lineitem JOIN part ON l_partkey = p_partkey"


def _holds(*children: str, root: str = "o_orderstatus = 'F'") -> str:
    """Orders with, for each condition, a line that meets it."""
    having = " AND ".join(f"bool_or({c})" for c in children)
    return f"SELECT 1 AS qid, o_orderkey AS key FROM orders JOIN {LINE} ON l_orderkey = o_orderkey WHERE {root} GROUP BY o_orderkey HAVING {having}".replace(f"orders JOIN {LINE} ON l_orderkey = o_orderkey", f"orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey")


C4R, C2N = "p_brand = 'Brand#4' AND l_returnflag = 'R'", "p_brand = 'Brand#2' AND l_returnflag = 'N'"
ONE_SQL, TWO_SQL = _holds(C4R), _holds(C4R, C2N)
KIDS_SQL = _holds("p_brand = 'Brand#4'", "l_returnflag = 'R'")
CUST = "customer JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey"
DEEP_SQL = f"""SELECT DISTINCT 1 AS qid, key FROM (SELECT c_custkey AS key, o_orderkey FROM {CUST}
  WHERE c_mktsegment = 'BUILDING' AND o_orderstatus = 'F' GROUP BY c_custkey, o_orderkey
  HAVING bool_or(p_brand = 'Brand#4') AND bool_or(p_brand = 'Brand#2'))"""
HEADS_SQL = f"""SELECT 1 AS qid, c_custkey AS key FROM {CUST} WHERE c_mktsegment = 'BUILDING' AND o_orderstatus = 'F'
  GROUP BY c_custkey HAVING bool_or(p_brand = 'Brand#4') AND bool_or(p_brand = 'Brand#2')"""
SKIP_SQL = f"SELECT DISTINCT 1 AS qid, c_custkey AS key FROM {CUST} WHERE c_mktsegment = 'BUILDING' AND {C4R}"

_ask("bu_one_branch", col.orders, ONE, ONE_SQL)
_ask("td_one_branch", col.orders, ONE, ONE_SQL, algorithm="top_down")
_ask("bu_two_branches", col.orders, TWO, TWO_SQL)
_ask("td_two_branches", col.orders, TWO, TWO_SQL, algorithm="top_down")
_ask("record_two_branches", col.orders, TWO, TWO_SQL, executor="record")
_ask("auto_two_branches", col.orders, TWO, TWO_SQL, algorithm="auto")
_ask("bu_deep", col.customers, DEEP, DEEP_SQL)
_ask("td_frames_deep", col.customers, DEEP, DEEP_SQL, algorithm="top_down")
_ask("td_heads_deep", col.customers, DEEP, HEADS_SQL, algorithm="top_down", branching="heads")
_ask("hom_two_children", col.orders, KIDS, KIDS_SQL)
ISO_SQL = """WITH l AS (SELECT DISTINCT l_orderkey, p_brand, p_type, l_returnflag, l_linestatus FROM lineitem JOIN part ON l_partkey = p_partkey)
SELECT DISTINCT 1 AS qid, o_orderkey AS key FROM orders JOIN l a ON a.l_orderkey = o_orderkey JOIN l b ON b.l_orderkey = o_orderkey
WHERE o_orderstatus = 'F' AND a.p_brand = 'Brand#4' AND b.l_returnflag = 'R'
  AND (a.p_brand, a.p_type, a.l_returnflag, a.l_linestatus) <> (b.p_brand, b.p_type, b.l_returnflag, b.l_linestatus)"""
_ask("iso_two_children", col.orders, KIDS, ISO_SQL, embedding="iso")
_ask("iso_kuhn", col.orders, KIDS, ISO_SQL, embedding="iso", matcher="kuhn")
_ask("iso_backtrack", col.orders, KIDS, ISO_SQL, embedding="iso", matcher="backtrack")
_ask("homeo_skip_level", col.customers, SKIP, SKIP_SQL, embedding="homeo")
_ask("homeo_range", col.customers, SKIP, SKIP_SQL, embedding="homeo", structural="range")
_ask("homeo_leaf_descendant", col.customers, "{BUILDING,Brand#4,R}",
     f"SELECT 1 AS qid, c_custkey AS key FROM {CUST} WHERE c_mktsegment = 'BUILDING' GROUP BY c_custkey HAVING bool_or(p_brand = 'Brand#4') AND bool_or(l_returnflag = 'R')",
     embedding="homeo", leaf_axis="descendant")
PER_NODE_SQL = f"""SELECT DISTINCT 1 AS qid, o_orderkey AS key FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey
  WHERE o_orderstatus = 'P' AND o_orderpriority = '1-URGENT' AND year(o_orderdate) = 1996 AND p_brand = 'Brand#7' AND p_type = 'ECONOMY' AND l_returnflag = 'R' AND l_linestatus = 'O'"""
_ask("equality_per_node", col.orders, PER_NODE, PER_NODE_SQL, join_type="equality", equality="per_node")


def _in(c: str, text: str) -> str:
    return f"{c} IN ({', '.join(repr(x) for x in text.split(','))})"


_KID = [" AND ".join(_in(c, t) for c in ("p_brand", "p_type", "l_returnflag", "l_linestatus")) for t in (_A, _B)]
_ROOT = "o_orderstatus = 'F' AND o_orderpriority IN ('1-URGENT', '2-HIGH', '3-MEDIUM') AND year(o_orderdate) BETWEEN 1995 AND 1999"
_ask("superset_definition", col.orders, SUPER,
     f"""SELECT 1 AS qid, o_orderkey AS key FROM orders WHERE {_ROOT} AND NOT EXISTS (SELECT 1 FROM {LINE}
  WHERE l_orderkey = o_orderkey AND NOT (({_KID[0]}) OR ({_KID[1]})))""", join_type="superset")
_ask("superset_per_node", col.orders, SUPER, _holds(_KID[0], _KID[1], root=_ROOT), join_type="superset", superset="per_node")


def _share(text: str, least: int) -> str:
    atoms = text.split(",")
    hits = [f"CAST({c} = '{a}' AS INT)" for a in atoms for c in ("p_brand", "p_type", "l_returnflag", "l_linestatus")]
    return f"({' + '.join(hits)}) >= {least}"


for _eps in (1, 2):
    _root = f"(CAST(o_orderstatus = 'F' AS INT) + CAST(o_orderpriority = '1-URGENT' AS INT)) >= {_eps}"
    _ask(f"overlap_eps{_eps}", col.orders, OVER, _holds(_share("Brand#4,R,PROMO", _eps), _share("Brand#2,N,SMALL", _eps), root=_root), join_type="overlap", eps=_eps)
_ask("relaxed_fraction", col.orders, OVER, _holds(_share("Brand#4,R,PROMO", 2), _share("Brand#2,N,SMALL", 2), root="(CAST(o_orderstatus = 'F' AS INT) + CAST(o_orderpriority = '1-URGENT' AS INT)) >= 1"), min_fraction=0.5)
_ask("rarest_first", col.orders, TWO, TWO_SQL, strategy="rarest_first")
_ask("leaf_sets_deep", col.customers, DEEP, DEEP_SQL, strategy="leaf_sets")
_LINE_WORDS = "list_filter(list_distinct(regexp_split_to_array(lower(coalesce(line, '')), '[^a-z]+')), lambda x: x <> '')"
_ask("rarest_first_skewed", col.document_lines, "{lang:en,{the,that,of}}",
     f"""SELECT DISTINCT CAST(1 AS INT) AS qid, doc_id AS key FROM (SELECT doc_id, lang, unnest(string_split(coalesce(text, ''), chr(10))) AS line FROM documents)
  WHERE lang = 'en' AND list_has_all({_LINE_WORDS}, ['the', 'that', 'of'])""", strategy="rarest_first")


@_add("heads_false_pairs", f"SELECT count(*) AS found, (SELECT count(*) FROM ({DEEP_SQL})) AS truth, (SELECT count(*) FROM ({DEEP_SQL})) AS both, count(*) - (SELECT count(*) FROM ({DEEP_SQL})) AS false_pairs, CAST(0 AS BIGINT) AS missed_pairs FROM ({HEADS_SQL})")
def _heads_error(spark, d):
    batch, index = QueryBatch.of(spark, {1: DEEP}), catalog.collection(spark, col.customers, d)
    return metrics.precision_recall(con.contain(batch, index, algorithm="top_down", branching="heads"), con.contain(batch, index))


@_add("anchor_any", """SELECT CAST(1 AS INT) AS qid, key, count(*) AS nodes FROM (SELECT DISTINCT l_orderkey AS key, p_brand, p_type, l_returnflag, l_linestatus
  FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON o_orderkey = l_orderkey WHERE p_brand = 'Brand#4' AND l_returnflag = 'R') GROUP BY key""")
def _anchor(spark, d):
    got = con.contain(QueryBatch.of(spark, {1: "{Brand#4,R}"}), catalog.collection(spark, col.orders, d), anchor="any")
    return got.groupBy(F.col("qid").cast("int").alias("qid"), "key").agg(F.count(F.lit(1)).alias("nodes"))


@_add("equality_definition", """WITH c AS (SELECT o_orderkey AS k, o_orderstatus AS s, o_orderpriority AS p, list_sort(list(DISTINCT [p_brand, p_type, l_returnflag, l_linestatus])) AS l
  FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey GROUP BY ALL)
SELECT a.k AS qid, b.k AS key FROM c a JOIN c b ON a.s = b.s AND a.p = b.p AND a.l = b.l AND a.k < b.k""")
def _equal(spark, d):
    index = catalog.collection(spark, col.orders, d, year=False)
    withlines = index.nodes.filter("depth = 0 and n_children > 0").select("rec_id")
    got = con.contain(QueryBatch.from_records(Shredded(index.nodes), withlines), index, "equality")
    return got.filter("qid < key")


def _pack(spark, d, q):
    return QueryBatch.of(spark, {1: q}), catalog.collection(spark, col.orders, d)


@_add("naive_pairs", TWO_SQL)
def _naive(spark, d):
    batch, index = _pack(spark, d, TWO)
    return naive.per_pair(batch, Shredded(index.nodes).packed()).withColumn("qid", F.col("qid").cast("int"))


@_add("compiled_scan", TWO_SQL)
def _compiled(spark, d):
    batch, index = _pack(spark, d, TWO)
    return naive.compiled_scan(batch, Shredded(index.nodes).packed()).withColumn("qid", F.col("qid").cast("int"))


for _by in ("data", "workload"):
    @_add(f"cached_lists_{_by}", TWO_SQL)
    def _cached(spark, d, by=_by):
        batch, index = _pack(spark, d, TWO)
        hot = HotLists(index, 20, by, batch)
        got = cut(con.contain(batch, index, cache=hot).withColumn("qid", F.col("qid").cast("int")))
        hot.close()
        return got


for _kind, _atoms in (("root", "all"), ("root", "rare"), ("levels", "all"), ("paths", "all")):
    @_add(f"bloom_{'rare' if _atoms == 'rare' else _kind}", TWO_SQL)
    def _bloom(spark, d, kind=_kind, atoms=_atoms):
        batch, index = _pack(spark, d, TWO)
        filters = bloom.attach(index, 64, kind=kind, atoms=atoms)
        passed = bloom.survivors(filters, batch, index)
        return con.contain(batch, index, algorithm="top_down", survivors=passed).withColumn("qid", F.col("qid").cast("int"))


_ATOMS = """SELECT o_orderkey AS k, o_orderstatus AS a FROM orders UNION SELECT o_orderkey, o_orderpriority FROM orders
  UNION SELECT o_orderkey, CAST(year(o_orderdate) AS VARCHAR) FROM orders
  UNION SELECT l_orderkey, unnest([p_brand, p_type, l_returnflag, l_linestatus]) FROM lineitem JOIN part ON l_partkey = p_partkey"""
_BIT = "CAST('0x' || substr(md5({}), 1, 8) AS BIGINT) % {}"
PASS_SQL = " UNION ALL ".join(
    f"""SELECT CAST({m} AS INT) AS m, count(*) AS passed FROM (SELECT k FROM ({_ATOMS}) GROUP BY k
  HAVING list_has_all(list(DISTINCT {_BIT.format('a', m)}), list_distinct([{', '.join(_BIT.format(repr(a), m) for a in ('F', 'Brand#4', 'R', 'Brand#2', 'N'))}])))""" for m in (20, 64, 256, 1024))


@_add("bloom_pass_counts", PASS_SQL)
def _passes(spark, d):
    batch, index = _pack(spark, d, TWO)
    out = None
    for m in (20, 64, 256, 1024):
        passed = bloom.survivors(bloom.attach(index, m, hash="md5"), batch, index)
        n = passed.agg(F.lit(m).alias("m"), F.count(F.lit(1)).alias("passed"))
        out = n if out is None else out.unionAll(n)
    return out


@_add("shred_orders_nodes", """WITH l AS (SELECT DISTINCT l_orderkey, p_brand, p_type, l_returnflag, l_linestatus FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON o_orderkey = l_orderkey)
SELECT o_orderkey AS key, CAST(0 AS INT) AS depth, CAST(3 AS INT) AS n_leaves, CAST(count(l_orderkey) AS INT) AS n_children, CAST(1 AS BIGINT) AS n FROM orders LEFT JOIN l ON l_orderkey = o_orderkey GROUP BY o_orderkey
UNION ALL SELECT l_orderkey, 1, CAST(len(list_distinct([p_brand, p_type, l_returnflag, l_linestatus])) AS INT), 0, count(*) FROM l GROUP BY ALL""")
def _nodes(spark, d):
    n = col.orders(spark, d).nodes
    return n.groupBy(F.col("rec_id").alias("key"), "depth", "n_leaves", "n_children").agg(F.count(F.lit(1)).alias("n"))


@_add("shred_customers_nodes", """WITH l AS (SELECT o_custkey AS c, o_orderkey AS o, o_orderstatus AS s, o_orderpriority AS p, list_sort(list(DISTINCT [p_brand, p_type, l_returnflag, l_linestatus]) FILTER (p_brand IS NOT NULL)) AS kids
  FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey LEFT JOIN part ON l_partkey = p_partkey GROUP BY ALL),
o AS (SELECT DISTINCT c, s, p, kids FROM l)
SELECT CAST(0 AS INT) AS depth, count(*) AS n FROM customer UNION ALL SELECT 1, count(*) FROM o UNION ALL SELECT 2, CAST(sum(coalesce(len(kids), 0)) AS BIGINT) FROM o""")
def _cnodes(spark, d):
    return col.customers(spark, d).nodes.groupBy("depth").agg(F.count(F.lit(1)).alias("n"))


_POST = """WITH l AS (SELECT DISTINCT l_orderkey AS k, p_brand, p_type, l_returnflag, l_linestatus FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON o_orderkey = l_orderkey),
p AS (SELECT k, unnest(list_distinct([p_brand, p_type, l_returnflag, l_linestatus])) AS atom FROM l
  UNION ALL SELECT o_orderkey, unnest([o_orderstatus, o_orderpriority, CAST(year(o_orderdate) AS VARCHAR)]) FROM orders)"""


@_add("cache_hits", f"""{_POST}, hot AS (SELECT atom FROM p GROUP BY atom ORDER BY count(*) DESC, atom LIMIT 20)
SELECT count(*) AS lists, CAST(count(*) FILTER (a IN (SELECT atom FROM hot)) AS BIGINT) AS hits FROM (SELECT unnest(['F', 'Brand#4', 'R', 'Brand#2', 'N']) AS a)""")
def _hits(spark, d):
    batch, index = _pack(spark, d, TWO)
    hot = HotLists(index, 20)
    got = cut(hot.hits(batch))
    hot.close()
    return got


@_add("bloom_quality", f"""WITH a AS ({_ATOMS}), s AS (SELECT k FROM a GROUP BY k HAVING list_has_all(list(DISTINCT {_BIT.format('a', 64)}), list_distinct([{', '.join(_BIT.format(repr(x), 64) for x in ('F', 'Brand#4', 'R', 'Brand#2', 'N'))}]))),
n AS (SELECT count(*) AS passed, (SELECT count(*) FROM ({TWO_SQL})) AS truth, (SELECT count(*) FROM orders) AS records FROM s)
SELECT CAST(1 AS BIGINT) AS qid, passed, truth, records, round((passed - truth) / (records - truth), 9) AS false_positive_rate FROM n""")
def _quality(spark, d):
    batch, index = _pack(spark, d, TWO)
    passed = bloom.survivors(bloom.attach(index, 64, hash="md5"), batch, index)
    got = metrics.bloom_quality(passed, con.contain(batch, index), index.nodes.filter("depth = 0").count())
    return got.withColumn("records", F.col("records").cast("long")).withColumn("false_positive_rate", F.round("false_positive_rate", 9))


@_add("inverted_file_orders", f"{_POST} SELECT atom, count(*) AS n_postings, count(DISTINCT k) AS n_records FROM p GROUP BY atom")
def _stats(spark, d):
    return catalog.collection(spark, col.orders, d).stats()


@_add("list_lookup", f"{_POST} SELECT atom, k AS rec_id, count(*) AS n FROM p WHERE atom IN ('Brand#4', 'R') GROUP BY atom, k")
def _lookup(spark, d):
    asked = spark.createDataFrame([("Brand#4",), ("R",)], "atom string")
    return catalog.collection(spark, col.orders, d).lists(asked).groupBy("atom", "rec_id").agg(F.count(F.lit(1)).alias("n"))


@_add("leaf_cover", """SELECT DISTINCT l_orderkey AS rec_id, count(*) AS n FROM (SELECT DISTINCT l_orderkey, p_brand, p_type, l_returnflag, l_linestatus
  FROM lineitem JOIN part ON l_partkey = p_partkey JOIN orders ON o_orderkey = l_orderkey WHERE p_brand = 'Brand#4' AND l_returnflag = 'R') GROUP BY l_orderkey""")
def _cover(spark, d):
    got = con.candidates(QueryBatch.of(spark, {1: "{Brand#4,R}"}), catalog.collection(spark, col.orders, d))
    return got.groupBy("rec_id").agg(F.count(F.lit(1)).alias("n"))


@_add("child_join_step", f"SELECT DISTINCT c_custkey AS key FROM {CUST} WHERE o_orderstatus = 'F' AND p_brand = 'Brand#4'")
def _step(spark, d):
    """The list join of F with Brand#4: sets with F that have a child with Brand#4, wherever they lie."""
    got = con.contain(QueryBatch.of(spark, {1: "{F,{Brand#4}}"}), catalog.collection(spark, col.customers, d), anchor="any")
    return got.select("key").distinct()


_SETS = """WITH s AS (SELECT o_orderkey AS k, o_orderstatus AS a, o_orderpriority AS b, year(o_orderdate) AS y, list(DISTINCT [p_brand, p_type, l_returnflag, l_linestatus]) FILTER (p_brand IS NOT NULL) AS l
  FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey LEFT JOIN part ON l_partkey = p_partkey GROUP BY ALL)"""


@_add("set_join_tables", f"{_SETS} SELECT q.k AS qid, s.k AS key FROM s q JOIN s ON q.a = s.a AND q.b = s.b AND q.y = s.y AND list_has_all(coalesce(s.l, []), coalesce(q.l, []))")
def _tables(spark, d):
    """Every order as a query, in every order; equal sets are asked, and answer, once."""
    return kinds.self_join(catalog.collection(spark, col.orders, d), algorithm="top_down", strategy="leaf_sets")


_BRANDS = "SELECT l_orderkey AS k, bit_or(CAST(1 AS BIGINT) << CAST(substr(p_brand, 7) AS INT)) AS s FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_orderkey"


@_add("flat_brand_subset", f"WITH b AS ({_BRANDS}), m AS (SELECT s, count(*) AS n FROM b GROUP BY s), h AS (SELECT q.s, sum(t.n) AS n FROM m q JOIN m t ON q.s & t.s = q.s GROUP BY q.s) SELECT k AS qid, CAST(h.n - 1 AS BIGINT) AS held_by FROM b JOIN h USING (s)")
def _brands(spark, d):
    """For every order, in how many other orders all its brands are. Equal sets of either side meet once; pairs are not expanded."""
    lines = table(spark, d, "lineitem").join(table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
    sets = lines.groupBy(F.col("l_orderkey").alias("k")).agg(F.array_sort(F.collect_set("p_brand")).alias("atoms"))
    kinds = sets.groupBy("atoms").agg(F.min("k").alias("key"), F.count(F.lit(1)).alias("n"))
    met = flat.subset_join(kinds.select(F.col("key").alias("qid"), "atoms"), kinds.select("key", "atoms"))
    held = met.join(kinds.select("key", "n"), "key").groupBy("qid").agg(F.sum("n").alias("held"))
    named = sets.join(kinds.select("atoms", F.col("key").alias("qid")), "atoms").join(held, "qid")
    return named.select(F.col("k").alias("qid"), (F.col("held") - 1).alias("held_by"))


_TOK = "list_filter(list_distinct(regexp_split_to_array(lower(coalesce(text, '')), '[^a-z]+')), lambda x: x <> '')"
FLAT_SQL = f"WITH b AS (SELECT item_id AS qid, {_TOK} AS q FROM benchmark), s AS (SELECT doc_id AS key, {_TOK} AS w FROM documents) SELECT qid, key FROM b JOIN s ON list_has_all(w, q)"
for _name, _way in (("flat_passage_in_document", flat.subset_join), ("flat_signature", flat.signature_join), ("flat_hash", flat.hash_join)):
    @_add(_name, FLAT_SQL)
    def _passages(spark, d, way=_way):
        q = table(spark, d, "benchmark").select(F.col("item_id").alias("qid"), col.words_of(F.col("text")).alias("atoms"))
        return way(q, table(spark, d, "documents").select(F.col("doc_id").alias("key"), col.words_of(F.col("text")).alias("atoms")))


@_add("empty_level_conversation", """SELECT CAST(1 AS INT) AS qid, conv_id AS key FROM conversations GROUP BY conv_id HAVING bool_or(role = 'system')
UNION ALL SELECT 2, conv_id FROM conversations GROUP BY conv_id HAVING bool_or(role = 'assistant') AND bool_or(role = 'user')""")
def _empty(spark, d):
    got = con.contain(QueryBatch.of(spark, {1: "{{role:system}}", 2: "{{role:assistant},{role:user}}"}), catalog.collection(spark, col.conversations, d))
    return got.withColumn("qid", F.col("qid").cast("int"))


K9 = "json_extract_string(props, '$.k') = '9'"
_ask("json_user_events", col.user_events, "{{purchase,{k:9}}}", f"SELECT DISTINCT 1 AS qid, user_id AS key FROM events WHERE event_type = 'purchase' AND {K9}")
_ask("json_event_sets", col.events, "{purchase,{k:9}}", f"SELECT DISTINCT 1 AS qid, event_id AS key FROM events WHERE event_type = 'purchase' AND {K9}")
_ask("json_general", col.event_json, "{k:9}", f"SELECT DISTINCT 1 AS qid, event_id AS key FROM events WHERE {K9}")
_ask("html_page_sets", col.pages, "{tag:html,{tag:body,{tag:nav}}}")
_ask("region_tree_contains", col.regions, "{{FRANCE,{BUILDING}}}",
     "SELECT DISTINCT CAST(1 AS INT) AS qid, CAST(n_regionkey AS BIGINT) AS key FROM nation JOIN customer ON c_nationkey = n_nationkey WHERE n_name = 'FRANCE' AND c_mktsegment = 'BUILDING'")
_ask("document_lines", col.document_lines, "{lang:en,{the,that}}",
     f"""SELECT DISTINCT CAST(1 AS INT) AS qid, doc_id AS key FROM (SELECT doc_id, lang, unnest(string_split(coalesce(text, ''), chr(10))) AS line FROM documents)
  WHERE lang = 'en' AND list_has_all({_TOK.replace("text", "line")}, ['the', 'that'])""")
_ask("embedding_dims", col.embeddings, "{label:1,{0:+}}",
     """WITH x AS (SELECT vec_id, label, generate_subscripts(embedding, 1) - 1 AS i, unnest(embedding) AS v FROM embeddings),
r AS (SELECT *, row_number() OVER (PARTITION BY vec_id ORDER BY abs(v) DESC, i) AS nth FROM x)
SELECT CAST(1 AS INT) AS qid, vec_id AS key FROM r WHERE label = 1 AND i = 0 AND v >= 0 AND nth <= 8""")
_ask("labels_optional_child", col.labels, "{src1,{quality:1}}",
     "SELECT DISTINCT CAST(1 AS INT) AS qid, doc_id AS key FROM documents JOIN labels USING (doc_id) WHERE source = 'src1' AND quality = 1")


@_add("counters", f"{_POST}, s AS (SELECT (SELECT count(*) FROM orders) + (SELECT count(*) FROM l) AS s) SELECT CAST(3 AS BIGINT) AS lists_fetched, (SELECT count(*) FROM p WHERE atom IN ('F', 'Brand#4', 'R')) AS postings_read, CAST(5 * s AS BIGINT) AS bound FROM s")
def _counters(spark, d):
    return metrics.counters(*_pack(spark, d, ONE))


#: One query for each join type on orders, and one on customers for embeddings that skip levels; the same tests in SQL.
_MATRIX = {
    "subset": ("{F,{Brand#4},{R}}", "{BUILDING,{Brand#4,R},{F}}", lambda s, q: f"list_has_all({s}, {q})"),
    "equality": ("{P,1-URGENT,1996,{Brand#7,ECONOMY,R,O}}", "{BUILDING,FRANCE,{F,1-URGENT},{O,2-HIGH}}", lambda s, q: f"(list_has_all({s}, {q}) AND list_has_all({q}, {s}))"),
    "superset": (SUPER, "{BUILDING,FRANCE,GERMANY,{F,1-URGENT,2-HIGH},{" + _A + ",N}}", lambda s, q: f"list_has_all({q}, {s})"),
    "overlap": (OVER, "{BUILDING,FRANCE,{Brand#4,R,PROMO},{1-URGENT,N}}", lambda s, q: f"len(list_intersect({s}, {q})) >= 1"),
}
_ORDER_SETS = """r AS (SELECT o_orderkey AS k, [o_orderstatus, o_orderpriority, CAST(year(o_orderdate) AS VARCHAR)] AS s FROM orders),
  t AS (SELECT DISTINCT l_orderkey AS k, concat_ws('/', p_brand, p_type, l_returnflag, l_linestatus) AS spot, [p_brand, p_type, l_returnflag, l_linestatus] AS s FROM lineitem JOIN part ON l_partkey = p_partkey)"""
_CUSTOMER_SETS = """r AS (SELECT c_custkey AS k, [c_mktsegment, n_name] AS s FROM customer JOIN nation ON c_nationkey = n_nationkey),
  t AS (SELECT o_custkey AS k, CAST(o_orderkey AS VARCHAR) AS spot, [o_orderstatus, o_orderpriority] AS s FROM orders UNION ALL
    SELECT DISTINCT o_custkey, concat_ws('/', o_orderkey, p_brand, p_type, l_returnflag, l_linestatus), [p_brand, p_type, l_returnflag, l_linestatus]
    FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey)"""


def _matrix_sql(query: str, test, embedding: str) -> str:
    value = NestedSet.parse(query)
    atoms = lambda v: "[" + ", ".join(f"'{a}'" for a in sorted(v.leaves)) + "]"
    kids = [test("t.s", atoms(c)) for c in value.ordered()]
    having = " AND ".join(f"bool_or({k})" for k in kids)
    if embedding == "iso":  # by Hall's condition, for two children at most
        having += f" AND count(DISTINCT spot) FILTER ({' OR '.join(kids)}) >= {len(kids)}"
    sets = _CUSTOMER_SETS if embedding == "homeo" else _ORDER_SETS
    return f"WITH {sets} SELECT 1 AS qid, r.k AS key FROM r JOIN t ON t.k = r.k WHERE {test('r.s', atoms(value))} GROUP BY r.k HAVING {having}"


for _join, (_flat_query, _deep_query, _test) in _MATRIX.items():
    for _embedding in ("hom", "iso", "homeo"):
        _query = _deep_query if _embedding == "homeo" else _flat_query
        _ask(f"matrix_{_join}_{_embedding}", col.customers if _embedding == "homeo" else col.orders, _query, _matrix_sql(_query, _test, _embedding),
             join_type=_join, embedding=_embedding, equality="per_node", superset="per_node")


@_add("multiset_leaves", """SELECT CAST(1 AS INT) AS qid, o_orderkey AS key FROM orders JOIN lineitem ON l_orderkey = o_orderkey
  WHERE o_orderstatus = 'F' GROUP BY o_orderkey HAVING count(*) FILTER (l_returnflag = 'R') >= 2 AND count(*) FILTER (l_returnflag = 'A') >= 1""")
def _multiset(spark, d):
    """Orders with a bag of return flags that holds R twice and A once: the second copy of an atom is an atom of its own."""
    got = con.contain(QueryBatch.of(spark, {1: "{F,{R,R#2,A}}"}), catalog.collection(spark, col.order_flags, d))
    return got.withColumn("qid", F.col("qid").cast("int"))


def queries() -> dict:
    return dict(Q)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
