"""Queries over the operators that surround the methods: scans, joins, aggregates, windows, sets, text, time."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nestspark.functions import sqlapi
from nestspark.functions.session import table, workers_can_import
from nestspark.operators.query import QueryBatch
from nestspark.streaming import standing

Q: dict = {}
SQL: dict[str, str] = {}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def _views(spark: SparkSession, d: str) -> None:
    for name in TABLES:
        table(spark, d, name).createOrReplaceTempView(name)


def _same(name: str, sql: str, spark_sql: str | None = None) -> None:
    """One declarative text for both engines, or one for each where they spell things differently."""

    def run(spark: SparkSession, d: str) -> DataFrame:
        _views(spark, d)
        return spark.sql(spark_sql or sql)

    Q[f"ops_{name}"], SQL[f"ops_{name}"] = run, sql


def _made(name: str, sql: str | None = None):
    def keep(f):
        def run(spark: SparkSession, d: str) -> DataFrame:
            workers_can_import(spark)
            return f(spark, d)

        Q[name] = run
        if sql:
            SQL[name] = sql
        return f

    return keep


_same("project", "SELECT o_orderkey AS k, o_orderstatus AS s FROM orders")
_same("filter_compare", "SELECT o_orderkey AS k FROM orders WHERE o_totalprice > 1000 AND NOT (o_orderstatus = 'F' OR o_orderpriority = '1-URGENT')")
_same("filter_in_between_like", "SELECT p_partkey AS k FROM part WHERE p_brand IN ('Brand#1', 'Brand#2') AND p_size BETWEEN 5 AND 30 AND p_type LIKE '%O%' AND p_name IS NOT NULL")
_same("join_inner", "SELECT c_custkey AS k, n_name AS n FROM customer JOIN nation ON c_nationkey = n_nationkey")
for _hint in ("BROADCAST", "MERGE", "SHUFFLE_HASH"):
    _same(f"join_{_hint.lower()}", "SELECT c_custkey AS k, n_name AS n FROM customer JOIN nation ON c_nationkey = n_nationkey", f"SELECT /*+ {_hint}(nation) */ c_custkey AS k, n_name AS n FROM customer JOIN nation ON c_nationkey = n_nationkey")
_same("join_semi", "SELECT o_orderkey AS k FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R')")
_same("join_anti", "SELECT o_orderkey AS k FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
for _side in ("LEFT", "RIGHT", "FULL"):
    _same(f"join_{_side.lower()}", f"SELECT d.doc_id AS a, l.doc_id AS b, quality AS q FROM documents d {_side} JOIN labels l ON d.doc_id = l.doc_id")
_same("join_cross", "SELECT r_name AS a, n_name AS b FROM region CROSS JOIN nation")
_same("join_range", "SELECT s_suppkey AS a, p_partkey AS b FROM supplier JOIN part ON p_size > s_suppkey AND p_size <= s_suppkey + 2")
_same("join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL '10' MINUTE")
_same("asof", "SELECT event_id AS k, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM events",
      "SELECT event_id AS k, last_value(CASE WHEN event_type = 'purchase' THEN event_id END) IGNORE NULLS OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM events")
_same("agg_basic", "SELECT l_returnflag AS f, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS s, min(l_linenumber) AS lo, max(l_linenumber) AS hi, count(DISTINCT l_suppkey) AS d FROM lineitem GROUP BY l_returnflag")
_same("agg_bool", "SELECT l_orderkey AS k, bool_and(l_returnflag = 'R') AS every, bool_or(l_returnflag = 'R') AS some FROM lineitem GROUP BY l_orderkey")
_same("agg_bits", "SELECT l_orderkey AS k, bit_or(l_linenumber) AS o, bit_and(l_linenumber) AS a, bit_xor(l_linenumber) AS x FROM lineitem GROUP BY l_orderkey")
_same("collect_set", "SELECT l_orderkey AS k, array_to_string(list_sort(list(DISTINCT l_returnflag)), ',') AS s FROM lineitem GROUP BY l_orderkey", "SELECT l_orderkey AS k, array_join(array_sort(collect_set(l_returnflag)), ',') AS s FROM lineitem GROUP BY l_orderkey")
_same("max_by", "SELECT l_orderkey AS k, max(l_linenumber) AS n FROM lineitem GROUP BY l_orderkey", "SELECT l_orderkey AS k, max_by(l_linenumber, l_linenumber) AS n FROM lineitem GROUP BY l_orderkey")
for _grid in ("ROLLUP", "CUBE"):
    _same(_grid.lower(), f"SELECT l_returnflag AS a, l_linestatus AS b, count(*) AS n FROM lineitem GROUP BY {_grid} (l_returnflag, l_linestatus)")
_same("grouping_sets", "SELECT l_returnflag AS a, l_linestatus AS b, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")
_same("pivot", "SELECT l_returnflag AS f, CAST(count(*) FILTER (l_linestatus = 'F') AS BIGINT) AS F, CAST(count(*) FILTER (l_linestatus = 'O') AS BIGINT) AS O FROM lineitem GROUP BY l_returnflag".replace("AS f,", "AS flag,"),
      "SELECT * FROM (SELECT l_returnflag AS flag, l_linestatus FROM lineitem) PIVOT (count(*) FOR l_linestatus IN ('F', 'O'))")
_same("window_rank", "SELECT o_orderkey AS k, row_number() OVER w AS rn, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER w AS t FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
_same("window_lag", "SELECT o_orderkey AS k, lag(o_orderkey) OVER w AS a, lead(o_orderkey) OVER w AS b, first_value(o_orderkey) OVER w AS f FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
_same("window_running", "SELECT o_orderkey AS k, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS n FROM orders")
_same("window_percent", "SELECT o_orderkey AS k, round(percent_rank() OVER w, 9) AS p, round(cume_dist() OVER w, 9) AS c FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
_same("window_range", "SELECT o_orderkey AS k, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 1000 PRECEDING AND CURRENT ROW) AS n FROM orders")
_same("sort_limit", "SELECT o_orderkey AS k, o_custkey AS c FROM orders ORDER BY o_custkey DESC, o_orderkey LIMIT 25")
_same("scan_json_props", "SELECT event_id AS k, CAST(json_extract_string(props, '$.k') AS BIGINT) AS v FROM events", "SELECT event_id AS k, from_json(props, 'k bigint').k AS v FROM events")
_same("topk_atoms", "SELECT p_brand AS atom, count(*) AS n FROM part GROUP BY p_brand ORDER BY n DESC, atom LIMIT 10")
_same("topk_per_group", "SELECT k, c FROM (SELECT o_orderkey AS k, o_custkey AS c, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS rn FROM orders) t WHERE rn <= 2")
for _op in ("UNION", "UNION ALL", "INTERSECT", "INTERSECT ALL", "EXCEPT", "EXCEPT ALL"):
    _same(_op.lower().replace(" ", "_"), f"SELECT c_nationkey AS k FROM customer {_op} SELECT s_nationkey FROM supplier")
_same("string", "SELECT p_partkey AS k, lower(p_name) AS l, substring(p_name, 1, 3) AS s, trim(p_type) AS t, length(p_name) AS n, concat_ws('-', p_brand, p_type) AS c, levenshtein(p_brand, 'Brand#11') AS d FROM part")
_same("regexp", "SELECT p_partkey AS k, regexp_replace(p_brand, '[0-9]+', 'N', 'g') AS r, regexp_extract(p_brand, '([0-9]+)', 1) AS e FROM part", "SELECT p_partkey AS k, regexp_replace(p_brand, '[0-9]+', 'N') AS r, regexp_extract(p_brand, '([0-9]+)', 1) AS e FROM part")
_same("date", "SELECT o_orderkey AS k, CAST(year(o_orderdate) AS INT) AS y, CAST(month(o_orderdate) AS INT) AS m, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS t FROM orders", "SELECT o_orderkey AS k, year(o_orderdate) AS y, month(o_orderdate) AS m, date_format(date_trunc('month', o_orderdate), 'yyyy-MM-dd') AS t FROM orders")
_same("math", "SELECT p_partkey AS k, CAST(floor(p_retailprice) AS BIGINT) AS f, CAST(p_size % 7 AS INT) AS m, CAST(round(sqrt(p_size), 3) AS DOUBLE) AS s FROM part")
_same("bits", "SELECT p_partkey AS k, CAST(bit_count(p_size) AS INT) AS c, CAST(p_size & 12 AS INT) AS a, CAST(p_size | 3 AS INT) AS o FROM part")
_same("hash", "SELECT p_partkey AS k, md5(p_name) AS m, sha256(p_name) AS s FROM part", "SELECT p_partkey AS k, md5(p_name) AS m, sha2(p_name, 256) AS s FROM part")
_same("json", "SELECT event_id AS k, json_extract_string(props, '$.k') AS v FROM events", "SELECT event_id AS k, get_json_object(props, '$.k') AS v FROM events")
_same("variant", "SELECT event_id AS k, CAST(json_extract_string(props, '$.k') AS INT) AS v FROM events", "SELECT event_id AS k, try_variant_get(try_parse_json(props), '$.k', 'int') AS v FROM events")
_same("array_subset", "SELECT k FROM (SELECT l_orderkey AS k, list(DISTINCT l_returnflag) AS s FROM lineitem GROUP BY l_orderkey) t WHERE list_has_all(s, ['R', 'N'])", "SELECT k FROM (SELECT l_orderkey AS k, collect_set(l_returnflag) AS s FROM lineitem GROUP BY l_orderkey) t WHERE size(array_except(array('R', 'N'), s)) = 0")
_same("array_ops", "SELECT vec_id AS k, len(embedding) AS n, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INT) AS p FROM embeddings".replace("len(embedding) AS n", "CAST(len(embedding) AS INT) AS n"), "SELECT vec_id AS k, size(embedding) AS n, size(filter(embedding, x -> x > 0)) AS p FROM embeddings")
_same("lateral", "SELECT vec_id AS k, count(*) AS n FROM (SELECT vec_id, unnest(embedding) AS x FROM embeddings) t GROUP BY vec_id", "SELECT vec_id AS k, count(*) AS n FROM embeddings LATERAL VIEW explode(embedding) e AS x GROUP BY vec_id")
_same("map", "SELECT source AS k, CAST(count(*) FILTER (lang = 'en') AS BIGINT) AS en FROM documents GROUP BY source",
      "SELECT source AS k, coalesce(map_from_entries(collect_list(struct(lang, n)))['en'], 0) AS en FROM (SELECT source, lang, count(*) AS n FROM documents GROUP BY source, lang) t GROUP BY source")
_same("subquery_scalar", "SELECT p_partkey AS k FROM part WHERE p_size > (SELECT avg(p_size) FROM part)")
_same("subquery_in", "SELECT c_custkey AS k FROM customer WHERE c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 1)")
_same("subquery_division", "SELECT DISTINCT o_custkey AS k FROM orders o WHERE NOT EXISTS (SELECT 1 FROM (SELECT DISTINCT o_orderstatus AS s FROM orders) a WHERE NOT EXISTS (SELECT 1 FROM orders b WHERE b.o_custkey = o.o_custkey AND b.o_orderstatus = a.s))",
      "SELECT o_custkey AS k FROM orders GROUP BY o_custkey HAVING count(DISTINCT o_orderstatus) = (SELECT count(DISTINCT o_orderstatus) FROM orders)")
#: All regions, their nations and the nations' customers, each level found by one more step of the recursion.
_TREE = """WITH RECURSIVE below(up, level, k, name) AS (SELECT CAST(n_regionkey AS BIGINT), 0, CAST(n_nationkey AS BIGINT), n_name FROM nation UNION ALL
  SELECT CAST(c_nationkey AS BIGINT), 1, c_custkey, c_name FROM customer),
t(k, name, depth) AS (SELECT CAST(r_regionkey AS BIGINT), r_name, 0 FROM region UNION ALL
  SELECT below.k, below.name, t.depth + 1 FROM t JOIN below ON below.up = t.k AND below.level = t.depth) SELECT k, name, depth FROM t"""


@_made("ops_recursive_tree", _TREE)
def _tree(spark, d):
    spark.conf.set("spark.sql.cteRecursionRowLimit", "-1")  # else a tree of more than 1,000,000 rows is an error
    _views(spark, d)
    return spark.sql(_TREE)


_same("null", "SELECT d.doc_id AS k, coalesce(quality, -1) AS q, nullif(toxic, 0) AS t, quality IS NOT DISTINCT FROM toxic AS e FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id",
      "SELECT d.doc_id AS k, coalesce(quality, -1) AS q, nullif(toxic, 0) AS t, quality <=> toxic AS e FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
_same("pick", "SELECT o_orderkey AS k FROM orders ORDER BY md5(CAST(o_orderkey AS VARCHAR)), k LIMIT 50", "SELECT o_orderkey AS k FROM orders ORDER BY md5(CAST(o_orderkey AS STRING)), k LIMIT 50")
_same("atom_histogram", "SELECT CAST(floor(log2(n)) AS INT) AS bin, count(*) AS atoms FROM (SELECT p_name, count(*) AS n FROM part GROUP BY p_name) t GROUP BY 1")


@_made("ops_approximate")
def _approximate(spark, d):
    rows = table(spark, d, "lineitem")
    return rows.agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_linenumber", 0.5).alias("middle"))


#: Each order as the text of a set: {o,{flag,status,{n1}},{flag,status,{n2}}...}.
_LINE_SETS = """SELECT l_orderkey AS k, concat('{', concat_ws(',', 'o', array_sort(collect_set(concat('{', l_returnflag, ',', l_linestatus, ',{n', l_linenumber, '}}')))), '}') AS s
  FROM lineitem GROUP BY l_orderkey"""


@_made("ops_sql_contains", "SELECT DISTINCT l_orderkey AS k FROM lineitem WHERE l_returnflag = 'R' AND l_linestatus = 'F' AND l_linenumber = 2")
def _contains(spark, d):
    sqlapi.register(spark)
    table(spark, d, "lineitem").createOrReplaceTempView("lineitem")
    return spark.sql(f"SELECT k FROM ({_LINE_SETS}) WHERE nested_contains('{{o,{{R,F,{{n2}}}}}}', s)")


@_made("ops_sql_shred", """WITH l AS (SELECT DISTINCT l_orderkey, l_returnflag, l_linestatus, l_linenumber FROM lineitem WHERE l_returnflag || l_linestatus || l_linenumber IS NOT NULL)
SELECT CAST(0 AS INT) AS depth, count(DISTINCT l_orderkey) AS n FROM lineitem UNION ALL SELECT 1, count(*) FROM l UNION ALL SELECT 2, count(*) FROM l""")
def _shredded(spark, d):
    sqlapi.register(spark)
    table(spark, d, "lineitem").createOrReplaceTempView("lineitem")
    return spark.sql(f"SELECT depth, count(*) AS n FROM ({_LINE_SETS}) t, LATERAL shred_literal(t.s) GROUP BY depth")


@_made("stream_standing", "SELECT DISTINCT CAST(1 AS INT) AS qid, event_id AS key FROM events WHERE event_type = 'purchase' AND json_extract_string(props, '$.k') = '9'")
def _standing(spark, d):
    batch = QueryBatch.of(spark, {1: "{purchase,{k:9}}"})
    return standing.standing_queries(table(spark, d, "events"), batch).withColumn("qid", F.col("qid").cast("int"))


_ATOM = "event_type || '/' || json_extract_string(props, '$.k')"


@_made("stream_windows", f"SELECT user_id, strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, CAST(count(DISTINCT {_ATOM}) AS INT) AS n FROM events GROUP BY 1, 2")
def _windows(spark, d):
    return standing.windowed_sets(table(spark, d, "events")).select("user_id", "start", F.size("atoms").alias("n"))


@_made("stream_sliding", f"""SELECT user_id, strftime(s, '%Y-%m-%d %H:%M:%S') AS start, CAST(count(DISTINCT {_ATOM}) AS INT) AS n FROM (
  SELECT *, unnest([time_bucket(INTERVAL '6 hours', ts) - i * INTERVAL '6 hours' FOR i IN [0, 1, 2, 3]]) AS s FROM events) GROUP BY 1, 2""")
def _sliding(spark, d):
    return standing.windowed_sets(table(spark, d, "events"), slide="6 hours").select("user_id", "start", F.size("atoms").alias("n"))


@_made("stream_sessions", """WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS nth FROM g)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start FROM s GROUP BY user_id, nth""")
def _sessions(spark, d):
    return standing.windowed_sets(table(spark, d, "events"), session_gap="30 minutes").select("user_id", "start")


@_made("stream_repeats", "SELECT DISTINCT event_id AS k FROM events")
def _repeats(spark, d):
    return standing.without_repeats(table(spark, d, "events")).select(F.col("event_id").alias("k"))


@_made("stream_pairs", "SELECT a.user_id, a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL '1 hour'")
def _pairs(spark, d):
    return standing.paired(table(spark, d, "events"), table(spark, d, "events"))


def queries() -> dict:
    return dict(Q)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
