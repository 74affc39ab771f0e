"""The experiments as queries: collections of sizes that follow the given tables, picked queries, and SQL over the same sets.

Every query gives the answers themselves, (half, qid, key): of 100 picked records, 50 as they are and 50 with an atom that is found
nowhere. The SQL makes the same collections anew, by the md5 generator or from the base tables, level by level, and
quantifies over them; it knows neither postings nor node numbers.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nestspark.functions.session import cut, table, workers_can_import
from nestspark.operators import bloom, contain as con
from nestspark.operators.cache import HotLists
from nestspark.operators.index import SetIndex
from nestspark.operators.query import MOST_VALUES, QueryBatch
from nestspark.plans import catalog, workload
from nestspark.sources import collections as col, synth
from nestspark.sources.shred import Shredded

Q: dict = {}
SQL: dict[str, str] = {}
PICKED, SEED = 100, 42
#: Levels below the root of synthetic sets; the experiment with filters has seven.
LEVELS, DEEP_LEVELS = 4, 7


def synthetic_size(spark: SparkSession, d: str, share: float = 1.0) -> int:
    """1,000,000 records at scale factor 1, as many for each order of the tables elsewhere."""
    return max(100, int(table(spark, d, "orders").count() * 2 // 3 * share))


def synthetic(spark: SparkSession, d: str, kind: str, dist: str = "uniform", theta: float = 0.7, levels: int = LEVELS, share: float = 1.0) -> SetIndex:
    n = synthetic_size(spark, d, share)
    make = lambda: synth.nested_sets(spark, n, kind, dist, theta, max_depth=levels, max_nodes=1 << 30, hash="md5")
    return catalog.indexed(spark, f"synthetic {n} {kind} {dist} {theta} {levels}", make)


def halves(index: SetIndex, how: str = "fresh", at: str = "root", n: int = PICKED) -> dict[str, dict]:
    good, bad = workload.benchmark(Shredded(index.nodes), n, SEED, how, at)
    return {"positive": good, "negative": bad}


def _batches(both: dict[str, dict]) -> list[tuple[Column, dict]]:
    """(half, queries). Deep batches run in many steps, which the halves share where the driver can hold both at once."""
    good, bad = both["positive"], both["negative"]
    sets = [s for v in (*good.values(), *bad.values()) for s in v.walk()]
    if max((v.height for v in (*good.values(), *bad.values())), default=0) > con.DEEP and len(sets) <= MOST_VALUES:
        return [(F.when(F.col("qid").isin(list(good)), "positive").otherwise("negative"), good | bad)]
    return [(F.lit(half), queries) for half, queries in both.items()]


def answers(spark: SparkSession, index: SetIndex, cached: bool = False, **options) -> DataFrame:
    """(half, qid, key). Hot lists are released before the answers are returned."""
    hot = HotLists(index, 250) if cached else None
    out = None
    for half, queries in _batches(halves(index)):
        got = con.contain(QueryBatch.of(spark, queries), index, cache=hot, **options).select(half.alias("half"), "qid", "key")
        out = got if out is None else out.unionAll(got)
    out = cut(out)
    if hot:
        hot.close()
    return out


# SQL: levels of a collection as CTEs n0, n1, ... of (rec, spot, up, leaves); ``spot`` names a set inside its record.

_DRAW = "(CAST('0x' || substr(md5('{seed}/' || rec || '/' || spot || '/{what}), 1, 8) AS BIGINT) / 4294967296.0)"


def _draw(what: str) -> str:
    return _DRAW.format(seed=SEED, what=what)


def synthetic_levels(kind: str, dist: str = "uniform", theta: float = 0.7, levels: int = LEVELS, share: float = 1.0, domain: int = 10_000_000) -> list[str]:
    atoms, children, stop = synth.KINDS[kind]
    u = _draw("a/' || i")
    label = f"floor({u} * {domain})" if dist == "uniform" else f"floor({domain} * pow({u}, {1 / (1 - theta)!r}))"
    count = f"1 + CAST(floor({_draw(chr(110) + chr(39))} * {atoms}) AS BIGINT)"
    leaves = f"list_distinct([CAST(CAST({label} AS BIGINT) AS VARCHAR) FOR i IN range(1, 1 + {count})]) AS leaves"
    out = []
    for depth in range(levels + 1):
        if depth == 0:
            rows = f"SELECT range AS rec, '' AS spot, CAST(NULL AS VARCHAR) AS up FROM range((SELECT greatest(100, CAST(floor((SELECT count(*) FROM orders) * 2 // 3 * {share}) AS BIGINT)) AS n))"
        else:
            kids = f"1 + CAST(floor({_draw('c' + chr(39))} * {children}) AS BIGINT)"
            rows = f"SELECT rec, up || '.' || i AS spot, up FROM (SELECT rec, spot AS up, unnest(range(1, 1 + {kids})) AS i FROM n{depth - 1} WHERE {_draw('s' + chr(39))} >= {stop})"
        out.append(f"SELECT rec, spot, up, {leaves} FROM ({rows})")
    return out


_LINES = "lineitem JOIN part ON l_partkey = p_partkey"
_FOUR = "list_distinct([p_brand, p_type, l_returnflag, l_linestatus])"
_WORDS = "list_filter(list_distinct(regexp_split_to_array(lower(coalesce(line, '')), '[^a-z]+')), lambda x: x <> '')"
GIVEN: dict[str, tuple[Callable, list[str] | None]] = {
    "orders": (col.orders, [
        "SELECT o_orderkey AS rec, '' AS spot, '' AS up, [o_orderstatus, o_orderpriority, CAST(year(o_orderdate) AS VARCHAR)] AS leaves FROM orders",
        f"SELECT DISTINCT l_orderkey, concat_ws('/', p_brand, p_type, l_returnflag, l_linestatus), '', {_FOUR} FROM {_LINES} JOIN orders ON o_orderkey = l_orderkey",
    ]),
    "customers": (col.customers, [
        "SELECT c_custkey AS rec, '' AS spot, '' AS up, [c_mktsegment, n_name] AS leaves FROM customer JOIN nation ON c_nationkey = n_nationkey",
        "SELECT o_custkey, CAST(o_orderkey AS VARCHAR), '', [o_orderstatus, o_orderpriority] FROM orders",
        f"SELECT DISTINCT o_custkey, concat_ws('/', o_orderkey, p_brand, p_type, l_returnflag, l_linestatus), CAST(o_orderkey AS VARCHAR), {_FOUR} FROM {_LINES} JOIN orders ON o_orderkey = l_orderkey",
    ]),
    "user_events": (col.user_events, [
        "SELECT DISTINCT user_id AS rec, '' AS spot, '' AS up, ['user:' || user_id] AS leaves FROM events",
        "SELECT user_id, CAST(event_id AS VARCHAR), '', [event_type, strftime(ts, '%Y-%m-%d')] FROM events",
        "SELECT user_id, event_id || '/k', CAST(event_id AS VARCHAR), list_filter(['k:' || json_extract_string(props, '$.k')], lambda x: x IS NOT NULL) FROM events",
    ]),
    "document_lines": (col.document_lines, [
        "SELECT doc_id AS rec, '' AS spot, '' AS up, list_filter(['lang:' || lang, 'source:' || source], lambda x: x IS NOT NULL) AS leaves FROM documents",
        f"SELECT doc_id, CAST(i AS VARCHAR), '', {_WORDS} FROM (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS i FROM documents)",
    ]),
    "pages": (col.pages, None),
}


def _with(levels: list[str]) -> str:
    names = [f"n{d}(rec, spot, up, leaves) AS MATERIALIZED ({rows})" for d, rows in enumerate(levels)]
    picked = f"SELECT rec, row_number() OVER (ORDER BY rec) AS nth FROM (SELECT rec FROM n0 ORDER BY md5('{SEED}/' || rec), rec LIMIT {PICKED})"
    return f"WITH {', '.join(names)}, p AS MATERIALIZED ({picked}), good AS (SELECT rec FROM p WHERE nth % 2 = 1), bad AS (SELECT rec FROM p WHERE nth % 2 = 0)"


def answers_sql(levels: list[str]) -> str:
    """Downwards all pairs of sets that cover each other below kept pairs; upwards those of which each query child has an image."""
    parts, deep = [_with(levels)], len(levels) - 1
    parts.append("f0 AS (SELECT q.rec AS qr, q.spot AS qa, s.rec AS sr, s.spot AS sa FROM n0 q JOIN good USING (rec) JOIN n0 s ON list_has_all(s.leaves, q.leaves))")
    for d in range(1, deep + 1):
        parts.append(f"""f{d} AS (SELECT f.qr, q.spot AS qa, f.sr, s.spot AS sa, q.up AS qu, s.up AS su FROM f{d - 1} f JOIN n{d} q ON q.rec = f.qr AND q.up = f.qa
  JOIN n{d} s ON s.rec = f.sr AND s.up = f.sa WHERE list_has_all(s.leaves, q.leaves))""")
    parts.append(f"k{deep} AS (SELECT * FROM f{deep})")
    for d in range(deep - 1, -1, -1):
        parts.append(f"""c{d} AS (SELECT rec, up, count(DISTINCT spot) AS n FROM n{d + 1} JOIN good USING (rec) GROUP BY rec, up),
h{d} AS (SELECT qr, qu, sr, su, count(DISTINCT qa) AS n FROM k{d + 1} GROUP BY qr, qu, sr, su),
k{d} AS (SELECT f.* FROM f{d} f LEFT JOIN c{d} c ON c.rec = f.qr AND c.up = f.qa LEFT JOIN h{d} h ON h.qr = f.qr AND h.qu = f.qa AND h.sr = f.sr AND h.su = f.sa
  WHERE coalesce(c.n, 0) = coalesce(h.n, 0))""")
    # A negative query has an atom that no set has, so it has no answer.
    return ", ".join(parts) + " SELECT DISTINCT 'positive' AS half, qr AS qid, sr AS key FROM k0"


def filter_sql(levels: list[str], sizes: tuple[int, ...]) -> str:
    """(m, passed, shared) for filters over all of a record's atoms, and without one (m = 0): what is left to join."""
    atoms = " UNION ".join(f"SELECT rec, unnest(leaves) AS a FROM n{d}" for d in range(len(levels)))
    bit = "CAST('0x' || substr(md5({}), 1, 8) AS BIGINT) % {}"
    fresh = f"'{workload.FRESH}'"
    q = f"{_with(levels)}, a AS MATERIALIZED ({atoms}), qa AS MATERIALIZED (SELECT rec, a FROM a JOIN bad USING (rec) UNION ALL SELECT rec, {fresh} FROM bad)"
    q += ", hits AS MATERIALIZED (SELECT x.rec AS qr, y.rec AS sr, count(*) AS n FROM qa x JOIN a y ON x.a = y.a GROUP BY ALL)"
    rows = ["SELECT CAST(0 AS INT) AS m, (SELECT count(*) FROM bad) * (SELECT count(*) FROM n0) AS passed, CAST(coalesce(sum(n), 0) AS BIGINT) AS shared FROM hits"]
    for m in sizes:
        q += f""", s{m} AS (SELECT rec, list(DISTINCT {bit.format('a', m)}) AS b FROM a GROUP BY rec), q{m} AS (SELECT rec, list(DISTINCT {bit.format('a', m)}) AS b FROM qa GROUP BY rec),
p{m} AS MATERIALIZED (SELECT q.rec AS qr, s.rec AS sr FROM q{m} q JOIN s{m} s ON list_has_all(s.b, q.b))"""
        rows.append(f"SELECT CAST({m} AS INT), (SELECT count(*) FROM p{m}), CAST(coalesce((SELECT sum(n) FROM hits JOIN p{m} USING (qr, sr)), 0) AS BIGINT)")
    return q + " " + " UNION ALL ".join(rows)


def _add(name: str, sql: str | None, run: Callable[[SparkSession, str], DataFrame]) -> None:
    def query(spark: SparkSession, d: str) -> DataFrame:
        workers_can_import(spark)
        return run(spark, d)

    query.__name__ = name
    Q[name] = query
    if sql:
        SQL[name] = sql


_SHORT = {"top_down": "td", "bottom_up": "bu"}


def _answers_of(make: Callable[[SparkSession, str], SetIndex], name: str, sql: str | None, cached: bool, **options) -> None:
    for algorithm, short in _SHORT.items():
        _add(f"{name}_{short}{'_cache' * cached}", sql, lambda spark, d, a=algorithm: answers(spark, make(spark, d), cached, algorithm=a, **options))


# Experiments 1 and 2: uniform and skewed atoms, wide and deep, without and with hot lists. Growth over sizes is measured by bench.py.
for _kind in ("wide", "deep"):
    for _cached in (False, True):
        _answers_of(lambda s, d, k=_kind: synthetic(s, d, k), f"exp1_uniform_{_kind}", answers_sql(synthetic_levels(_kind)), _cached)
        _sql = answers_sql(synthetic_levels(_kind, "zipf", 0.7))
        _answers_of(lambda s, d, k=_kind: synthetic(s, d, k, "zipf", 0.7), f"exp2_skew7_{_kind}", _sql, _cached)
    _answers_of(lambda s, d, k=_kind: synthetic(s, d, k, "zipf", 0.9, share=0.25), f"exp2_skew9_{_kind}", answers_sql(synthetic_levels(_kind, "zipf", 0.9, share=0.25)), False)

# Experiments 3 and 4: JSON and markup, and the grid of collections, algorithms and hot lists (uniform sets are above).
for _name, (_make, _levels) in GIVEN.items():
    # Orders' and customers' sets repeat so few combinations of atoms that lists of atoms are long: they go by leaf sets, which no hot list helps.
    _dense = _name in ("orders", "customers")
    for _cached in (False,) if _dense else (False, True):
        _experiment = {"user_events": "exp3_json", "pages": "exp3_markup"}.get(_name, f"exp4_{_name}")
        _answers_of(lambda s, d, m=_make: catalog.collection(s, m, d), _experiment, answers_sql(_levels) if _levels else None, _cached, **({"strategy": "leaf_sets"} if _dense else {}))
for _kind in ("wide", "deep"):
    for _cached in (False, True):
        _answers_of(lambda s, d, k=_kind: synthetic(s, d, k, "zipf", 0.5), f"exp4_skew5_{_kind}", answers_sql(synthetic_levels(_kind, "zipf", 0.5)), _cached)


def filtered(spark: SparkSession, index: SetIndex, sizes: tuple[int, ...] = (20, 64, 256), at: str = "deepest") -> DataFrame:
    """(m, passed, shared): pairs of query and record that a filter of m bits lets through, and the atoms these share, which have to
    be joined; 0 is no filter."""
    bad = halves(index, at=at)["negative"]
    batch, out = QueryBatch.of(spark, bad), None
    held = index.asked_by(batch).select("rec_id", "atom").distinct()
    hits = cut(held.join(F.broadcast(batch.atoms.select("qid", "atom").distinct()), "atom").groupBy("qid", "rec_id").agg(F.count(F.lit(1)).alias("n")))
    records = index.nodes.filter("depth = 0").count()
    for m in (0, *sizes):
        if m:
            passed = cut(bloom.survivors(bloom.attach(index, m, hash="md5"), batch, index))
            left = hits.join(passed, ["qid", "rec_id"], "left_semi")
            row = passed.agg(F.lit(m).alias("m"), F.count(F.lit(1)).alias("passed")).crossJoin(left.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("shared")))
        else:
            row = hits.agg(F.lit(0).alias("m"), F.lit(records * len(bad)).cast("long").alias("passed"), F.coalesce(F.sum("n"), F.lit(0)).alias("shared"))
        row = cut(row)  # one row; the last plan has no joins left
        out = row if out is None else out.unionAll(row)
    return out


# Experiment 5: seven levels, negative queries that differ in a deepest set.
_deep = lambda s, d, t: synthetic(s, d, "deep", "zipf", t, DEEP_LEVELS, 0.1)
for _theta in (0.5, 0.7):
    _add(f"exp5_filter_skew{int(10 * _theta)}", filter_sql(synthetic_levels("deep", "zipf", _theta, DEEP_LEVELS, 0.1), (20, 64, 256)), lambda s, d, t=_theta: filtered(s, _deep(s, d, t)))
_add("exp5_filter_uniform", filter_sql(synthetic_levels("deep", "uniform", 0.7, DEEP_LEVELS, 0.1), (20, 64, 256)), lambda s, d: filtered(s, synthetic(s, d, "deep", levels=DEEP_LEVELS, share=0.1)))


def deep_answers(spark: SparkSession, d: str, m: int) -> DataFrame:
    index = synthetic(spark, d, "deep", levels=DEEP_LEVELS, share=0.1)
    out = None
    for half, queries in halves(index, at="deepest").items():
        batch = QueryBatch.of(spark, queries)
        passed = cut(bloom.survivors(bloom.attach(index, m, hash="md5"), batch, index)) if m else None
        got = con.contain(batch, index, algorithm="top_down", survivors=passed).select(F.lit(half).alias("half"), "qid", "key")
        out = got if out is None else out.unionAll(got)
    return out


for _m in (0, 20):
    _add(f"exp5_answers_{f'bloom{_m}' if _m else 'plain'}", answers_sql(synthetic_levels("deep", levels=DEEP_LEVELS, share=0.1)), lambda s, d, m=_m: deep_answers(s, d, m))


def queries() -> dict:
    return dict(Q)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
