"""The joins over whole tables against brute force on a small fixture."""

import datetime
import random

import pytest

from nestspark import ops, queries


@pytest.fixture(scope="module")
def small(spark, tmp_path_factory):
    d, rng = str(tmp_path_factory.mktemp("small")), random.Random(5)
    parts = [(k, f"Brand#{k % 4}", "PROMO", k % 9) for k in range(150, 260, 2)]
    orders = [(k, rng.choice("FO"), "1-URGENT", datetime.date(1995, 1, 1)) for k in range(100, 340, 2)]
    lines = [(k, rng.choice(parts)[0], "R", "F") for k, *_ in orders for _ in range(rng.randrange(4))]
    tables = {
        "part": (parts, "p_partkey long, p_brand string, p_type string, p_size int"),
        "orders": (orders, "o_orderkey long, o_orderstatus string, o_orderpriority string, o_orderdate date"),
        "lineitem": (lines, "l_orderkey long, l_partkey long, l_returnflag string, l_linestatus string"),
        "supplier": ([(k,) for k in range(1, 9)], "s_suppkey long"),
    }
    for name, (rows, kind) in tables.items():
        spark.createDataFrame(rows, kind).write.parquet(f"{d}/{name}.parquet")
    brand = {p[0]: p[1] for p in parts}
    held = {k: {brand[p] for o, p, *_ in lines if o == k} for k, *_ in orders}
    return d, parts, {k: s for k, s, *_ in orders}, held


def pairs(df):
    rows = [tuple(r) for r in df.collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


def test_flat_brands(spark, small):
    d, _, _, held = small
    want = {(q, sum(held[q] <= held[k] for k in held) - 1) for q in held if held[q]}
    assert any(q >= 200 and n for q, n in want) and pairs(queries.queries()["flat_brand_subset"](spark, d)) == want


def test_set_join(spark, small):
    d, _, status, held = small
    want = {(q, k) for q in held for k in held if status[q] == status[k] and held[q] <= held[k]}
    assert len({q for q, _ in want}) == 120 and pairs(queries.queries()["set_join_tables"](spark, d)) == want


def test_range(spark, small, monkeypatch):
    d, parts, _, _ = small
    monkeypatch.setattr(ops, "TABLES", ["supplier", "part"])
    want = {(s, p[0]) for s in range(1, 9) for p in parts if s < p[3] <= s + 2}
    assert any(p >= 200 for _, p in want) and pairs(ops.queries()["ops_join_range"](spark, d)) == want


def test_approximate(spark, sf):
    from pyspark.sql import functions as F

    from nestspark.functions.session import table

    got = ops.queries()["ops_approximate"](spark, sf).first()
    exact = table(spark, sf, "lineitem").agg(F.countDistinct("l_partkey").alias("n"), F.percentile("l_linenumber", 0.5).alias("m")).first()
    assert abs(got["parts"] - exact["n"]) <= 0.1 * exact["n"] and abs(got["middle"] - exact["m"]) <= 1


def test_recursive_tree(spark, tmp_path):
    """All regions, nations and customers, each found by its parent, with more rows than recursion may have by default in this session."""
    d = str(tmp_path)
    tables = {
        "region": ([(0, "AFRICA"), (2, "ASIA")], "r_regionkey int, r_name string"),
        "nation": ([(0, "KENYA", 0), (2, "JAPAN", 2), (3, "NOWHERE", 9)], "n_nationkey int, n_name string, n_regionkey int"),
        "customer": ([(k, f"c{k}", n) for k, n in enumerate((0, 2, 3, None, 2, 0))], "c_custkey long, c_name string, c_nationkey int"),
    }
    for name, (rows, kind) in tables.items():
        spark.createDataFrame(rows, kind).write.parquet(f"{d}/{name}.parquet")
    for name in set(ops.TABLES) - set(tables):
        spark.range(1).write.parquet(f"{d}/{name}.parquet")
    spark.conf.set("spark.sql.cteRecursionRowLimit", "5")
    want = {(0, "AFRICA", 0), (2, "ASIA", 0), (0, "KENYA", 1), (2, "JAPAN", 1), (0, "c0", 2), (1, "c1", 2), (4, "c4", 2), (5, "c5", 2)}
    assert pairs(ops.queries()["ops_recursive_tree"](spark, d)) == want


def test_set_join_holds_no_pairs_of_records(spark, small, monkeypatch):
    """Records of equal sets travel as arrays, in parts; pairs of them are made above the last shuffle. Shares of the records go in passes."""
    from nestspark.operators import index as ix, kinds

    d, _, status, held = small
    ran = []
    for where, name, value in ((kinds, "A_PART", 2), (kinds, "MOST_SENT", 0), (ix, "A_PASS", 50), (kinds, "released", lambda spark: ran.append(1))):
        monkeypatch.setattr(where, name, value)
    got = queries.queries()["set_join_tables"](spark, d)
    assert len(ran) == 3  # passes for 120 orders
    plan = got._jdf.queryExecution().optimizedPlan().toString().splitlines()
    first = lambda what: min(i for i, line in enumerate(plan) if what in line)
    assert sum("Generate explode" in line for line in plan[: first("Join")]) == 2
    assert pairs(got) == {(q, k) for q in held for k in held if status[q] == status[k] and held[q] <= held[k]}
