"""Nested values to rows: one row a record, one row a set.

Node numbers are preorder positions inside a record; nothing is numbered across records, so a
recomputed task numbers alike. Equal sibling sets are one set.
"""

from __future__ import annotations

import json
from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace
from html.parser import HTMLParser

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nestspark.functions.model import NestedSet

NODES = (
    "rec_id long, pre int, last int, parent_pre int, depth int, path array<int>, n_leaves int, n_children int, "
    "leaves array<string>, canon string"
)


@dataclass(frozen=True)
class Shredded:
    """``nodes`` has a row for each set; ``rec_id`` is the record's key. ``by_record``: each record's rows are together and in order.

    ``steps``: makes the same in two steps; it is given what writes the rows of the first one and reads them back."""

    nodes: DataFrame
    by_record: bool = False
    steps: Callable[[Callable[[DataFrame], DataFrame]], Shredded] | None = None

    def records(self) -> DataFrame:
        root = self.nodes.filter("depth = 0").select("rec_id", F.col("leaves").alias("root_leaves"), "canon")
        sizes = self.nodes.groupBy("rec_id").agg(
            F.count(F.lit(1)).cast("int").alias("n_nodes"), F.sum("n_leaves").cast("int").alias("n_atoms"), F.max("depth").alias("height")
        )
        return root.join(sizes, "rec_id")

    def packed(self) -> DataFrame:
        """A record in one row: (rec_id, tree), sets in preorder."""
        node = F.struct("pre", "last", F.col("parent_pre").alias("parent"), "depth", "leaves")
        return self.nodes.groupBy("rec_id").agg(F.array_sort(F.collect_list(node)).alias("tree"))


def _leaves(atoms: list[Column]) -> Column:
    return F.array_sort(F.array_distinct(F.array_compact(F.array(*[a.cast("string") for a in atoms]))))


def bag(atoms: Column) -> Column:
    """An array with repeats as a set: the second a becomes a#2, and so on. Order does not matter."""
    sorted_ = F.array_sort(F.array_compact(atoms.cast("array<string>")))
    nth = lambda x, i: i - F.array_position(sorted_, x).cast("int") + 2
    return F.transform(sorted_, lambda x, i: F.when(nth(x, i) > 1, F.concat(x, F.lit("#"), nth(x, i).cast("string"))).otherwise(x))


def positions(atoms: Column) -> Column:
    """An array as a list: each atom with its place, from 0, in front."""
    return F.transform(atoms.cast("array<string>"), lambda x, i: F.concat(i.cast("string"), F.lit(":"), x))


def _canon(leaves: Column, children: Column) -> Column:
    return F.sha2(F.concat_ws("\x1f", F.array_join(leaves, "\x1e"), F.array_join(children, "\x1e")), 256)


@dataclass(frozen=True)
class Level:
    """One level of a relational hierarchy: its rows, their key, the parent's key, and atom columns by name."""

    rows: DataFrame
    key: str | None
    parent: str | None
    atoms: tuple[str, ...]


def trees(levels: list[DataFrame], own: list[str], parent: list[str], dealt: bool = False, keep: Callable[[DataFrame], DataFrame] | None = None, keep_at: int | None = None) -> DataFrame:
    """Rows of the root level with ``canon``, ``size`` and ``tree``: the sets of each record in preorder, as one array.

    ``levels`` lie from the root down, each with its key ``own``, its parent's key ``parent`` and ``leaves``. Each level is read
    once, so plans grow with the number of levels. What travels to a parent is atoms alone, nested; hashes, sizes and the order of
    siblings are found where the record is whole. Hashes of sets without children are not carried: they follow from the leaves.
    ``dealt``: rows of the lowest level lie by parent already. ``keep`` writes what the two lowest levels give, or those from ``keep_at`` down, and reads it back.
    """
    bottom = len(levels) - 1
    made, kind = None, "array<string>"
    for depth in range(bottom, -1, -1):
        rows = levels[depth]
        if made is None:
            rows = rows.withColumn("raw", F.col("leaves"))
        else:
            if depth < bottom - 1 or not dealt:
                made = made.repartition(parent[0])
            below = made.groupBy(*parent).agg(F.collect_list("raw").alias("kids"))
            below = below.select(*[F.col(p).alias(f"_{o}") for p, o in zip(parent, own)], "kids")
            on = [rows[o] == below[f"_{o}"] for o in own]
            rows = rows.join(below, on, "left").drop(*[f"_{o}" for o in own])
            rows = rows.withColumn("raw", F.struct("leaves", F.coalesce("kids", F.array().cast(f"array<{kind}>")).alias("kids")))
            kind = f"struct<leaves:array<string>,kids:array<{kind}>>"
        made = rows.select(*dict.fromkeys([*own, *parent]), "raw")
        if keep and 0 < depth == (bottom - 1 if keep_at is None else keep_at):
            made = keep(made)
    whole = made.withColumn("whole", F.get(_whole(F.array("raw"), 0, bottom), F.lit(0)))
    return whole.select(*dict.fromkeys([*own, *parent]), "whole.canon", "whole.size", "whole.tree")


_EMPTY = "array<struct<canon:binary,size:int,tree:array<struct<depth:int,size:int,n_children:int,leaves:array<string>,canon:binary>>>>"


def _whole(raws: Column, depth: int, bottom: int) -> Column:
    """(canon, size, tree) of each of an array of nested sets; below each, equal siblings are one set, in the order of their hashes."""
    if depth == bottom:
        sets = F.transform(raws, lambda leaves: F.struct(leaves.alias("leaves"), F.array().cast(_EMPTY).alias("kids")))
    else:
        sets = F.transform(raws, lambda raw: F.struct(raw["leaves"].alias("leaves"), F.array_sort(_whole(raw["kids"], depth + 1, bottom)).alias("kids")))
        sets = F.transform(sets, lambda s: F.struct(s["leaves"].alias("leaves"), F.filter(s["kids"], _first_of(s)).alias("kids")))
    sets = F.transform(sets, lambda s: F.struct(
        F.unhex(_canon(s["leaves"], F.transform(s["kids"], lambda k: F.lower(F.hex(k["canon"]))))).alias("canon"),
        F.aggregate(s["kids"], F.lit(1), lambda n, k: n + k["size"]).alias("size"), s["leaves"].alias("leaves"), s["kids"].alias("kids"),
    ))
    return F.transform(sets, lambda s: F.struct(s["canon"].alias("canon"), s["size"].alias("size"), F.concat(
        F.array(F.struct(F.lit(depth).alias("depth"), s["size"].alias("size"), F.size(s["kids"]).alias("n_children"), s["leaves"].alias("leaves"), F.when(F.size(s["kids"]) > 0, s["canon"]).alias("canon"))),
        F.flatten(F.transform(s["kids"], lambda k: k["tree"])),
    ).alias("tree")))


def _first_of(s: Column):
    return lambda k, i: (i == 0) | (F.get(s["kids"], i - 1)["canon"] != k["canon"])


def unpacked(roots: DataFrame, deep: int) -> Shredded:
    """Node rows of ``trees`` with a column rec_id. Sets are in order already: no row leaves its record's task."""
    rows = roots.select("rec_id", F.col("canon").alias("top"), F.posexplode("tree").alias("at", "node"))
    canon = F.coalesce(F.lower(F.hex("node.canon")), _canon(F.col("node.leaves"), F.array().cast("array<string>")))
    rows = rows.select("rec_id", F.struct("top", "at").alias("sort"), "node.leaves", "node.n_children", "node.size", canon.alias("canon"), "node.depth")
    return Shredded(_numbered(rows, deep), True)


def from_relational(levels: list[Level], giant: bool = False) -> Shredded:
    """Levels from the root down. The bottom level may lack a key: only its content counts.

    A record is put together upwards as one array; the bottom's atoms are shuffled to their parents, then each level's arrays to
    theirs. With ``giant``, for records too large for one row, contents get canonical hashes upwards and equal siblings fall
    together; downwards, sort paths of hashes give preorder numbers by one window a record.
    """
    if not giant:
        frames = [
            level.rows.select(
                (F.col(level.key) if level.key else F.lit(None)).cast("long").alias("key"), (F.col(level.parent) if level.parent else F.lit(None)).cast("long").alias("parent"),
                *[F.col(a).cast("string").alias(f"a{i}") for i, a in enumerate(level.atoms)],
            )
            for level in levels
        ]
        frames[-1] = frames[-1].repartition("parent")  # plain atoms are lighter than arrays of them
        frames = [f.select("key", "parent", _leaves([F.col(c) for c in f.columns[2:]]).alias("leaves")) for f in frames]
        put = lambda keep=None: unpacked(trees(frames, ["key"], ["parent"], True, keep).withColumnRenamed("key", "rec_id"), len(levels))
        return replace(put(), steps=put if len(levels) > 2 else None)
    empty = F.array().cast("array<string>")
    made = None  # (own key..., parent key, canon) of the level below, distinct by (parent, canon)
    made_levels = []
    for depth in range(len(levels) - 1, -1, -1):
        level = levels[depth]
        key = F.col(level.key) if level.key else F.lit(None)
        rows = level.rows.select(
            key.cast("long").alias("key"), (F.col(level.parent) if level.parent else F.lit(None)).cast("long").alias("parent"),
            _leaves([F.col(a) for a in level.atoms]).alias("leaves"),
        )
        if made is None:
            rows = rows.withColumn("canon", _canon(F.col("leaves"), empty)).withColumn("n_children", F.lit(0)).withColumn("size", F.lit(1))
        else:
            below = made.groupBy("parent").agg(
                F.array_sort(F.collect_set("canon")).alias("canons"), F.count(F.lit(1)).cast("int").alias("n_children"), (F.sum("size") + 1).cast("int").alias("size")
            )
            rows = rows.join(below, rows["key"] == below["parent"], "left").select(
                "key", rows["parent"], "leaves", _canon(F.col("leaves"), F.coalesce("canons", empty)).alias("canon"),
                F.coalesce("n_children", F.lit(0)).alias("n_children"), F.coalesce("size", F.lit(1)).alias("size"),
            )
        if depth:
            rows = rows.dropDuplicates(["parent", "canon"])
        made = rows
        made_levels.insert(0, rows)
    placed = made_levels[0].select(F.col("key").alias("rec_id"), "key", F.array("canon").alias("sort"), "leaves", "n_children", "size", "canon", F.lit(0).alias("depth"))
    out = placed
    for depth in range(1, len(levels)):
        up = placed.select("rec_id", F.col("key").alias("parent"), "sort")
        placed = made_levels[depth].join(up, "parent").select(
            "rec_id", "key", F.concat("sort", F.array("canon")).alias("sort"), "leaves", "n_children", "size", "canon", F.lit(depth).alias("depth")
        )
        out = out.unionAll(placed)
    return Shredded(_numbered(out, len(levels)))


def _numbered(rows: DataFrame, deep: int) -> DataFrame:
    """Preorder numbers, parents and paths from sort paths; ancestors are the last row of each smaller depth so far."""
    run = Window.partitionBy("rec_id").orderBy("sort")
    pre = rows.withColumn("pre", (F.row_number().over(run) - 1).cast("int"))
    upto = run.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    above = [F.last(F.when(F.col("depth") == d, F.col("pre")), ignorenulls=True).over(upto) for d in range(deep - 1)]
    path = F.slice(F.array(*above), F.lit(1), F.col("depth")) if above else F.array().cast("array<int>")
    pre = pre.withColumn("path", path)
    return pre.select(
        "rec_id", "pre", (F.col("pre") + F.col("size") - 1).cast("int").alias("last"),
        F.when(F.col("depth") > 0, F.element_at("path", F.greatest("depth", F.lit(1)))).otherwise(-1).cast("int").alias("parent_pre"),
        "depth", "path", F.size("leaves").alias("n_leaves"), F.col("n_children").cast("int").alias("n_children"), "leaves", "canon",
    )


def from_arrays(df: DataFrame, key: str, leaf_cols: list[str], child_cols: list[str]) -> Shredded:
    """Scalar columns become the root's atoms, each array column one child set."""
    root = df.select(F.col(key).cast("long").alias("k"), *leaf_cols)
    kids = [
        df.select(F.col(key).cast("long").alias("p"), F.array_sort(F.array_distinct(F.array_compact(F.col(c).cast("array<string>")))).alias("own"))
        for c in child_cols
    ]
    empty = F.array().cast("array<string>")
    child = kids[0]
    for k in kids[1:]:
        child = child.unionAll(k)
    child = child.filter("own is not null").withColumn("canon", _canon(F.col("own"), empty)).dropDuplicates(["p", "canon"])
    below = child.groupBy("p").agg(F.array_sort(F.collect_set("canon")).alias("canons"), F.count(F.lit(1)).cast("int").alias("n"))
    top = root.join(below, root["k"] == below["p"], "left").withColumn("leaves", _leaves([F.col(c) for c in leaf_cols]))
    top = top.withColumn("canon", _canon(F.col("leaves"), F.coalesce("canons", empty)))
    top = top.select(F.col("k").alias("rec_id"), "leaves", F.coalesce("n", F.lit(0)).alias("n_children"), (F.coalesce("n", F.lit(0)) + 1).alias("size"), "canon", F.lit(0).alias("depth"), F.array("canon").alias("sort"))
    up = top.select("rec_id", "sort")
    low = child.join(up, child["p"] == up["rec_id"]).select("rec_id", F.col("own").alias("leaves"), F.lit(0).alias("n_children"), F.lit(1).alias("size"), "canon", F.lit(1).alias("depth"), F.concat("sort", F.array("canon")).alias("sort"))
    return Shredded(_numbered(top.unionByName(low), 2))


def tree_rows(rec_id: int, value: NestedSet) -> list[tuple]:
    """Node rows of one value, in the shape of NODES."""
    import hashlib

    rows: list[list] = []

    known: dict[int, str] = {}

    def canon(s: NestedSet) -> str:
        if id(s) not in known:
            own = "\x1e".join(sorted(s.leaves)) + "\x1f" + "\x1e".join(sorted(canon(c) for c in s.children))
            known[id(s)] = hashlib.sha256(own.encode()).hexdigest()
        return known[id(s)]

    def visit(s: NestedSet, parent: int, path: list[int]) -> None:
        pre = len(rows)
        row = [rec_id, pre, pre, parent, len(path), path, len(s.leaves), len(s.children), sorted(s.leaves), canon(s)]
        rows.append(row)
        for c in sorted(s.children, key=canon):
            visit(c, pre, [*path, pre])
        row[2] = len(rows) - 1

    visit(value, -1, [])
    return [tuple(r) for r in rows]


def from_values(spark: SparkSession, values: dict[int, NestedSet]) -> Shredded:
    return Shredded(spark.createDataFrame([r for k, v in values.items() for r in tree_rows(k, v)], NODES))


def from_literals(spark: SparkSession, values: dict[int, str]) -> Shredded:
    return from_values(spark, {k: NestedSet.parse(v) for k, v in values.items()})


def json_value(x, mapping: str = "tagged", as_list: bool = False, multiset: bool = False) -> NestedSet:
    """A parsed JSON value as a nested set.

    ``values`` drops names; ``tagged`` makes ``name:value`` atoms and names object-valued fields by an
    atom inside the child; ``pairs`` makes a {name, value} child of each field.
    """
    text = lambda v: {True: "true", False: "false"}.get(v, str(v)) if isinstance(v, bool) else str(v)
    if isinstance(x, dict):
        members = []
        for k, v in x.items():
            if v is None:
                continue
            if isinstance(v, (dict, list)):
                child = json_value(v, mapping, as_list, multiset)
                if mapping == "tagged":
                    child = NestedSet(child.leaves | {k}, child.children)
                members.append(NestedSet.of([k, child]) if mapping == "pairs" else child)
            elif mapping == "pairs":
                members.append(NestedSet.of([k, text(v)]))
            else:
                members.append(f"{k}:{text(v)}" if mapping == "tagged" else text(v))
        return NestedSet.of(members)
    if isinstance(x, list):
        members, seen = [], {}
        for i, v in enumerate(x):
            if v is None:
                continue
            m = json_value(v, mapping, as_list, multiset) if isinstance(v, (dict, list)) else text(v)
            if as_list and isinstance(m, str):
                m = f"{i}:{m}"
            if multiset and isinstance(m, str):
                seen[m] = seen.get(m, 0) + 1
                m = m if seen[m] == 1 else f"{m}#{seen[m]}"
            members.append(m)
        return NestedSet.of(members)
    return NestedSet.of([] if x is None else [text(x)])


VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())


class _Dom(HTMLParser):
    def __init__(self, tokens: bool, attributes: bool):
        super().__init__(convert_charrefs=True)
        self.tokens, self.attributes, self.stack = tokens, attributes, [("", [])]

    def handle_starttag(self, tag, attrs):
        members = [f"tag:{tag}"] + [f"{k}={v or ''}" for k, v in attrs if self.attributes]
        if tag in VOID:
            self.stack[-1][1].append(NestedSet.of(members))
        else:
            self.stack.append((tag, members))

    def handle_startendtag(self, tag, attrs):
        self.stack[-1][1].append(NestedSet.of([f"tag:{tag}"] + [f"{k}={v or ''}" for k, v in attrs if self.attributes]))

    def handle_endtag(self, tag):
        if any(t == tag for t, _ in self.stack[1:]):
            while True:
                t, members = self.stack.pop()
                self.stack[-1][1].append(NestedSet.of(members))
                if t == tag:
                    break

    def handle_data(self, data):
        if self.tokens:
            self.stack[-1][1].extend(w.lower() for w in data.split())

    def done(self) -> NestedSet:
        while len(self.stack) > 1:
            _, members = self.stack.pop()
            self.stack[-1][1].append(NestedSet.of(members))
        top = self.stack[0][1]
        sets = [m for m in top if isinstance(m, NestedSet)]
        return sets[0] if len(sets) == 1 and len(top) == 1 else NestedSet.of(top)


def html_value(html: str, tokens: bool = True, attributes: bool = True) -> NestedSet:
    """The element tree of a page; unclosed elements end with the one around them."""
    dom = _Dom(tokens, attributes)
    dom.feed(html or "")
    dom.close()
    return dom.done()


def _parsed(df: DataFrame, key: str, col: str, value) -> Shredded:
    def shred(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = [f.split()[0] for f in NODES.split(", ")]
        for pdf in batches:
            rows = [r for k, t in zip(pdf["k"], pdf["t"]) for r in tree_rows(int(k), value(t))]
            yield pd.DataFrame(rows, columns=names)

    return Shredded(df.select(F.col(key).cast("long").alias("k"), F.col(col).alias("t")).filter("k is not null").mapInPandas(shred, NODES))


def from_json(df: DataFrame, key: str, col: str, mapping: str = "tagged", as_list: bool = False, multiset: bool = False) -> Shredded:
    """JSON text of any shape; broken text and null become the empty set."""

    def value(text):
        try:
            return json_value(json.loads(text), mapping, as_list, multiset)
        except (TypeError, ValueError):
            return NestedSet()

    return _parsed(df, key, col, value)


def from_html(df: DataFrame, key: str, col: str, tokens: bool = True, attributes: bool = True) -> Shredded:
    return _parsed(df, key, col, lambda t: html_value(t, tokens, attributes))
