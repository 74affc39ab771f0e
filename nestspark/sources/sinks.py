"""Sinks for nested sets: JSON lines, and tables bucketed by record."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestspark.functions.model import NestedSet
from nestspark.operators.index import SetIndex
from nestspark.operators.naive import value_of
from nestspark.sources.shred import NODES, Shredded, tree_rows


def _plain(value: NestedSet) -> list:
    return [*sorted(value.leaves), *map(_plain, value.ordered())]


def _value(members: list) -> NestedSet:
    return NestedSet.of([_value(m) if isinstance(m, list) else m for m in members])


def to_json_lines(sets: Shredded) -> DataFrame:
    """(key, value): each record as JSON, a set as an array of its atoms and its child arrays, in canonical order."""

    def written(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            yield pd.DataFrame({"key": b["rec_id"], "value": [json.dumps(_plain(value_of(t)), ensure_ascii=False) for t in b["tree"]]})

    return sets.packed().mapInPandas(written, "key long, value string")


def from_json_lines(lines: DataFrame) -> Shredded:
    def read(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names = [f.split()[0] for f in NODES.split(", ")]
        for b in batches:
            yield pd.DataFrame([r for k, v in zip(b["key"], b["value"]) for r in tree_rows(int(k), _value(json.loads(v)))], columns=names)

    return Shredded(lines.mapInPandas(read, NODES))


def save_by_record(index: SetIndex, name: str, buckets: int) -> SetIndex:
    """Tables ``name``_nodes and ``name``_postings, bucketed by record, so that joins inside a record need no exchange."""
    spark = index.nodes.sparkSession
    for kind, df in (("nodes", index.nodes), ("postings", index.postings)):
        df.repartition(buckets, F.col("rec_id")).write.mode("overwrite").bucketBy(buckets, "rec_id").sortBy("rec_id", "pre").saveAsTable(f"{name}_{kind}")
    return SetIndex(spark.table(f"{name}_nodes"), spark.table(f"{name}_postings"), index.buckets)
