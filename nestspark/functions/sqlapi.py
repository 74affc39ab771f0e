"""The SQL surface: views of a collection and a containment test as a function."""

from __future__ import annotations

import json

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from nestspark.functions.model import NestedSet, contains
from nestspark.operators.index import SetIndex
from nestspark.sources.shred import html_value, json_value, tree_rows


def register(spark: SparkSession, index: SetIndex | None = None) -> None:
    """Makes ``nested_contains(q, s)`` and the table functions ``shred_literal``, ``shred_json`` and ``shred_html`` of a text known to SQL, and, with an index, the views ``set_nodes`` and ``set_postings``."""

    @F.pandas_udf("boolean")
    def nested_contains(q: pd.Series, s: pd.Series) -> pd.Series:
        asked = {a: NestedSet.parse(a) for a in set(q) if a is not None}  # mostly one literal
        return pd.Series([contains(asked[a], NestedSet.parse(b)) if a is not None and b is not None else None for a, b in zip(q, s)])

    class ShredLiteral:
        def eval(self, text: str):
            for row in tree_rows(0, NestedSet.parse(text)) if text is not None else []:
                yield row[1], row[3], row[4], row[8]

    class ShredJson:
        def eval(self, text: str):
            try:
                value = json_value(json.loads(text))
            except (TypeError, ValueError):
                return
            for row in tree_rows(0, value):
                yield row[1], row[3], row[4], row[8]

    class ShredHtml:
        def eval(self, text: str):
            for row in tree_rows(0, html_value(text)) if text is not None else []:
                yield row[1], row[3], row[4], row[8]

    spark.udf.register("nested_contains", nested_contains)
    for name, shred in (("shred_literal", ShredLiteral), ("shred_json", ShredJson), ("shred_html", ShredHtml)):
        spark.udtf.register(name, F.udtf(shred, returnType="pre: int, parent_pre: int, depth: int, leaves: array<string>"))
    if index is not None:
        index.nodes.createOrReplaceTempView("set_nodes")
        index.postings.createOrReplaceTempView("set_postings")
