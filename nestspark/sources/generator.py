"""A Python data source of synthetic nested sets: the md5 generator of ``synth``, record by record, split by ranges of records.

    spark.dataSource.register(SyntheticSets)
    spark.read.format("synthetic_sets").option("records", 1000).option("kind", "deep").load()
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from nestspark.functions.model import NestedSet
from nestspark.sources.shred import NODES, tree_rows
from nestspark.sources.synth import KINDS

DEFAULTS = {"records": "100", "kind": "wide", "dist": "uniform", "theta": "0.7", "domain": "10000000", "depth": "4", "seed": "42", "partitions": "4"}


def value(rec: int, o: dict[str, str], at: str = "", depth: int = 0) -> NestedSet:
    """The set at one place of a record; draws are hashes of (seed, record, place, purpose)."""

    def draw(*purpose) -> float:
        text = "/".join(map(str, (o["seed"], rec, at, *purpose)))
        return int(hashlib.md5(text.encode()).hexdigest()[:8], 16) / (1 << 32)

    most, children, stop = KINDS[o["kind"]]
    domain, power = int(o["domain"]), 1.0 if o["dist"] == "uniform" else 1 / (1 - float(o["theta"]))
    atoms = [str(math.floor(domain * draw("a", i) ** power)) for i in range(1, 2 + math.floor(draw("n") * most))]
    kids = 1 + math.floor(draw("c") * children) if depth < int(o["depth"]) and draw("s") >= stop else 0
    return NestedSet.of([*atoms, *(value(rec, o, f"{at}.{i}", depth + 1) for i in range(1, kids + 1))])


class Records(InputPartition):
    def __init__(self, first: int, last: int):
        super().__init__(first)
        self.first, self.last = first, last


class Reader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.options = options

    def partitions(self) -> list[Records]:
        n, parts = int(self.options["records"]), int(self.options["partitions"])
        return [Records(n * i // parts, n * (i + 1) // parts) for i in range(parts)]

    def read(self, partition: Records) -> Iterator[tuple]:
        for rec in range(partition.first, partition.last):
            yield from tree_rows(rec, value(rec, self.options))


class SyntheticSets(DataSource):
    @classmethod
    def name(cls) -> str:
        return "synthetic_sets"

    def schema(self) -> str:
        return NODES

    def reader(self, schema) -> Reader:
        return Reader(DEFAULTS | {k.lower(): v for k, v in self.options.items()})
