"""Batches of nested-set queries, from literals or from a shredded table."""

from __future__ import annotations

from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestspark.functions.model import NestedSet
from nestspark.sources.shred import Shredded, tree_rows

#: Queries given as values are kept on the driver and broadcast; a batch of more sets than this must come as a table.
MOST_VALUES = 100_000

_INTS = pa.int32()
NODES = pa.schema([("qid", pa.int64()), *[(c, _INTS) for c in ("qn", "parent_qn", "child_no", "depth", "q_leaves", "q_children")], ("q_path", pa.list_(_INTS))])
ATOMS = pa.schema([("qid", pa.int64()), ("qn", _INTS), ("atom", pa.string())])
CANONS = pa.schema([("qid", pa.int64()), ("canon", pa.string())])


@dataclass(frozen=True)
class QueryBatch:
    """``nodes``: (qid, qn, parent_qn, child_no, depth, q_leaves, q_children, q_path); ``atoms``: (qid, qn, atom)."""

    nodes: DataFrame
    atoms: DataFrame
    depth: int
    most_children: int
    small: bool
    values: dict[int, NestedSet] | None = None
    canons: DataFrame | None = None
    #: Whether some query set has no atom of its own.
    bare: bool = True
    #: Of tables: (qid, qn, parent_qn, depth, q_children, q_set), with each set's own atoms in its row.
    sets: DataFrame | None = None

    @staticmethod
    def of(spark: SparkSession, queries: dict[int, str | NestedSet]) -> QueryBatch:
        values = {k: NestedSet.parse(v) if isinstance(v, str) else v for k, v in queries.items()}
        if sum(v.size() for v in values.values()) > MOST_VALUES:
            raise ValueError(f"more than {MOST_VALUES} sets: give the queries as a table")
        nodes, atoms, canons, siblings = [], [], [], {}
        for qid, value in values.items():
            for _, qn, _, parent, depth, path, n_leaves, n_children, leaves, canon in tree_rows(qid, value):
                child_no = siblings[qid, parent] = siblings.get((qid, parent), -1) + 1
                nodes.append((qid, qn, parent, child_no, depth, n_leaves, n_children, path))
                atoms += [(qid, qn, atom) for atom in leaves]
                if not depth:
                    canons.append((qid, canon))
        deep = max((v.height for v in values.values()), default=0)
        most = max((len(s.children) for v in values.values() for s in v.walk()), default=0)
        bare = any(not s.leaves for v in values.values() for s in v.walk())
        return QueryBatch(_local(spark, nodes, NODES), _local(spark, atoms, ATOMS), deep, most, True, values, _local(spark, canons, CANONS), bare)

    @staticmethod
    def from_table(shredded: Shredded) -> QueryBatch:
        n = shredded.nodes
        child_no = F.row_number().over(_siblings()) - 1
        nodes = n.select(
            F.col("rec_id").cast("long").alias("qid"), F.col("pre").alias("qn"), F.col("parent_pre").alias("parent_qn"), child_no.cast("int").alias("child_no"), "depth",
            F.col("n_leaves").alias("q_leaves"), F.col("n_children").alias("q_children"), F.col("path").alias("q_path"),
        )
        atoms = n.select(F.col("rec_id").cast("long").alias("qid"), F.col("pre").alias("qn"), F.explode("leaves").alias("atom"))
        deep, most, least = n.agg(F.max("depth"), F.max("n_children"), F.min("n_leaves")).first()
        bare = least == 0
        canons = n.filter("depth = 0").select(F.col("rec_id").cast("long").alias("qid"), "canon")
        sets = n.select(
            F.col("rec_id").cast("long").alias("qid"), F.col("pre").alias("qn"), F.col("parent_pre").alias("parent_qn"), "depth",
            F.col("n_children").alias("q_children"), F.col("leaves").alias("q_set"),
        )
        return QueryBatch(nodes, atoms, deep or 0, most or 0, False, None, canons, bare, sets)

    @staticmethod
    def from_records(shredded: Shredded, keys: DataFrame) -> QueryBatch:
        """Records of a collection as queries; ``keys`` has a column rec_id."""
        return QueryBatch.from_table(Shredded(shredded.nodes.join(keys, "rec_id", "left_semi")))

    def hint(self, df: DataFrame) -> DataFrame:
        """Broadcast only what is known to be small; else Spark chooses."""
        return F.broadcast(df) if self.small else df


def _local(spark: SparkSession, rows: list[tuple], schema: pa.Schema) -> DataFrame:
    """Rows as values in the plan: no Python task, shuffle or window is run for each place that reads them."""
    columns = zip(*rows) if rows else [()] * len(schema)
    return spark.createDataFrame(pa.table([pa.array(list(c), t) for c, t in zip(columns, schema.types)], schema=schema))


def _siblings():
    from pyspark.sql import Window

    return Window.partitionBy("rec_id", "parent_pre").orderBy("pre")
