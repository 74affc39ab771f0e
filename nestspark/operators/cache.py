"""Hot lists: the most used inverted lists, kept in executor storage."""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestspark.operators.index import SetIndex
from nestspark.operators.query import QueryBatch


class HotLists:
    """The ``k`` most frequent lists of the data, or those a workload asks for most, within a budget of bytes."""

    def __init__(self, index: SetIndex, k: int = 250, by: str = "data", batch: QueryBatch | None = None, budget_bytes: int | None = None, posting_bytes: int = 64):
        self.index = index
        if by == "workload":
            if batch is None:
                raise ValueError("a workload is needed")
            ranked = batch.atoms.groupBy("atom").agg(F.count(F.lit(1)).alias("n"))
        else:
            ranked = index.postings.groupBy("atom").agg(F.count(F.lit(1)).alias("n"))
        top = ranked.orderBy(F.desc("n"), "atom").limit(k)
        if budget_bytes is not None:
            from pyspark.sql import Window

            sizes = top if by == "data" else top.select("atom").join(index.postings.groupBy("atom").agg(F.count(F.lit(1)).alias("n")), "atom")
            run = Window.orderBy(F.desc("n"), "atom").rowsBetween(Window.unboundedPreceding, Window.currentRow)
            top = sizes.withColumn("until", F.sum("n").over(run) * posting_bytes).filter(F.col("until") <= budget_bytes)
        self.hot = top.select("atom").persist(StorageLevel.MEMORY_AND_DISK)  # k rows
        self.kept = index.postings.join(F.broadcast(self.hot), "atom", "left_semi").persist(StorageLevel.MEMORY_AND_DISK)

    def lists(self, batch: QueryBatch) -> DataFrame:
        """Postings for a batch: hot ones from storage, the others from the index."""
        asked = batch.atoms.select("atom").distinct()
        hot = self.kept.join(batch.hint(asked), "atom", "left_semi")
        cold = asked.join(F.broadcast(self.hot), "atom", "left_anti")
        return hot.unionByName(self.index.postings.join(batch.hint(cold), "atom", "left_semi"))

    def hits(self, batch: QueryBatch) -> DataFrame:
        """(lists, hits): list accesses of a batch, one for each atom of each query set, and those served from storage."""
        held = batch.atoms.join(F.broadcast(self.hot.withColumn("held", F.lit(1))), "atom", "left")
        return held.agg(F.count(F.lit(1)).alias("lists"), F.coalesce(F.sum("held"), F.lit(0)).alias("hits"))

    def close(self) -> None:
        self.kept.unpersist()
        self.hot.unpersist()
