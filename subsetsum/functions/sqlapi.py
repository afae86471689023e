"""Summaries for SQL users: a table function over (key, weight) rows."""

from __future__ import annotations

from pyspark import TaskContext
from pyspark.sql import Row, SparkSession
from pyspark.sql.functions import udtf

from subsetsum.kernels.reservoir import StreamReservoir, seeded


@udtf(returnType="key string, adjusted double, is_large boolean, tau double")
class WeightSummary:
    """``weight_summary(TABLE(…) PARTITION BY … ORDER BY (…), k, seed)``: the columns ``key`` and ``weight`` of each partition, in its order, as a summary of k keys."""

    def __init__(self) -> None:
        self.held: StreamReservoir | None = None

    def eval(self, row: Row, k: int, seed: int):
        if self.held is None:
            # Partitions that begin with the same row lie in different tasks or differ in the columns they are parted by.
            task = TaskContext.get()
            self.held = StreamReservoir(k, seeded("sql", seed, task.partitionId() if task else 0, *row.asDict().items()))
        if row["key"] is not None and row["weight"] is not None and row["weight"] > 0:
            self.held.add(str(row["key"]), float(row["weight"]))

    def terminate(self):
        if self.held is not None:
            for key, adjusted, large in self.held.items():
                yield key, adjusted, large, self.held.tau


def register(spark: SparkSession) -> None:
    spark.udtf.register("weight_summary", WeightSummary)
