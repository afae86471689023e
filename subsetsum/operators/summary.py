"""A summary with what describes it."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subsetsum.operators import algebra


@dataclass(frozen=True)
class WeightSummary:
    """Rows of one or more summaries of at most ``k`` keys each (nodes and runs), as the plans return them, with their seed."""

    rows: DataFrame
    keys: tuple[str, ...]
    k: int
    seed: object = 0

    def meta(self) -> DataFrame:
        """node, run, k, size, total, tau and seed of each summary."""
        facts = self.rows.groupBy("node", "run").agg(F.count("*").alias("size"), F.sum("adjusted").alias("total"), F.max("tau").alias("tau"))
        return facts.select("node", "run", F.lit(self.k).alias("k"), "size", "total", "tau", F.lit(str(self.seed)).alias("seed"))

    def validate(self) -> DataFrame:
        """Rows that break the contract, with the reason: a key twice in a summary, a weight that is not positive or below the threshold, or too many keys."""
        own = self.rows.groupBy("node", "run", *self.keys).agg(F.count("*").alias("times"), F.min("adjusted").alias("low"), F.max("tau").alias("tau"))
        size = own.groupBy("node", "run").agg(F.count("*").alias("size"))
        reason = F.when(F.col("times") > 1, "key repeated").when(~(F.col("low") > 0), "weight not positive").when(F.col("low") < F.col("tau") * (1 - 1e-9), "weight below the threshold").when(F.col("size") > self.k, "too many keys")
        return own.join(size, ["node", "run"]).withColumn("reason", reason).where("reason is not null").select("node", "run", *self.keys, "reason")

    def estimate(self, predicate: Column | str = "true") -> DataFrame:
        return algebra.estimate(self.rows, predicate)

    def estimate_by(self, by: Sequence[str]) -> DataFrame:
        return algebra.estimate_by(self.rows, by)

    def merge(self, *others: WeightSummary) -> DataFrame:
        """Key-wise sum with others, run by run."""
        return algebra.merge([self.rows, *(o.rows for o in others)], ["run", *self.keys])
