"""Merging summaries, estimates from them, routing and property checks."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def merge(summaries: Sequence[DataFrame], keys: Sequence[str], weights: Sequence[str] = ("adjusted",)) -> DataFrame:
    """Key-wise sum; any order and grouping gives the same, and unbiasedness and totals are kept."""
    rows = reduce(DataFrame.unionByName, [s.select(*keys, *weights) for s in summaries])
    return rows.groupBy(*keys).agg(*[F.sum(w).alias(w) for w in weights])


def merge_nodes(summaries: DataFrame, keys: Sequence[str], weights: Sequence[str] = ("adjusted",)) -> DataFrame:
    """The same for summaries that lie in one frame, whatever node they come from: one shuffle of rows added up in place."""
    return summaries.groupBy(*keys).agg(*[F.sum(w).alias(w) for w in weights])


def merge_outer(left: DataFrame, right: DataFrame, keys: Sequence[str], weight: str = "adjusted") -> DataFrame:
    """The same for two sets unique on their keys, without an aggregation: a missing key counts 0."""
    r = right.withColumnRenamed(weight, "_right")
    return left.join(r, list(keys), "full_outer").select(*keys, (F.coalesce(weight, F.lit(0)) + F.coalesce("_right", F.lit(0))).alias(weight))


def estimate(summary: DataFrame, predicate: Column | str = "true", weight: str = "adjusted") -> DataFrame:
    """One row: the estimated weight of the keys that satisfy any predicate, chosen after the fact."""
    return summary.where(predicate).agg(F.coalesce(F.sum(weight), F.lit(0.0)).alias("estimate"), F.count("*").alias("keys_used"))


def estimate_by(summary: DataFrame, by: Sequence[str], weight: str = "adjusted") -> DataFrame:
    return summary.groupBy(*by).agg(F.sum(weight).alias("estimate"), F.count("*").alias("keys_used"))


def route(summary: DataFrame, recipient: Column) -> DataFrame:
    """Each key to one recipient; the recipients' parts together are the summary."""
    return summary.withColumn("recipient", recipient)


def send(summary: DataFrame, recipient: Column, path: str, mode: str = "overwrite") -> dict[str, str]:
    """Each recipient's part of a summary to a folder of its own under ``path``, in one write; returns the folders by recipient."""
    routed = route(summary, recipient.cast("string"))
    routed.write.mode(mode).partitionBy("recipient").parquet(path)
    names = [r[0] for r in routed.select("recipient").distinct().collect()]  # one name for each recipient
    return {n: f"{path.rstrip('/')}/recipient={n if n is not None else '__HIVE_DEFAULT_PARTITION__'}" for n in names}


def beside_truth(summary: DataFrame, truth: DataFrame, by: Sequence[str], keys: Sequence[str], weight: str = "weight") -> DataFrame:
    """For each group ``by`` of ``truth(by, keys, weight)``: true weight, number of keys, estimate, and a bound on the estimate's standard deviation.

    The variance of a sample without positive covariances is at most the sum of w (tau - w) over the keys below the largest threshold of the summary."""
    w = F.col(weight).cast("double")
    tau = summary.agg(F.coalesce(F.max("tau"), F.lit(0.0)).alias("_tau"))
    kept = summary.select(*keys, "adjusted")
    rows = truth.join(kept, list(keys), "left").crossJoin(F.broadcast(tau))
    spread = F.sum(F.when(w < F.col("_tau"), w * (F.col("_tau") - w)).otherwise(0.0))
    return rows.groupBy(*by).agg(F.sum(weight).alias("truth"), F.count("*").alias("keys"), F.coalesce(F.sum("adjusted"), F.lit(0.0)).alias("estimate"), F.sqrt(spread).alias("deviation"))


def summary_size(summary: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    return summary.groupBy(*by).agg(F.count("*").alias("size"))


def check_summary(summary: DataFrame, keys: Sequence[str], k: int, truth: DataFrame | None = None, weight: str = "adjusted", true_weight: str = "weight") -> DataFrame:
    """One row of flags: keys unique, weights positive, size within k, fixed size and total preserved against the truth."""
    own = summary.agg(F.count("*").alias("size"), F.coalesce(F.sum(weight), F.lit(0.0)).alias("total"), F.coalesce(F.min(weight), F.lit(1.0)).alias("low"))
    unique = summary.groupBy(*keys).count().where("count > 1").agg(F.count("*").alias("repeated"))
    out = own.crossJoin(unique)
    cols = [(F.col("repeated") == 0).alias("unique_keys"), (F.col("low") > 0).alias("positive"), (F.col("size") <= k).alias("within_k")]
    if truth is not None:
        facts = truth.where(F.col(true_weight) > 0).agg(F.count("*").alias("n"), F.coalesce(F.sum(true_weight), F.lit(0)).cast("double").alias("w"))
        out = out.crossJoin(facts)
        cols += [(F.col("size") == F.least("n", F.lit(k))).alias("fixed_size"), (F.abs(F.col("total") - F.col("w")) <= F.col("w") * 1e-9).alias("total_preserved")]
    return out.select("size", *cols)
