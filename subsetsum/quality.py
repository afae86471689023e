"""Accuracy and cost measures over repeated runs."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def sum_square_error(runs: DataFrame, truth: DataFrame, keys: Sequence[str], n_runs: int, weight: str = "weight") -> DataFrame:
    """One row: mean over runs of the squared errors summed over all keys, and the same over the squared total.

    A key a run did not keep adds its squared weight, so only kept rows meet the truth: sum w^2 + mean of sum over kept (a^2 - 2 a w)."""
    facts = truth.agg(F.sum(F.col(weight).cast("double") * F.col(weight)).alias("squares"), F.sum(weight).cast("double").alias("total"))
    kept = runs.select("run", *keys, "adjusted").join(truth.select(*keys, F.col(weight).cast("double").alias("w")), list(keys))
    gain = kept.agg(F.coalesce(F.sum(F.col("adjusted") * F.col("adjusted") - 2 * F.col("adjusted") * F.col("w")), F.lit(0.0)).alias("gain"))
    return facts.crossJoin(gain).select((F.col("squares") + F.col("gain") / n_runs).alias("sum_var"), ((F.col("squares") + F.col("gain") / n_runs) / (F.col("total") * F.col("total"))).alias("normalized"))


def subset_error(runs: DataFrame, truth: DataFrame, keys: Sequence[str], predicate: Column, n_runs: int, weight: str = "weight") -> DataFrame:
    """Of a subpopulation: true weight, mean estimate, and the mean squared error over the squared true weight."""
    members = truth.where(predicate).select(*keys, F.col(weight).cast("double").alias("w"))
    true = members.agg(F.coalesce(F.sum("w"), F.lit(0.0)).alias("truth"))
    by_run = runs.select("run", *keys, "adjusted").join(members.select(*keys), list(keys)).groupBy("run").agg(F.sum("adjusted").alias("estimate"))
    spark = runs.sparkSession
    every = spark.range(n_runs).select(F.col("id").cast("int").alias("run")).join(by_run, "run", "left").select(F.coalesce("estimate", F.lit(0.0)).alias("estimate"))
    rows = every.crossJoin(F.broadcast(true))
    error = (F.col("estimate") - F.col("truth")) * (F.col("estimate") - F.col("truth"))
    return rows.groupBy("truth").agg(F.avg("estimate").alias("mean_estimate"), (F.avg(error) / F.first(F.col("truth") * F.col("truth"))).alias("norm_sq_error"))


def subset_variance(runs: DataFrame, truth: DataFrame, keys: Sequence[str], predicate: Column, n_runs: int, weight: str = "weight") -> DataFrame:
    """Empirical variance of the estimate of a subset, around its true weight, and the sum of its keys' variances: with no positive covariance the first is not above the second."""
    members = truth.where(predicate).select(*keys, F.col(weight).cast("double").alias("w"))
    kept = runs.select("run", *keys, "adjusted").join(members, list(keys))
    facts = members.agg(F.coalesce(F.sum("w"), F.lit(0.0)).alias("total"), F.coalesce(F.sum(F.col("w") * F.col("w")), F.lit(0.0)).alias("squares"))
    by_run = kept.groupBy("run").agg(F.sum("adjusted").alias("t"), F.sum(F.col("adjusted") * F.col("adjusted") - 2 * F.col("adjusted") * F.col("w")).alias("gain"))
    sums = by_run.agg(F.count("*").alias("n"), F.coalesce(F.sum("t"), F.lit(0.0)).alias("t1"), F.coalesce(F.sum(F.col("t") * F.col("t")), F.lit(0.0)).alias("t2"), F.coalesce(F.sum("gain"), F.lit(0.0)).alias("gain"))
    # Runs that kept no member estimate 0.
    rows = facts.crossJoin(sums)
    variance = F.col("t2") / n_runs - 2 * F.col("total") * F.col("t1") / n_runs + F.col("total") * F.col("total")
    return rows.select(variance.alias("variance"), (F.col("squares") + F.col("gain") / n_runs).alias("sum_of_variances"))


def total_variance(runs: DataFrame) -> DataFrame:
    """Variance of the estimated grand total: 0 for schemes that keep totals."""
    return runs.groupBy("run").agg(F.sum("adjusted").alias("t")).agg(F.var_pop("t").alias("var_sum"), F.avg("t").alias("mean_total"))


def average_size(runs: DataFrame) -> DataFrame:
    return runs.groupBy("run").agg(F.count("*").alias("n")).agg(F.avg("n").alias("average_size"), F.min("n").alias("least"), F.max("n").alias("most"))


def covariances(runs: DataFrame, truth: DataFrame, keys: Sequence[str], n_runs: int, weight: str = "weight") -> DataFrame:
    """Empirical covariance of each pair of keys kept together in some run; meant for few keys."""
    key = F.to_json(F.struct(*keys))
    rows = runs.select("run", key.alias("k"), "adjusted")
    a, b = rows.select("run", F.col("k").alias("key_i"), F.col("adjusted").alias("x")), rows.select("run", F.col("k").alias("key_j"), F.col("adjusted").alias("y"))
    both = a.join(b, "run").where("key_i < key_j").groupBy("key_i", "key_j").agg((F.sum(F.col("x") * F.col("y")) / n_runs).alias("second"))
    w = truth.select(key.alias("k"), F.col(weight).cast("double").alias("w"))
    with_i = both.join(w.select(F.col("k").alias("key_i"), F.col("w").alias("w_i")), "key_i")
    return with_i.join(w.select(F.col("k").alias("key_j"), F.col("w").alias("w_j")), "key_j").select("key_i", "key_j", (F.col("second") - F.col("w_i") * F.col("w_j")).alias("cov"))


def cumulative_share(weighted: DataFrame, keys: Sequence[str], top: int, weight: str = "weight") -> DataFrame:
    """Share of the total in the i largest keys, and the mean weight of a key, for i up to ``top``."""
    from pyspark.sql import Window

    facts = weighted.agg(F.sum(weight).alias("total"), F.count("*").alias("n"))
    head = weighted.orderBy(F.desc(weight), *keys).limit(top)  # the window below sees these rows only
    order = Window.orderBy(F.desc(weight), *keys)
    rows = head.withColumn("i", F.row_number().over(order)).withColumn("cum", F.sum(weight).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    return rows.crossJoin(F.broadcast(facts)).select("i", F.col(weight), (F.col("cum") / F.col("total")).alias("share"), (F.col("total") / F.col("n")).alias("mean_weight"))


def aggregation_profile(points: DataFrame, keys: Sequence[str], server: str | None = None) -> DataFrame:
    """Points per key and servers per key."""
    cols = [F.count("*").alias("points")]
    if server:
        cols.append(F.countDistinct(server).alias("servers"))
    own = points.groupBy(*keys).agg(*cols)
    out = [F.count("*").alias("keys"), F.sum("points").alias("points"), F.avg("points").alias("points_per_key")]
    return own.agg(*out, *([F.avg("servers").alias("servers_per_key")] if server else []))


def edge_report(summaries: DataFrame, row_bytes: int = 48) -> DataFrame:
    """Rows (and about how many bytes) each node sends on."""
    return summaries.groupBy("node", "run").agg(F.count("*").alias("rows")).withColumn("bytes", F.col("rows") * row_bytes)
