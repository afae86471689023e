"""Thresholds, exact variances and samples of aggregated weighted sets."""

from __future__ import annotations

import math
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subsetsum.functions.hashing import uniform
from subsetsum.kernels.batch import settle
from subsetsum.kernels.reservoir import seeded
from subsetsum.plans.scratch import materialize


def top_and_total(weighted: DataFrame, most: int, weight: str = "weight") -> tuple[list[float], float, int, float]:
    """The ``most`` largest weights, the total, the number of positive ones and the sum of squares, in one job; the driver gets that many numbers."""
    w = F.col("w")
    positive = weighted.where(F.col(weight) > 0).select(F.col(weight).cast("double").alias("w"))
    none = F.lit(None).cast("long")
    top = positive.orderBy(F.desc("w")).limit(most).select("w", none.alias("n"), F.lit(0.0).alias("squares"))
    facts = positive.agg(F.coalesce(F.sum(w), F.lit(0.0)).alias("w"), F.count("*").alias("n"), F.coalesce(F.sum(w * w), F.lit(0.0)).alias("squares"))
    rows = top.unionByName(facts).collect()
    total = next(r for r in rows if r["n"] is not None)
    return sorted((r["w"] for r in rows if r["n"] is None), reverse=True), total["w"], total["n"], total["squares"]


def threshold_from(top: Sequence[float], total: float, n: int, k: int) -> float:
    """Only the k largest weights can reach the threshold, so they and the total determine it."""
    if n <= k:
        return 0.0
    sure = 0.0
    for h in range(k):
        tau = (total - sure) / (k - h)
        if top[h] <= tau:
            return tau
        sure += top[h]
    raise ValueError("needs the k largest weights")


def exact_threshold(weighted: DataFrame, k: int, weight: str = "weight") -> float:
    """The tau with sum(min(1, w / tau)) = k, 0 for k keys or fewer: one scan and a top-k, no global sort."""
    top, total, n, _ = top_and_total(weighted, k, weight)
    return threshold_from(top, total, n, k)


def inclusion_probabilities(weighted: DataFrame, k: int, weight: str = "weight") -> DataFrame:
    tau = exact_threshold(weighted, k, weight)
    p = F.least(F.lit(1.0), F.col(weight) / F.lit(tau)) if tau else F.lit(1.0)
    return weighted.where(F.col(weight) > 0).withColumn("tau", F.lit(tau)).withColumn("p", p)


def optimal_sum_var(weighted: DataFrame, ks: Sequence[int], weight: str = "weight") -> DataFrame:
    """For each k: tau, the least possible sum of per-key variances of k kept keys, and the same over the squared total.

    One scan: a key at tau or above is among the k largest, so the sums over the others follow from those of all and the largest."""
    top, total, n, squares = top_and_total(weighted, max(ks), weight)
    rows = []
    for k in ks:
        tau = threshold_from(top, total, n, k)
        sure = [w for w in top if w >= tau] if tau else []
        # w (tau - w) summed over the weights below tau
        value = max(0.0, tau * (total - math.fsum(sure)) - (squares - math.fsum(w * w for w in sure))) if tau else 0.0
        rows.append((k, tau, value, value / total**2 if total else 0.0))
    return weighted.sparkSession.createDataFrame(rows, "k int, tau double, sum_var double, normalized double")


def average_subset_variance(sum_var: Column, n: Column, m: int, var_sum: Column | float = 0.0) -> Column:
    """Mean variance over all subsets of m of the n keys, from the sum of variances and the variance of the total."""
    v = F.lit(var_sum) if isinstance(var_sum, float) else var_sum
    return F.lit(m) / n * ((n - m) / (n - 1) * sum_var + F.lit(m - 1) / (n - 1) * v)


def drop_one(weighted: DataFrame, key: str, r: Column, weight: str = "weight") -> DataFrame:
    """Of the k + 1 keys of a small set, the k that stay for the uniform number ``r``, lifted to the threshold.

    In the order of ``key``; one task, as the step is meant for sets of reservoir size."""
    from pyspark.sql import Window

    k = weighted.count() - 1
    tau = exact_threshold(weighted, k, weight)
    gone = F.greatest(F.lit(0.0), 1 - F.col(weight) / F.lit(tau))
    order = Window.orderBy(key).rowsBetween(Window.unboundedPreceding, 0)
    steps = weighted.withColumn("mass", F.sum(gone).over(order)).withColumn("own", gone).withColumn("r", r)
    victim = steps.where("own > 0 and mass > r").agg(F.min(key).alias("victim"))
    last = steps.where("own > 0").agg(F.max(key).alias("last"))
    chosen = victim.crossJoin(last).select(F.coalesce("victim", "last").alias("victim"))
    return weighted.join(F.broadcast(chosen), F.col(key) == F.col("victim"), "left_anti").withColumn("adjusted", F.greatest(F.col(weight).cast("double"), F.lit(tau)))


def pivotal_sample(weighted: DataFrame, keys: Sequence[str], k: int, seed: int = 0, weight: str = "weight") -> DataFrame:
    """Optimal sample of a set unique on its keys: every partition settles its open probabilities in pairs, without sort or shuffle.

    At most one probability per partition stays open; those rows are settled in one last task. ``k`` keys are kept, or all if there are fewer."""
    tau = exact_threshold(weighted, k, weight)
    rows = weighted.where(F.col(weight) > 0).select(*keys, F.col(weight).cast("double").alias("adjusted"))
    if not tau:
        return rows.withColumn("is_large", F.lit(True))
    # The draw of a partition depends on its rows alone, so retries agree.
    small = rows.where(F.col("adjusted") < tau).withColumn("chance", F.col("adjusted") / tau)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rng, carried = None, None
        for batch in batches:
            table = pa.Table.from_batches([batch] if carried is None else [carried, batch])
            if not table.num_rows:
                continue
            rng = rng or np.random.default_rng(seeded("pivot", seed, *map(str, table.slice(0, 1).to_pylist())).getrandbits(64))
            chance = table.column("chance").to_numpy()
            keep, last, left = settle(chance, rng)
            at = table.schema.get_field_index("chance")
            if keep.any():
                got = table.filter(pa.array(keep))
                yield from got.set_column(at, "chance", pa.array(np.ones(got.num_rows))).combine_chunks().to_batches()
            carried = None
            if last >= 0:
                carried = table.slice(last, 1).set_column(at, "chance", pa.array([left])).combine_chunks().to_batches()[0]
        if carried is not None:
            yield carried

    def finish(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in run(batches):
            p = batch.column("chance")[0].as_py()
            if p >= 1 or seeded("pivot", seed, "last", str(batch.slice(0, 1).to_pylist())).random() < p + 1e-9:
                yield batch.set_column(batch.schema.get_field_index("chance"), "chance", pa.array(np.ones(batch.num_rows)))

    once = materialize(small.mapInArrow(run, small.schema), "pivotal")
    rest = once.where("chance < 1").coalesce(1).mapInArrow(finish, small.schema)
    kept = once.where("chance >= 1").unionByName(rest).select(*keys, F.lit(tau).alias("adjusted"), F.lit(False).alias("is_large"))
    return rows.where(F.col("adjusted") >= tau).withColumn("is_large", F.lit(True)).unionByName(kept)


def poisson_sample(weighted: DataFrame, keys: Sequence[str], k: int, seed: int = 0, weight: str = "weight") -> DataFrame:
    """Each key by itself with its inclusion probability: expected size k."""
    with_p = inclusion_probabilities(weighted, k, weight)
    return with_p.where(uniform(*keys, seed=seed) < F.col("p")).select(*keys, (F.col(weight) / F.col("p")).alias("adjusted"))


def priority_sample(weighted: DataFrame, keys: Sequence[str], k: int, seed: int = 0, weight: str = "weight") -> DataFrame:
    """The k largest priorities w / u; the next one is the threshold."""
    u = F.greatest(uniform(*keys, seed=seed), F.lit(2.0**-53))
    top = weighted.where(F.col(weight) > 0).withColumn("priority", F.col(weight) / u).orderBy(F.desc("priority"), *keys).limit(k + 1)
    n = top.agg(F.count("*").alias("n"), F.min("priority").alias("next")).select(F.when(F.col("n") > k, F.col("next")).otherwise(0.0).alias("next"))
    return top.crossJoin(F.broadcast(n)).where("priority > next").select(*keys, F.greatest(F.col(weight).cast("double"), "next").alias("adjusted"))


def fixed_rate_count(points: DataFrame, keys: Sequence[str], rate: float, identity: Sequence[str], weight: str = "weight", seed: int = 0) -> DataFrame:
    """Sample points with a fixed rate, add up by key and divide by the rate."""
    return points.where(uniform(*identity, seed=seed) < rate).groupBy(*keys).agg((F.sum(weight) / rate).alias("adjusted"), F.count("*").alias("points"))


