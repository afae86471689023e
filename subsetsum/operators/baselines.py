"""Sampled counting with adaptive rates, to compare with (reconstructions: see README).

Each unit of weight has an independent uniform rank, a key the smallest of its units'; the k keys of smallest rank stay and the
next rank is the final rate q. *Hold* counts a kept key's units from the first one below q on, *count* its units below q.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from subsetsum.functions.hashing import uniform
from subsetsum.plans.scratch import materialize


def _kept(points: DataFrame, keys: Sequence[str], k: int, identity: Sequence[str], seed: int, more: Sequence[str] = ()) -> tuple[DataFrame, float, int]:
    """The points of the k kept keys with their ranks ``u`` (written once), the final rate q (1 if there are k keys or fewer) and the number of all points.

    One scan ranks all keys, of which the driver gets k + 1 and the count; the kept ones are broadcast to a second."""
    spark = points.sparkSession
    u = uniform(*identity, seed=seed).alias("u")
    per_key = points.select(*dict.fromkeys([*keys, *identity])).select(*keys, u).groupBy(*keys).agg(F.min("u").alias("rank"), F.count("*").alias("n"))
    top = per_key.orderBy("rank", *keys).limit(k + 1).select(*keys, "rank", F.lit(None).cast("long").alias("n"))
    count = per_key.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n")).select(*[F.lit(None).cast(points.schema[c].dataType).alias(c) for c in keys], F.lit(2.0).alias("rank"), "n")
    rows = top.unionByName(count).collect()
    total = next(r["n"] for r in rows if r["n"] is not None)
    first = sorted((r for r in rows if r["n"] is None), key=lambda r: r["rank"])
    rate = first[-1]["rank"] if len(first) > k else 1.0
    chosen = spark.createDataFrame([tuple(r[c] for c in keys) for r in first if r["rank"] < rate], points.select(*keys).schema)
    mine = points.select(*dict.fromkeys([*keys, *more, *identity])).join(F.broadcast(chosen), list(keys)).withColumn("u", u)  # k rows
    return materialize(mine.select(*dict.fromkeys([*keys, *more]), "u"), "kept"), rate, total


def adaptive_hold(points: DataFrame, keys: Sequence[str], k: int, order: Sequence[str], identity: Sequence[str], seed: int = 0, estimator: str = "total") -> DataFrame:
    """Unit points in ``order``; ``identity`` tells points apart. ``estimator`` 'total' shares what was not counted evenly, 'rate' uses q alone."""
    mine, rate, total = _kept(points, keys, k, identity, seed, order)
    place = F.struct(*order)
    first = mine.where(F.col("u") < rate).groupBy(*keys).agg(F.min(place).alias("start"))
    counts = mine.join(F.broadcast(first), list(keys)).where(place >= F.col("start")).groupBy(*keys).agg(F.count("*").alias("counted"))
    return _finish(counts, rate, total, keys, "hold", estimator)


def adaptive_count(points: DataFrame, keys: Sequence[str], k: int, identity: Sequence[str], seed: int = 0, estimator: str = "total") -> DataFrame:
    """Unit points told apart by ``identity``; estimators as for ``adaptive_hold``."""
    mine, rate, total = _kept(points, keys, k, identity, seed)
    counts = mine.where(F.col("u") < rate).groupBy(*keys).agg(F.count("*").alias("counted"))
    return _finish(counts, rate, total, keys, "count", estimator)


def _finish(counts: DataFrame, rate: float, total: int, keys: Sequence[str], kind: str, estimator: str) -> DataFrame:
    sums = counts.agg(F.sum("counted").alias("all_counted"), F.count("*").alias("kept"))
    rows = counts.crossJoin(F.broadcast(sums))
    if rate >= 1:
        adjusted = F.col("counted").cast("double")
    elif estimator == "rate":
        adjusted = F.col("counted") / rate if kind == "count" else F.col("counted") - 1 + 1 / F.lit(rate)
    elif kind == "hold":
        adjusted = F.col("counted") + (total - F.col("all_counted")) / F.col("kept")
    else:
        adjusted = F.col("counted") * F.lit(float(total)) / F.col("all_counted")
    return rows.select(*keys, "counted", adjusted.alias("adjusted"))


def aggregated_baseline(weighted: DataFrame, keys: Sequence[str], k: int, kind: str, runs: int = 1, seed: int = 0, weight: str = "weight") -> DataFrame:
    """The same laws straight from whole-number totals, without unit points: ranks 1 - (1 - u)^(1 / w), then truncated counts.

    Returns run, keys, adjusted. All runs are ranked in one pass in the tasks that read the keys, of which each sends on k + 1 keys a run; the counts of a run's k keys are drawn in one small task."""
    base = weighted.where(F.col(weight) > 0).select(*keys, F.col(weight).cast("double").alias("w"))
    total = base.agg(F.sum("w")).first()[0] or 0.0
    fields = ", ".join(f"`{c}` {weighted.schema[c].dataType.simpleString()}" for c in keys)
    ranks = base.withColumn("_h", F.xxhash64(*keys, F.lit(f"{kind}{seed}"))).mapInArrow(_smallest_ranks(keys, k + 1, runs), f"run int, {fields}, w double, rank double")
    order = Window.partitionBy("run").orderBy("rank", *keys)
    out = ranks.withColumn("_n", F.row_number().over(order)).where(F.col("_n") <= k + 1).drop("_n")

    def draw(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values(["rank", *keys])
        rng = np.random.default_rng([seed, int(group["run"].iloc[0]), 1 if kind == "hold" else 2])
        if len(group) <= k:
            adjusted = group["w"].to_numpy()
        else:
            q = float(group["rank"].iloc[-1])
            group = group.iloc[:-1]
            w = group["w"].to_numpy()
            hit = -np.expm1(w * np.log1p(-q))
            if kind == "hold":
                first = np.ceil(np.log1p(-rng.random(len(w)) * hit) / np.log1p(-q))
                counted = w - np.clip(first, 1, w) + 1
                adjusted = counted + (total - counted.sum()) / len(w)
            else:
                counted = np.array([_positive_binomial(int(n), q, rng) for n in w])
                adjusted = counted * total / counted.sum()
        return pd.DataFrame({"run": group["run"].astype("int32"), **{c: group[c] for c in keys}, "adjusted": adjusted})

    return out.groupBy("run").applyInPandas(draw, f"run int, {fields}, adjusted double")


def _uniforms(hashes: np.ndarray, run: int) -> np.ndarray:
    """For a run, independent numbers in [0, 1) from the hashes of keys: whatever task ranks a key, its number is the same."""
    with np.errstate(over="ignore"):
        z = hashes + np.uint64((run + 1) * 0x9E3779B97F4A7C15 % 2**64)
        z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return ((z ^ (z >> np.uint64(31))) >> np.uint64(11)) * 2.0**-53


def _smallest_ranks(keys: Sequence[str], most: int, runs: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Kernel over rows (keys, w, _h): of each run the ``most`` keys of smallest rank 1 - (1 - u)^(1 / w) among those of the task."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = [(np.zeros(0), np.zeros(0), np.zeros(0, np.int64))] * runs
        # -log(1 - rank) of the last key held: larger ones can't come in.
        reach = np.full(runs, np.inf)
        rows: pa.Table | None = None
        for batch in batches:
            if not batch.num_rows:
                continue
            w = batch.column("w").to_numpy(zero_copy_only=False)
            hashes = batch.column("_h").to_numpy(zero_copy_only=False).view(np.uint64)
            offset = 0 if rows is None else rows.num_rows
            fresh = np.zeros(batch.num_rows, bool)
            for r in range(runs):
                u = _uniforms(hashes, r)
                at = np.flatnonzero(u < w * reach[r]) if reach[r] < np.inf else np.arange(len(w))
                if not len(at):
                    continue
                rank = np.concatenate([held[r][0], -np.expm1(np.log1p(-u[at]) / w[at])])
                own = np.concatenate([held[r][1], w[at]])
                place = np.concatenate([held[r][2], at + offset])
                if len(rank) > most:
                    best = np.argpartition(rank, most - 1)[:most]
                    rank, own, place = rank[best], own[best], place[best]
                    reach[r] = -np.log1p(-rank.max()) * (1 + 1e-9)
                held[r] = (rank, own, place)
                fresh[place[place >= offset] - offset] = True
            # Only rows that some run holds are kept, under new numbers.
            both = pa.concat_tables([*([] if rows is None else [rows]), pa.Table.from_batches([batch]).select(list(keys))])
            if fresh.any():
                used = np.unique(np.concatenate([h[2] for h in held]))
                rows = both.take(pa.array(used)).combine_chunks()
                held = [(rank, own, np.searchsorted(used, place)) for rank, own, place in held]
        if rows is not None:
            for r, (rank, own, place) in enumerate(held):
                got = rows.take(pa.array(place))
                columns = [pa.array(np.full(len(rank), r, np.int32)), *(got.column(c).combine_chunks() for c in keys), pa.array(own), pa.array(rank)]
                yield from pa.Table.from_arrays(columns, ["run", *keys, "w", "rank"]).to_batches()

    return kernel


def _positive_binomial(n: int, q: float, rng: np.random.Generator) -> int:
    """Binomial given that it is 1 or more: the first success by its truncated law, the rest free."""
    first = int(np.clip(np.ceil(np.log1p(-rng.random() * -np.expm1(n * np.log1p(-q))) / np.log1p(-q)), 1, n))
    return 1 + int(rng.binomial(n - first, q))
