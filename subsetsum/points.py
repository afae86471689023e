"""Points, weighted sets and the checks both must pass."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def aggregate_view(points: DataFrame, keys: Sequence[str], weight: str = "weight", secondary: Sequence[str] = ()) -> DataFrame:
    """Total weight (and totals of secondary weights) of each key; partial sums before the shuffle."""
    return points.groupBy(*keys).agg(*[F.sum(c).alias(c) for c in (weight, *secondary)])


def granularities(points: DataFrame, sets: Sequence[Sequence[str]], weight: str = "weight") -> DataFrame:
    """Totals at several key levels in one pass: columns of all levels, ``level`` (number of the set) and weight."""
    columns = list(dict.fromkeys(c for s in sets for c in s))
    levels = F.explode(F.array(*[F.struct(F.lit(i).alias("level"), *[(F.col(c) if c in s else F.lit(None)).alias(c) for c in columns]) for i, s in enumerate(sets)]))
    return points.select(levels.alias("k"), weight).groupBy("k.level", *[F.col(f"k.{c}").alias(c) for c in columns]).agg(F.sum(weight).alias(weight))


def invalid_reason(keys: Sequence[str], weight: str = "weight", secondary: Sequence[str] = ()) -> Column:
    """Why a point can't be summarized; null for good ones. Zero weights are good and count for nothing."""
    w = F.col(weight).cast("double")
    no_key = F.lit(False)
    for k in keys:
        no_key = no_key | F.col(k).isNull()
    spurious = F.lit(False)
    for s in secondary:
        spurious = spurious | (F.coalesce(F.col(s).cast("double"), F.lit(0.0)) != 0)
    return (
        F.when(no_key, "null key").when(w.isNull() | F.isnan(w), "no weight").when(w < 0, "negative weight").when((w == 0) & spurious, "secondary without primary")
    )


def validate(points: DataFrame, keys: Sequence[str], weight: str = "weight", secondary: Sequence[str] = ()) -> tuple[DataFrame, DataFrame]:
    """Good points, and the others with a ``reason``."""
    marked = points.withColumn("reason", invalid_reason(keys, weight, secondary))
    return marked.where("reason is null").drop("reason"), marked.where("reason is not null")


def rekey(weighted: DataFrame, mapping: dict[str, Column], weights: Sequence[str]) -> DataFrame:
    """A weighted set or summary at coarser keys: unbiased again, as sums of unbiased weights."""
    cols = [c.alias(name) for name, c in mapping.items()]
    return weighted.select(*cols, *weights).groupBy(*mapping).agg(*[F.sum(w).alias(w) for w in weights])
