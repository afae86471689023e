"""Sampling schemes as values: applied to a summary, and composed."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subsetsum.operators import sampling
from subsetsum.plans.engine import ADJUSTED, optimal_sample


@dataclass(frozen=True)
class Scheme:
    """Takes a set with columns keys and ``adjusted`` and gives one of at most ``k`` keys, unbiased for it."""

    name: str
    apply: Callable[[DataFrame, Sequence[str]], DataFrame]

    def reduce(self, summary: DataFrame, keys: Sequence[str]) -> DataFrame:
        return self.apply(summary.select(*keys, ADJUSTED), keys)


def optimal(k: int, seed: object = 0) -> Scheme:
    return Scheme(f"optimal {k}", lambda s, keys: optimal_sample(s, keys, k, weight=ADJUSTED, seed=("scheme", seed, k)).select(*keys, ADJUSTED))


def pivotal(k: int, seed: int = 0) -> Scheme:
    return Scheme(f"pivotal {k}", lambda s, keys: sampling.pivotal_sample(s, keys, k, seed, ADJUSTED).select(*keys, ADJUSTED))


def poisson(k: int, seed: int = 0) -> Scheme:
    return Scheme(f"poisson {k}", lambda s, keys: sampling.poisson_sample(s.withColumnRenamed(ADJUSTED, "_w"), keys, k, seed, "_w"))


def compose(*schemes: Scheme) -> Scheme:
    """The rightmost acts first. Unbiased again; for optimal schemes of falling sizes totals and non-positive covariances stay."""

    def apply(summary: DataFrame, keys: Sequence[str]) -> DataFrame:
        for s in reversed(schemes):
            summary = s.reduce(summary, keys)
        return summary

    return Scheme(" after ".join(s.name for s in schemes), apply)


def total(summary: DataFrame) -> float:
    return summary.agg(F.coalesce(F.sum(ADJUSTED), F.lit(0.0))).first()[0]
