"""Uniform numbers that depend on row content only, so a retried task draws the same."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

_TWO_52 = float(1 << 52)


def text_key(*parts: Column | str, seed: int | str = 0) -> Column:
    cols = [F.coalesce((F.col(p) if isinstance(p, str) else p).cast("string"), F.lit("")) for p in parts]
    return F.concat_ws("|", F.lit(str(seed)), *cols)


def uniform(*parts: Column | str, seed: int | str = 0) -> Column:
    """In [0, 1), from the first 52 bits of the md5 of seed and parts; any SQL engine with md5 gives the same."""
    return F.conv(F.substring(F.md5(text_key(*parts, seed=seed)), 1, 13), 16, 10).cast("double") / F.lit(_TWO_52)


def shard(n: int, *parts: Column | str, seed: int | str = "shard") -> Column:
    """Number below n for each distinct combination of the parts."""
    return F.floor(uniform(*parts, seed=seed) * n).cast("int")


def cents(amount: Column | str) -> Column:
    return F.round((F.col(amount) if isinstance(amount, str) else amount) * 100).cast("long")
