"""From lists of records that share a key to verified links and their connected components.

Lists may be large (a key that thousands of near copies share), so pairs are not formed outright. First each record is
compared with one centre only, the one that heads most of its lists; then components are formed; and each pair of a
list whose two records still lie in different components is compared, at the smallest key that both share. No link
between components is lost, and a list that has become one component costs nothing more.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from subsetsum.llm.common import discard, map_batches, materialize
from subsetsum.llm.components import connected_components

Verify = Callable[[DataFrame], DataFrame]


def key_counts(table: DataFrame, own: int | None = None) -> DataFrame:
    """Keys that two ids or more of ``table(id, keys)`` share, as (key, n, head, last): rows, smallest and largest id.

    With ``own``, only keys that are among the first so many of some row's array.
    """
    if own is None:
        keys = table.select("id", F.explode("keys").alias("key")).groupBy("key").agg(F.count("*").alias("n"), F.min("id").alias("head"), F.max("id").alias("last"))
        return materialize(keys.where("head < last"), "keys")
    rows = table.select("id", F.posexplode("keys").alias("k", "key"))
    keys = rows.groupBy("key").agg(F.count("*").alias("n"), F.min("id").alias("head"), F.max("id").alias("last"), F.min("k").alias("k"))
    return materialize(keys.where((F.col("head") < F.col("last")) & (F.col("k") < own)).drop("k"), "keys")


def bloom_filter(keys: DataFrame, max_bits: int = 1 << 28) -> np.ndarray:
    """Bit set with two bits for each of ``keys(key)``; at most max_bits / 8 bytes whatever the number of keys, more of them only let more pass."""
    n = keys.count()
    bits = min(max_bits, 1 << max(16, (12 * n).bit_length()))
    places = keys.select(F.explode(F.array(F.col("key").bitwiseAND(bits - 1), F.shiftrightunsigned("key", 32).bitwiseAND(bits - 1))).alias("bit"))
    words = places.groupBy(F.shiftright("bit", 5).alias("word")).agg(F.expr("bit_or(shiftleft(1L, cast(bit & 31 as int)))").alias("mask")).toPandas()
    out = np.zeros(bits // 32, np.uint32)
    out[words["word"].to_numpy(np.int64)] = words["mask"].to_numpy(np.int64).astype(np.uint32)
    return out


def may_hold(bloom: np.ndarray, keys: np.ndarray) -> np.ndarray:
    x = keys.view(np.uint64)
    mask = np.uint64(32 * len(bloom) - 1)

    def bit(place: np.ndarray) -> np.ndarray:
        return bloom[(place >> np.uint64(5)).astype(np.int64)] >> (place & np.uint64(31)).astype(np.uint32) & np.uint32(1)

    return (bit(x & mask) & bit((x >> np.uint64(32)) & mask)).astype(bool)


def array_rows(ids: list[int], parts: list[np.ndarray]) -> pa.RecordBatch:
    """Rows (id, key) for arrays of keys."""
    values = np.concatenate([*parts, np.zeros(0, np.int64)])
    return pa.RecordBatch.from_arrays([pa.array(np.repeat(np.array(ids, np.int64), list(map(len, parts)))), pa.array(values)], ["id", "key"])


def sifted(table: DataFrame, keys: DataFrame) -> DataFrame:
    """Rows (id, key) of ``table(id, keys)`` for ``keys(key)``: a filter of bounded size first, so that only rows that count are shuffled."""
    bloom = table.sparkSession.sparkContext.broadcast(bloom_filter(keys))

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        lists = batch.column("keys")
        values = lists.flatten().to_numpy(zero_copy_only=False)
        ids = np.repeat(batch.column("id").to_numpy(zero_copy_only=False), np.diff(lists.offsets.to_numpy()))
        keep = may_hold(bloom.value, values)
        return pa.RecordBatch.from_arrays([pa.array(ids[keep]), pa.array(values[keep])], ["id", "key"])

    return map_batches(table.select("id", "keys"), kernel, "id long, key long")


def list_rows(rows: DataFrame) -> DataFrame:
    """Lists (key, id, head) of ``rows(id, key)`` for keys of two ids or more."""
    keys = rows.groupBy("key").agg(F.min("id").alias("head"), F.max("id").alias("last")).where("head < last").select("key", "head")
    return rows.join(keys.hint("merge"), "key").select("key", "id", "head")


#: Of an id's keys so many are at hand where a pair meets, to compare it at one of its common keys only.
KEYS_AT_HAND = 8


def _open_rows(placed: DataFrame) -> DataFrame:
    """The rows of keys whose ids lie in two components or more."""
    keys = placed.groupBy("key").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low < high").select("key")
    return placed.join(keys.hint("merge"), "key")


def _renamed(df: DataFrame, side: str, keep: tuple[str, ...] = ()) -> DataFrame:
    """``id`` becomes ``side``, other columns but ``keep`` get it as a prefix."""
    return df.select([F.col(c) if c in keep else F.col(c).alias(side if c == "id" else f"{side}_{c}") for c in df.columns])


def linked_components(pairs: DataFrame, lists: DataFrame, nodes: DataFrame, fits: Callable[[str, str], Column], verify: Verify) -> DataFrame:
    """Components ``(id, component)`` of the verified links among candidates.

    ``nodes(id, …)`` has what ``fits(a, b)`` reads for a cheap test that no true link fails (a and b are name prefixes
    of the columns of either side); ``verify`` keeps the rows of ``(a, b)`` that are links.
    """
    lists = materialize(lists.distinct(), "lists")
    order = Window.partitionBy("id").orderBy(F.desc("n"), "head")
    centre = lists.where("id != head").groupBy("id", "head").agg(F.count("*").alias("n"))
    stars = centre.withColumn("k", F.row_number().over(order)).where("k = 1").select(F.col("head").alias("a"), F.col("id").alias("b"))

    def plausible(found: DataFrame) -> DataFrame:
        return found.join(_renamed(nodes, "a"), "a").join(_renamed(nodes, "b"), "b").where(fits("a", "b")).select("a", "b")

    first = materialize(verify(plausible(pairs.unionByName(stars).distinct())), "links")
    comps = materialize(connected_components(first.select(F.col("a").alias("u"), F.col("b").alias("v"))), "comps")
    placed = lists.select("key", "id").join(comps.hint("merge"), "id", "left").withColumn("component", F.coalesce("component", "id"))
    now = materialize(_open_rows(placed), "open")
    discard(lists, comps)
    held = now.groupBy("id").agg(F.slice(F.array_sort(F.collect_set("key")), 1, KEYS_AT_HAND).alias("keys"))
    left = materialize(now.join(held, "id").join(nodes, "id"), "open")
    common = F.array_min(F.array_intersect("a_keys", "b_keys"))
    once = F.coalesce(common, F.col("key")) == F.col("key")
    across = (F.col("a") < F.col("b")) & (F.col("a_component") != F.col("b_component")) & fits("a", "b") & once
    rest = _renamed(left, "a", ("key",)).hint("merge").join(_renamed(left, "b", ("key",)), "key").where(across).select("a", "b").distinct()
    second = materialize(verify(rest), "links")
    edges = first.unionByName(second).select(F.col("a").alias("u"), F.col("b").alias("v"))
    result = materialize(connected_components(edges), "comps")
    discard(now, left, first, second)
    return result
