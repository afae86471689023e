"""Connected components of an edge table, by alternating star contractions.

Each round hangs neighbours on the smallest vertex seen from larger ones, then from smaller ones; the number of
rounds grows with the logarithm of the longest path. Minima are pre-aggregated before the shuffle, the edges of hub
vertices meet their minimum by a broadcast of at most HUBS rows, and each round's edges are a table of their own. An
edge table of bounded size is settled in one task.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subsetsum.llm.common import discard, materialize


#: So many edges at most are settled in one task, about as many as fill three Arrow batches.
ONE_TASK = 1 << 15
#: A vertex with more than one in so many of all directed edges is a hub, so there are fewer hubs than that.
HUBS = 128


def _hang(pairs: DataFrame, total: int) -> DataFrame:
    """For directed pairs (u, v), at most ``total``: the smallest of u and its v as m, beside each pair."""
    low = pairs.groupBy("u").agg(F.min("v").alias("v"), F.count("*").alias("n")).select("u", F.least("u", "v").alias("m"), "n")
    hubs = F.broadcast(low.where(F.col("n") * HUBS > total).select("u", "m"))  # fewer than HUBS rows
    others = pairs.join(hubs.select("u"), "u", "left_anti").join(low.drop("n").hint("merge"), "u")
    return pairs.join(hubs, "u").unionByName(others)


def smallest_reachable(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The vertices in order, and of each the smallest vertex that the edges lead to."""
    ids, ends = np.unique(np.concatenate([u, v]), return_inverse=True)
    i, j = ends[: len(u)], ends[len(u) :]
    label = np.arange(len(ids))
    while True:
        before = label.copy()
        low = np.minimum(label[i], label[j])
        np.minimum.at(label, i, low)
        np.minimum.at(label, j, low)
        label = label[label]
        if (label == before).all():
            return ids, ids[label]


def _settle(batches):
    parts = [(b.column("u").to_numpy(), b.column("v").to_numpy()) for b in batches]
    if parts:
        ids, low = smallest_reachable(*(np.concatenate(x) for x in zip(*parts)))
        yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(low)], ["id", "component"])


def _edges(df: DataFrame) -> DataFrame:
    return df.where("u != v").distinct()


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """``edges(u, v)`` of longs, in any direction, repeated or looped -> ``(id, component)``: the smallest id reachable.

    Vertices without an edge to another one are not listed. Pairs with a null are ignored.
    """
    edges = edges.where("u is not null and v is not null").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    now = materialize(_edges(edges), "edges")
    seen, total = None, now.count()
    if total <= ONE_TASK:
        found = materialize(now.repartition(1).mapInArrow(_settle, "id long, component long"), "stars")
        discard(now)
        return found
    for _ in range(max_rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = materialize(_edges(_hang(both, 2 * total).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))), "edges")
        hung = _hang(large, 2 * total)
        small = _edges(hung.select(F.greatest("v", "m").alias("u"), F.col("m").alias("v")).unionByName(hung.select("u", F.col("m").alias("v"))))
        done = materialize(small, "edges")
        # The edge set is a star forest when a round leaves it as it was.
        mark = done.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        discard(now, large)
        now = done
        if mark == seen:
            break
        seen, total = mark, mark[0]
    else:
        raise RuntimeError("components did not settle")
    top = now.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct()
    return now.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(top)
