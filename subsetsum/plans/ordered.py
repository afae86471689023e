"""Optimal samples of many runs at once, of sets that are unique on their keys.

Totals by node and key are worked out once for all runs and sizes, in one shuffle, and written in key order, some thousand to a row (``packed_totals``).
The threshold of a node follows from its k largest weights and its total, so one pass is enough: in key order, open chances are settled one against
the other as in ``kernels.reservoir.pivotal``. Where the chances' sum passes a whole number is the same for all runs, so a run costs one step for each key it keeps,
and the points are neither copied for the runs nor held. Each node is cut into parts by hash of the key, whose last open chances are settled in a last step.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subsetsum.kernels.reservoir import seeded
from subsetsum.operators.sampling import threshold_from
from subsetsum.plans.scratch import materialize

#: Parts that each of a few nodes is cut into, whatever the partitions, so that draws don't depend on them.
PARTS = 32
#: Keys that a row of packed totals has.
PACKED = 8192
#: Points that are added up at one time before they are sent on.
ADDED = 1 << 18
#: Stands for a key that is null.
NO_KEY = -(1 << 63)


def _added(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Points (node, code, w) added up, some at a time."""
    held: list[pa.RecordBatch] = []

    def flush() -> Iterator[pa.RecordBatch]:
        if held:
            got = pa.Table.from_batches(held).group_by(["node", "code"], use_threads=False).aggregate([("w", "sum")])
            yield from got.select(["node", "code", "w_sum"]).rename_columns(["node", "code", "w"]).combine_chunks().to_batches(65_536)
            held.clear()

    for batch in batches:
        held.append(batch)
        if sum(b.num_rows for b in held) >= ADDED:
            yield from flush()
    yield from flush()


def _packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (node, part, code, w), sorted, added up by key and packed; rows of a node and part are cut at the same places whatever the batches."""
    now: tuple[str | None, int] | None = None
    codes, weights, number = np.zeros(0, np.int64), np.zeros(0), 0

    def block(n: int) -> pa.RecordBatch:
        nonlocal codes, weights, number
        own = [pa.array([now[0]], pa.string()), pa.array([now[1]], pa.int32()), pa.array([number], pa.int64()), pa.array([codes[:n].tobytes()], pa.binary()), pa.array([weights[:n].tobytes()], pa.binary())]
        codes, weights, number = codes[n:], weights[n:], number + 1
        return pa.RecordBatch.from_arrays(own, ["node", "part", "at", "codes", "weights"])

    for batch in batches:
        if not batch.num_rows:
            continue
        place = batch.column("node").dictionary_encode(null_encoding="encode").indices.to_numpy(zero_copy_only=False)
        part, code, w = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("part", "code", "w"))
        edges = [0, *(np.flatnonzero((np.diff(place) != 0) | (np.diff(part) != 0)) + 1).tolist(), batch.num_rows]
        for lo, hi in zip(edges, edges[1:]):
            at = (batch.column("node")[lo].as_py(), int(part[lo]))
            if at != now:
                if now is not None and len(codes):
                    yield block(len(codes))
                now, codes, weights, number = at, np.zeros(0, np.int64), np.zeros(0), 0
            both, sums = np.concatenate([codes, code[lo:hi]]), np.concatenate([weights, w[lo:hi]])
            first = np.concatenate([[0], np.flatnonzero(np.diff(both)) + 1])
            codes, weights = both[first], np.add.reduceat(sums, first)
            # The last key may go on in the next batch.
            while len(codes) > PACKED:
                yield block(PACKED)
    if now is not None and len(codes):
        yield block(len(codes))


def packed_totals(points: DataFrame, node: Column, weight: str = "weight") -> DataFrame:
    """Points (code, weight) as totals by node and code, written once: rows (node, part, at, codes, weights) in order of the codes."""
    rows = points.select(node.cast("string").alias("node"), F.coalesce(F.col("code").cast("long"), F.lit(NO_KEY)).alias("code"), F.coalesce(F.col(weight).cast("double"), F.lit(0.0)).alias("w"))
    nodes = rows.select("node").distinct().count()
    parts = max(1, PARTS // max(1, nodes // 8))
    sent = rows.mapInArrow(_added, "node string, code long, w double").withColumn("part", F.pmod(F.xxhash64("code"), F.lit(parts)).cast("int"))
    sent = sent.repartition("node", "part").sortWithinPartitions("node", "part", "code").select("node", "part", "code", "w")
    return materialize(sent.mapInArrow(_packed, "node string, part int, at long, codes binary, weights binary"), "totals")


def unpacked(blocks: DataFrame) -> DataFrame:
    """Rows (code, weight) of packed totals."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for codes, weights in zip(batch.column(0), batch.column(1)):
                own = np.frombuffer(codes.as_buffer(), np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(own, mask=own == NO_KEY), pa.array(np.frombuffer(weights.as_buffer(), np.float64))], ["code", "weight"])

    return blocks.select("codes", "weights").mapInArrow(run, "code long, weight double")


def node_thresholds(blocks: DataFrame, k: int) -> dict[str, float]:
    """The threshold of each node; the driver gets at most k weights of each node."""

    def facts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        top: dict[str, np.ndarray] = {}
        sums: dict[str, list[float]] = {}
        for batch in batches:
            for node, weights in zip(batch.column("node").to_pylist(), batch.column("weights")):
                w = np.frombuffer(weights.as_buffer(), np.float64)
                w = w[w > 0]
                own = sums.setdefault(node, [0.0, 0])
                own[0] += float(w.sum())
                own[1] += len(w)
                held = top.get(node)
                if held is not None:
                    w = np.concatenate([held, w[w > held.min()] if len(held) >= k else w])
                top[node] = -np.partition(-w, k - 1)[:k] if len(w) > k else w.copy()
        rows = [(x, vs.tolist(), *sums[x]) for x, vs in top.items()]
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), (pa.string(), pa.list_(pa.float64()), pa.float64(), pa.int64()))], ["node", "w", "total", "n"])

    found = blocks.select("node", "weights").mapInArrow(facts, "node string, w array<double>, total double, n long")
    # The k largest of each node, as an array.
    found = found.groupBy("node").agg(F.slice(F.sort_array(F.flatten(F.collect_list("w")), asc=False), 1, k).alias("top"), F.sum("total").alias("total"), F.sum("n").alias("n"))
    return {r["node"]: threshold_from(r["top"], r["total"], r["n"], k) for r in found.collect()}


def _pick(draw: np.ndarray, mass: float, open_: float, sums: np.ndarray, start: int, end: int, before: float, now: np.ndarray, runs: int) -> np.ndarray:
    """For each run the item that holds the open chance, after items start to end joined the one that held ``open_`` of it."""
    if end <= start:
        return now
    x = draw * mass
    at = np.minimum(start + np.searchsorted(sums[start:end], before + (x - open_), "right"), end - 1)
    return np.where(x < open_, now, runs + at)


SETTLED = "node string, run int, code long, adjusted double, chance double"
#: Rows of a batch that a settling task sends on.
SENT = 32_768


class _Rows:
    """Settled rows on their way out; a chance of nan is none."""

    def __init__(self) -> None:
        self.parts: list[tuple] = []
        self.n = 0

    def add(self, node: str | None, run: np.ndarray, codes: np.ndarray, adjusted: np.ndarray, chance: float = np.nan) -> None:
        self.parts.append((node, run, codes, adjusted, np.full(len(codes), chance)))
        self.n += len(codes)

    def flush(self, least: int) -> Iterator[pa.RecordBatch]:
        if self.n < least or not self.n:
            return
        names = pa.array([x for x, *_ in self.parts], pa.string()).take(pa.array(np.repeat(np.arange(len(self.parts)), [len(p[2]) for p in self.parts])))
        run, codes, adjusted, chance = (np.concatenate([p[i] for p in self.parts]) for i in range(1, 5))
        self.parts, self.n = [], 0
        columns = [names, pa.array(run.astype(np.int32)), pa.array(codes, mask=codes == NO_KEY), pa.array(adjusted), pa.array(chance, mask=np.isnan(chance))]
        yield pa.RecordBatch.from_arrays(columns, ["node", "run", "code", "adjusted", "chance"])


def _settling(runs: int, taus: dict[str, float], seed: object):
    """Kernel over packed totals grouped by node and part, in order: rows of ``SETTLED``, chance null for what stays for sure."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, rng, open_, tau = None, None, 0.0, 0.0
        carry: tuple[np.ndarray, np.ndarray] | None = None
        out, numbers = _Rows(), np.arange(runs)

        def finish() -> None:
            if carry is not None and open_ > 1e-9:
                out.add(now[0], numbers, carry[0], np.maximum(carry[1], tau), open_ if open_ < 1 - 1e-9 else np.nan)

        for batch in batches:
            for node, part, codes, weights in zip(batch.column("node").to_pylist(), batch.column("part").to_pylist(), batch.column("codes"), batch.column("weights")):
                if (node, part) != now:
                    finish()
                    now, carry, open_, tau = (node, part), None, 0.0, taus.get(node, 0.0)
                    rng = np.random.default_rng(seeded(seed, False, node, part).getrandbits(64))
                c, w = np.frombuffer(codes.as_buffer(), np.int64), np.frombuffer(weights.as_buffer(), np.float64)
                good = w > 0
                if not good.all():
                    c, w = c[good], w[good]
                sure = w >= tau
                if sure.any():
                    # Kept by all runs.
                    n = int(sure.sum())
                    out.add(node, np.repeat(numbers, n), np.tile(c[sure], runs), np.tile(w[sure], runs))
                    c, w = c[~sure], w[~sure]
                if len(w):
                    p = w / tau
                    both, own_w = (np.concatenate([np.full(runs, own[0], own.dtype) if carry is None else old, own]) for old, own in zip(carry or (None, None), (c, w)))
                    sums = open_ + np.cumsum(p)
                    holder = np.arange(runs)
                    start, whole, before, winners = 0, 0, open_, []
                    mass_open = open_
                    for m in range(1, int(np.floor(sums[-1])) + 1):
                        at = int(np.searchsorted(sums, m, "left"))
                        held = (float(sums[at - 1]) if at else open_) - whole
                        own = _pick(rng.random(runs), held, mass_open, sums, start, at, before, holder, runs)
                        rest = max(0.0, float(sums[at]) - m)
                        first = rng.random(runs) * (1 - rest) < 1 - p[at]
                        winners.append(np.where(first, own, runs + at))
                        holder = np.where(first, runs + at, own)
                        start, whole, before, mass_open = at + 1, m, float(sums[at]), rest
                    left = float(sums[-1]) - whole
                    holder = _pick(rng.random(runs), left, mass_open, sums, start, len(p), before, holder, runs)
                    if winners:
                        won = np.concatenate(winners)
                        out.add(node, np.tile(numbers, len(winners)), both[won], np.maximum(own_w[won], tau))
                    carry, open_ = (both[holder], own_w[holder]), left
                yield from out.flush(SENT)
        finish()
        yield from out.flush(0)

    return kernel


def _last(seed: object):
    """Kernel over the rows that are still open, grouped by node and run: what stays of them."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, rng, held, out = None, None, None, []

        def finish() -> None:
            if held is not None and rng.random() < held[2] + (1e-6 if held[2] > 0.5 else -1e-6):
                out.append((*now, held[0], held[1], None))

        for batch in batches:
            for node, run, code, w, p in zip(*(c.to_pylist() for c in batch.columns)):
                if (node, run) != now:
                    finish()
                    now, held, rng = (node, run), None, seeded(seed, True, node, run)
                if held is None:
                    held = (code, w, p)
                    continue
                total = held[2] + p
                if total < 1:
                    held = (*((code, w) if rng.random() * total < p else held[:2]), total)
                else:
                    # One stays for sure, the other with what is left.
                    stays, other = ((code, w), held[:2]) if rng.random() * (2 - total) < 1 - held[2] else (held[:2], (code, w))
                    out.append((*now, *stays, None))
                    held = (*other, total - 1)
        finish()
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), (pa.string(), pa.int32(), pa.int64(), pa.float64(), pa.float64()))], ["node", "run", "code", "adjusted", "chance"])

    return kernel


def packed_samples(blocks: DataFrame, k: int, runs: int, seed: object = 0) -> DataFrame:
    """Rows (node, run, code, adjusted): for each node of packed totals ``runs`` independent optimal samples of k of its keys, or all if there are fewer."""
    taus = node_thresholds(blocks, k)
    rows = blocks.repartition("node", "part").sortWithinPartitions("node", "part", "at").select("node", "part", "codes", "weights")
    once = materialize(rows.mapInArrow(_settling(runs, taus, seed), SETTLED), "ordered")
    rest = once.where("chance is not null").repartition("node", "run").sortWithinPartitions("node", "run", "code").mapInArrow(_last(seed), SETTLED)
    return once.where("chance is null").unionByName(rest).drop("chance")


def optimal_samples(weighted: DataFrame, keys: list[str], node: str, k: int, runs: int, seed: object = 0, weight: str = "weight") -> DataFrame:
    """Rows (node, run, key, adjusted) of a set unique on its one key, a whole number: see ``packed_samples``."""
    (key,) = keys
    blocks = packed_totals(weighted.withColumnRenamed(key, "code"), F.col(node), weight)
    return packed_samples(blocks, k, runs, seed).withColumnRenamed("code", key)
