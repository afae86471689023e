"""Structured Streaming: summaries kept up to date batch by batch, and per-window summaries that merge to any period."""

from __future__ import annotations

import json
from collections.abc import Sequence

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery
from pyspark.sql.streaming.state import GroupStateTimeout

from subsetsum.kernels.reservoir import ExpiringReservoir, StreamReservoir, seeded
from subsetsum.plans.engine import ADJUSTED, LARGE, NODE, RUN, TAU, check_names, leaf_summaries, reduce_level, summary_schema, usable


class SummaryStore:
    """A summary of at most k keys, one written version per micro-batch; a replayed batch overwrites its own version.

    Versions are folders ``batch=N``; a version is the merge of the one before and its batch, added up by key first, then reduced. The last
    ``keep`` versions stay, older ones are deleted once a newer one is whole.
    """

    def __init__(self, path: str, keys: Sequence[str], k: int, weight: str = "weight", secondary: Sequence[str] = (), seed: object = 0, keep: int = 10):
        if keep < 2:
            raise ValueError("a replayed batch needs the version before it: keep 2 or more")
        check_names(keys, secondary)
        self.path, self.keys, self.k, self.weight, self.secondary, self.seed, self.keep = path.rstrip("/"), list(keys), k, weight, list(secondary), seed, keep

    def version(self, spark: SparkSession, batch: int, schema: str) -> DataFrame:
        return spark.read.schema(schema).parquet(f"{self.path}/batch={batch}")

    def versions(self, spark: SparkSession) -> list[int]:
        target = spark._jvm.org.apache.hadoop.fs.Path(self.path)
        fs = target.getFileSystem(spark._jsc.hadoopConfiguration())
        if not fs.exists(target):
            return []
        names = [s.getPath().getName() for s in fs.listStatus(target)]
        done = [int(n[6:]) for n in names if n.startswith("batch=") and fs.exists(spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{n}/_SUCCESS"))]
        return sorted(done)

    def update(self, batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        schema = summary_schema(batch, self.keys, self.secondary)
        totals = usable(batch, self.keys, self.weight, self.secondary).where(F.col(self.weight) > 0).groupBy(*self.keys).agg(F.sum(self.weight).cast("double").alias(ADJUSTED), *[F.sum(s).cast("double").alias(s) for s in self.secondary])
        rows = totals.select(F.lit("root").alias(NODE), F.lit(0).alias(RUN), *self.keys, ADJUSTED, *self.secondary, F.lit(True).alias(LARGE), F.lit(0.0).alias(TAU))
        before = [v for v in self.versions(spark) if v < number]
        if before:
            rows = rows.unionByName(self.version(spark, before[-1], schema))
        out = reduce_level(rows, F.lit("root"), self.keys, self.k, secondary=self.secondary, seed=self.seed, level=f"batch{number}")
        out.write.mode("overwrite").parquet(f"{self.path}/batch={number}")
        done = [v for v in self.versions(spark) if v <= number]
        for old in done[: -self.keep]:
            target = spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/batch={old}")
            target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)

    def latest(self, spark: SparkSession, like: DataFrame) -> DataFrame:
        return self.version(spark, self.versions(spark)[-1], summary_schema(like, self.keys, self.secondary))

    def start(self, stream: DataFrame, checkpoint: str, **trigger) -> StreamingQuery:
        """Run the stream into the store; ``trigger`` as for DataStreamWriter.trigger, all available data by default."""
        return stream.writeStream.foreachBatch(self.update).option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()


def window_totals(stream: DataFrame, keys: Sequence[str], at: str, window: str, late: str, weight: str = "weight") -> DataFrame:
    """Exact totals by key and tumbling window, with points up to ``late`` late; for batches and streams alike."""
    if stream.isStreaming:
        stream = stream.withWatermark(at, late)
    return stream.groupBy(F.window(at, window).alias("w"), *keys).agg(F.sum(weight).alias(weight)).select(F.col("w.start").alias("start"), *keys, weight)


def window_summaries(points: DataFrame, keys: Sequence[str], k: int, at: str, window: str, weight: str = "weight", seed: object = 0) -> DataFrame:
    """A summary of k keys for each tumbling window, named by the start of the window in ``node``."""
    marked = points.withColumn("_window", F.date_format(F.window(at, window)["start"], "yyyy-MM-dd HH:mm:ss"))
    return leaf_summaries(marked, keys, k, node="_window", weight=weight, seed=seed, pre_aggregate=True)


def period_summary(windows: DataFrame, keys: Sequence[str], start: str, end: str, k: int, seed: object = 0) -> DataFrame:
    """Summary of [start, end): the windows in it merged, then reduced. On a store partitioned by ``node`` only those are read."""
    return reduce_level(windows.where((F.col(NODE) >= start) & (F.col(NODE) < end)), F.lit("period"), keys, k, seed=seed, level="period")


def stateful_summary(stream: DataFrame, shard: str, key: str, k: int, weight: str = "weight", seed: int = 0) -> DataFrame:
    """One reservoir for each value of ``shard`` as operator state, sent out anew at each trigger (update mode).

    The state is the k kept keys, their weights, the threshold and the number of points, which also numbers the random draws, so a
    restart from the checkpoint goes on as if never stopped.
    """
    kind = stream.schema[key].dataType.simpleString()
    out = f"`{shard}` {stream.schema[shard].dataType.simpleString()}, `{key}` {kind}, adjusted double, tau double, points long"

    def update(own, batches, state):
        large, small, tau, points = state.get if state.exists else ("", "", 0.0, 0)
        r = StreamReservoir(k, seeded(seed, *own, points))
        for k_, w in json.loads(large or "[]"):
            r._push(k_, w)
        for k_ in json.loads(small or "[]"):
            r.place[k_] = len(r.small)
            r.small.append(k_)
        r.tau, r.points = tau, points
        for batch in batches:
            for k_, w in zip(batch[key].tolist(), batch[weight].tolist()):
                r.add(k_, float(w))
        state.update((json.dumps(list(map(list, r.large.items()))), json.dumps(r.small), float(r.tau), int(r.points)))
        rows = r.items()
        yield pd.DataFrame({shard: [own[0]] * len(rows), key: [x for x, _, _ in rows], "adjusted": [a for _, a, _ in rows], "tau": [float(r.tau)] * len(rows), "points": [int(r.points)] * len(rows)})

    return stream.select(shard, key, weight).groupBy(shard).applyInPandasWithState(update, out, "large string, small string, tau double, points long", "update", GroupStateTimeout.NoTimeout)


def export_expired_stream(stream: DataFrame, shard: str, key: str, at: str, k: int, timeout: float, late: str, weight: str = "weight", seed: int = 0) -> DataFrame:
    """Keys of each ``shard`` that had no point for over ``timeout`` seconds leave its reservoir with their adjusted weight, as they expire (append mode).

    Returns shard, key, adjusted and last_at (seconds). Points of a trigger are taken in order of time; a timer on the watermark, which trails
    by ``late``, lets keys go when no more points come. The state is the k kept keys with the time of their last point; what was sent and what the state
    holds add up to all weight, and both are unbiased.
    """
    kind = stream.schema[key].dataType.simpleString()
    out = f"`{shard}` {stream.schema[shard].dataType.simpleString()}, `{key}` {kind}, adjusted double, last_at double"

    def update(own, batches, state):
        held, points = json.loads(state.get[0]) if state.exists else None, state.get[1] if state.exists else 0
        x = ExpiringReservoir(k, seeded(seed, "expire", *own, points), timeout)
        r = x.inner
        if held:
            for k_, w, seen in held["large"]:
                r._push(k_, w)
                x.seen[k_] = seen
            for k_, seen in held["small"]:
                r.place[k_] = len(r.small)
                r.small.append(k_)
                x.seen[k_] = seen
            r.tau, x.now = held["tau"], held["now"]
        gone = []
        if state.hasTimedOut:
            gone += x.expire(state.getCurrentWatermarkMs() / 1000)
        else:
            rows = pd.concat([b[[key, weight, "_at"]] for b in batches], ignore_index=True).sort_values(["_at", key, weight])
            for k_, w, t in zip(rows[key].tolist(), rows[weight].tolist(), rows["_at"].tolist()):
                if k_ is not None and w is not None and w > 0:
                    points += 1
                    gone += x.add(k_, float(w), max(t, x.now))
        if len(r):
            now = x.now if x.now > float("-inf") else 0.0
            state.update((json.dumps({"large": [(a, b, x.seen.get(a, now)) for a, b in r.large.items()], "small": [(a, x.seen.get(a, now)) for a in r.small], "tau": r.tau, "now": now}), int(points)))
            first = min(x.seen.get(a, now) for a, _, _ in r.items())
            state.setTimeoutTimestamp(int(max((first + timeout) * 1000 + 1, state.getCurrentWatermarkMs() + 1)))
        elif state.exists:
            state.remove()
        yield pd.DataFrame({shard: [own[0]] * len(gone), key: [a for a, _, _ in gone], "adjusted": [float(b) for _, b, _ in gone], "last_at": [float(t) for *_, t in gone]})

    marked = stream.withWatermark(at, late).select(shard, key, weight, at, F.col(at).cast("double").alias("_at"))
    return marked.groupBy(shard).applyInPandasWithState(update, out, "held string, points long", "append", GroupStateTimeout.EventTimeTimeout)
