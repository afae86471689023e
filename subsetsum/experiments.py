"""The experiment grids: methods against the exact optimum over repeated runs."""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Iterator, Sequence
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from subsetsum.operators.baselines import aggregated_baseline
from subsetsum.operators.sampling import optimal_sum_var
from subsetsum.plans.engine import WHOLE, leaf_summaries, packed_streams, reduce_level
from subsetsum.plans.ordered import packed_samples, packed_totals, unpacked
from subsetsum.plans.scratch import discard, materialize, sweep
from subsetsum.points import aggregate_view

QUALITY = "dataset string, method string, k int, runs int, keys long, total double, optimum double, total_kept boolean, sum_var double, normalized double, ratio double, seconds double"
SUBSETS = "dataset string, subset string, method string, k int, truth double, mean_estimate double, norm_sq_error double"
METHODS = ("optimum", "stream", "servers", "hold", "count")


#: Points that the ordered table keeps in one row.
PACKED = 8192


def prepared(points: DataFrame, keys: Sequence[str], methods: Sequence[str], order: Sequence[str], server: str | None, more: dict[str, Column] | None = None, written: bool = False) -> tuple[DataFrame, DataFrame | None]:
    """What the methods read, written once: points as (code, weight, server, ``more``), and for streams the points in order, some thousand to a row.

    Keys are one whole number, ``code``: the key itself if it is one, else its 64-bit hash (null if a part of it is null). Points that are ``written`` already are read where they are."""
    fields = {f.name: f.dataType for f in points.schema}
    whole = len(keys) == 1 and isinstance(fields[keys[0]], WHOLE)
    known = reduce(lambda a, b: a & b, [F.col(c).isNotNull() for c in keys])
    code = F.col(keys[0]).cast("long") if whole else F.when(known, F.xxhash64(*keys))
    place = F.col(server).cast("string") if server else F.lit(None).cast("string")
    wanted = [code.alias("code"), F.col("weight").cast("double").alias("weight"), place.alias("server")]
    extra = [c.alias(name) for name, c in (more or {}).items()]
    streams = [m for m in methods if m in ("stream", "server streams")]
    # What is there already is not written and sent twice.
    names = ["weight" if c == "weight" else "code" if whole and c == keys[0] else f"_o{i}" for i, c in enumerate(order)] if streams else []
    columns = [F.col(c).alias(n) for c, n in zip(order, names) if n.startswith("_o")]
    plain = points.select(*wanted, *extra, *columns)
    plain = plain if written else materialize(plain, "points")
    sweep(points.sparkSession)
    if not streams:
        return plain, None
    by_server = "server streams" in methods
    sent = dict.fromkeys(["code", "weight", *(["server"] if by_server else []), *names])
    rows = plain.where("code is not null and weight > 0").select(*sent).repartitionByRange(*names).sortWithinPartitions(*names)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str | None, list[np.ndarray]] = {}
        number = 0

        def block(node: str | None, codes: np.ndarray, weights: np.ndarray) -> pa.RecordBatch:
            nonlocal number
            number += 1
            return pa.RecordBatch.from_arrays([pa.array([node], pa.string()), pa.array([number], pa.int64()), pa.array([codes.tobytes()], pa.binary()), pa.array([weights.tobytes()], pa.binary())], ["server", "number", "codes", "weights"])

        for batch in batches:
            codes, weights = (batch.column(c).to_numpy(zero_copy_only=False) for c in ("code", "weight"))
            if by_server:
                coded = batch.column("server").dictionary_encode(null_encoding="encode")
                at, nodes = coded.indices.to_numpy(zero_copy_only=False), coded.dictionary.to_pylist()
                parts = [(node, np.flatnonzero(at == i)) for i, node in enumerate(nodes)]
            else:
                parts = [(None, slice(None))]
            for node, own in parts:
                before = held.get(node, [np.zeros(0, np.int64), np.zeros(0)])
                now = [np.concatenate([before[0], codes[own]]), np.concatenate([before[1], weights[own]])]
                while len(now[0]) >= PACKED:
                    yield block(node, now[0][:PACKED], now[1][:PACKED])
                    now = [now[0][PACKED:], now[1][PACKED:]]
                held[node] = now
        for node, (codes, weights) in held.items():
            if len(codes):
                yield block(node, codes, weights)

    blocks = rows.select("code", "weight", *(["server"] if by_server else [])).mapInArrow(pack, "server string, number long, codes binary, weights binary")
    # Partitions follow the order, and so do the blocks of each.
    ordered = materialize(blocks.select("server", (F.spark_partition_id().cast("long") * (1 << 40) + F.col("number")).alias("at"), "codes", "weights"), "ordered")
    sweep(points.sparkSession)
    return plain, ordered


@dataclass
class Prepared:
    """What the methods read of one dataset: streams in order, totals by server and code, totals by code packed (for the optimum) and as rows."""

    ordered: DataFrame | None
    own: DataFrame | None
    whole: DataFrame | None
    truth: DataFrame

    def tables(self) -> list[DataFrame]:
        return [t for t in (self.ordered, self.own, self.whole, self.truth) if t is not None]


def totals_by_server(points: DataFrame) -> DataFrame:
    own = packed_totals(points.where("code is not null"), F.col("server"))
    sweep(points.sparkSession)
    return own


def summaries(data: Prepared, k: int, method: str, *, runs: int, seed: object = 0, merged: bool = True, k_leaf: int | None = None, deal: bool = False) -> DataFrame:
    """Rows (run, code, adjusted) of one method."""
    keys = ["code"]
    if method == "optimum":
        out = packed_samples(data.whole, k, runs, seed)
    elif method == "stream":
        out = packed_streams(data.ordered.withColumn("server", F.lit("stream")), k, runs, seed, deal)
    elif method in ("servers", "server streams"):
        if method == "servers":
            local = packed_samples(data.own, k_leaf or k, runs, (seed, "servers"))
        else:
            local = packed_streams(data.ordered, k_leaf or k, runs, seed, deal)
        out = reduce_level(local, F.lit("root"), keys, k, seed=seed, merged=merged)
    elif method in ("hold", "count"):
        return aggregated_baseline(data.truth.select("code", "weight"), keys, k, method, runs=runs)
    else:
        raise ValueError(f"no method {method}")
    return out.select("run", *keys, "adjusted")


def side_by_side(jobs: Sequence[Callable[[], object]], at_once: int = 4) -> list:
    """Results of independent jobs, some of them at the same time: small jobs leave most of a cluster idle."""
    with ThreadPoolExecutor(at_once) as pool:
        return list(pool.map(lambda job: job(), jobs))


def compare(spark: SparkSession, dataset: str, points: DataFrame, keys: Sequence[str], ks: Sequence[int], methods: Sequence[str], *, order: Sequence[str] = (), server: str | None = None, **options) -> DataFrame:
    """For each k and method: summed squared error, normalized by the squared total and against the exact optimum, and whether every run kept the total."""
    return compare_sets(spark, points, [(dataset, keys, server)], ks, methods, order=order, **options)


def compare_sets(
    spark: SparkSession, points: DataFrame, sets: Sequence[tuple[str, Sequence[str], str | None]], ks: Sequence[int], methods: Sequence[str], *, order: Sequence[str] = (), runs: int = 100, merged: bool = True, k_leaf: int | None = None, deal: bool = False
) -> DataFrame:
    """``compare`` for several datasets (name, keys, server) of the same points, which are written once; what does not look at servers is worked out once for datasets with the same keys."""
    base = None
    if len(sets) > 1:
        streams = {"stream", "server streams"} & {*methods}
        wanted = dict.fromkeys([*(c for _, keys, server in sets for c in (*keys, *([server] if server else []))), "weight", *(order if streams else [])])
        base = points = materialize(points.select(*wanted), "base")
        sweep(spark)
    rows, known, before, data = [], {}, None, None
    # Streams of one task each need few cores beside what follows.
    with ThreadPoolExecutor(6) as pool:
        for dataset, keys, server in sets:
            again = before == tuple(keys)
            if not again:
                known = {}
                if data is not None:
                    discard(*data.tables())
            fresh = [m for m in methods if (m, ks[0]) not in known]
            plain, ordered = prepared(points, keys, fresh, order, server, written=base is not None)

            def drawn(k: int, method: str, own: Prepared) -> tuple[DataFrame, float]:
                start = time.perf_counter()
                got = materialize(summaries(own, k, method, runs=runs, merged=merged, k_leaf=k_leaf, deal=deal), "runs")
                return got, time.perf_counter() - start

            early = Prepared(ordered, None, None, plain)
            jobs = {(k, m): pool.submit(drawn, k, m, early) for k in ks for m in fresh if m in ("stream", "server streams")}
            if not again:
                whole = packed_totals(plain, F.lit("root")) if "optimum" in methods else None
                truth = unpacked(whole) if whole is not None else materialize(aggregate_view(plain, ["code"]), "truth")
                data = Prepared(ordered, None, whole, truth)
                sweep(spark)
            jobs |= {(k, m): pool.submit(drawn, k, m, data) for k in ks for m in fresh if (k, m) not in jobs and m != "servers"}
            # Servers add up their points while the others draw.
            own = totals_by_server(plain) if "servers" in fresh else None
            if base is None:
                discard(plain)
            jobs |= {(k, m): pool.submit(drawn, k, m, Prepared(ordered, own, data.whole, data.truth)) for k in ks for m in fresh if m == "servers"}
            if not again:
                w = F.col("weight").cast("double")
                facts = data.truth.agg(F.count(F.when(w > 0, 1)).alias("n"), F.coalesce(F.sum(F.when(w > 0, w)), F.lit(0.0)).alias("total"), F.sum(w).alias("all"), F.sum(w * w).alias("squares")).first()
                best = {r["k"]: r for r in optimal_sum_var(data.truth, ks).collect()}
            cells = [(k, m, *job.result()) for (k, m), job in jobs.items()]
            # A key a run did not keep adds its squared weight, so only kept rows meet the truth, those of all methods at once.
            every = reduce(DataFrame.unionByName, [got.withColumn("cell", F.lit(i)) for i, (_, _, got, _) in enumerate(cells)])
            kept = every.join(data.truth.select("code", F.col("weight").cast("double").alias("w")), "code").groupBy("cell").agg(F.sum(F.col("adjusted") * F.col("adjusted") - 2 * F.col("adjusted") * F.col("w")).alias("gain"))
            drift = every.groupBy("cell", "run").agg(F.sum("adjusted").alias("t")).groupBy("cell").agg(F.count("*").alias("n"), F.max(F.abs(F.col("t") - facts["total"])).alias("d"))
            gains, drifts = side_by_side([lambda t=t: {r["cell"]: r for r in t.collect()} for t in (kept, drift)])
            found = {}
            for i, (k, method, got, took) in enumerate(cells):
                error = facts["squares"] + (gains[i]["gain"] if i in gains else 0.0) / runs
                whole_kept = i in drifts and drifts[i]["n"] == runs and drifts[i]["d"] <= 1e-9 * facts["total"]
                least = best[k]["sum_var"]
                found[k, method] = (method, k, runs, facts["n"], facts["total"], best[k]["normalized"], whole_kept, error, error / facts["all"] ** 2, error / least if least else None, took)
                discard(got)
            rows += [(dataset, *(found[k, m] if (k, m) in found else known[m, k])) for k in ks for m in methods]
            known |= {(m, k): row for (k, m), row in found.items() if m not in ("servers", "server streams")}
            before = tuple(keys)
            discard(*(t for t in (ordered, own) if t is not None))
            data = Prepared(None, None, data.whole, data.truth)
    discard(*data.tables(), *([] if base is None else [base]))
    return spark.createDataFrame(rows, QUALITY)


#: Ratios to the optimum that a method may reach, with room for the noise of 100 runs.
BANDS = {"optimum": (0.9, 1.1), "stream": (0.9, 1.15), "servers": (0.9, 1.1), "server streams": (0.9, 1.25)}


def claims(results: DataFrame) -> DataFrame:
    """What holds of a comparison whatever the random numbers: sizes, the exact optimum, kept totals, and whether each method lies where it is said to lie:
    the reservoirs within a band at the optimum, the counting baselines not below the better of them."""
    low = F.coalesce(*[F.when(F.col("method") == m, F.lit(b[0])) for m, b in BANDS.items()])
    high = F.coalesce(*[F.when(F.col("method") == m, F.lit(b[1])) for m, b in BANDS.items()])
    best = results.where(F.col("method").isin("stream", "servers", "optimum")).groupBy("dataset", "k").agg(F.min("ratio").alias("best"))
    rows = results.join(best, ["dataset", "k"], "left")
    ok = F.when(F.col("ratio").isNull(), F.col("sum_var") <= 1e-9 * F.col("total") * F.col("total")).when(low.isNotNull(), F.col("ratio").between(low, high)).otherwise(F.col("ratio") >= 0.9 * F.coalesce("best", F.lit(1.0)))
    return rows.select("dataset", "method", "k", "runs", "keys", F.round("total", 0).alias("total"), F.round("optimum", 8).alias("optimum"), "total_kept", ok.alias("as_claimed"))


def compare_subsets(spark: SparkSession, dataset: str, points: DataFrame, keys: Sequence[str], k: int, methods: Sequence[str], subsets: dict[str, Column], members: Callable[[DataFrame], DataFrame] | None = None, *, order: Sequence[str] = (), server: str | None = None, runs: int = 100, deal: bool = False) -> DataFrame:
    """Errors of subpopulations; ``members`` joins to the truth what the predicates read, which are of the keys alone without it."""
    # A bit for each predicate.
    bits = reduce(lambda a, b: a + b, [F.when(p, F.lit(1 << i)).otherwise(F.lit(0)) for i, p in enumerate(subsets.values())])
    single = len(keys) == 1 and isinstance(points.schema[keys[0]].dataType, WHOLE)
    # What a predicate reads of a key is the same for all its points.
    more = {"within": bits} if members is None else {} if single else {c: F.col(c) for c in keys}
    plain, ordered = prepared(points, keys, methods, order, server, more)

    def drawn(method: str, data: Prepared) -> DataFrame:
        return materialize(summaries(data, k, method, runs=runs, deal=deal), "runs")

    with ThreadPoolExecutor(max(1, len(methods))) as pool:
        jobs = {m: pool.submit(drawn, m, Prepared(ordered, None, None, plain)) for m in methods if m in ("stream", "server streams")}
        own = totals_by_server(plain) if "servers" in methods else None
        totals = plain.groupBy("code", *more).agg(F.sum("weight").alias("weight"))
        if members is not None:
            totals = members(totals.withColumn(keys[0], F.col("code").cast(points.schema[keys[0]].dataType)) if single else totals).withColumn("within", bits)
        truth = materialize(totals.select("code", "weight", "within"), "truth")
        discard(plain)
        sweep(spark)
        whole = packed_totals(truth, F.lit("root")) if "optimum" in methods else None
        data = Prepared(ordered, own, whole, truth)
        jobs |= {m: pool.submit(drawn, m, data) for m in methods if m not in jobs}
        flags = [F.col("within").bitwiseAND(1 << i) != 0 for i in range(len(subsets))]
        true = truth.agg(*[F.coalesce(F.sum(F.when(f, F.col("weight"))), F.lit(0.0)) for f in flags]).first()

    def measure(method: str) -> list[tuple]:
        got = jobs[method].result()
        sums = [F.coalesce(F.sum(F.when(f, F.col("adjusted"))), F.lit(0.0)) for f in flags]
        # One row for each run; a run that kept no member estimates 0.
        estimates = got.join(truth.drop("weight"), "code").groupBy("run").agg(*sums).drop("run").collect()
        discard(got)
        rows = []
        for i, name in enumerate(subsets):
            found = [r[i] for r in estimates] + [0.0] * (runs - len(estimates))
            error = math.fsum((x - true[i]) ** 2 for x in found) / runs
            rows.append((dataset, name, method, k, true[i], math.fsum(found) / runs, error / true[i] ** 2 if true[i] else None))
        return rows

    rows = [r for part in side_by_side([lambda m=m: measure(m) for m in methods]) for r in part]
    discard(*data.tables())
    return spark.createDataFrame(rows, SUBSETS)


def subset_claims(results: DataFrame, runs: int) -> DataFrame:
    """Exact weights of the subpopulations, and whether the mean estimate lies within five standard errors of them."""
    off = F.abs(F.col("mean_estimate") - F.col("truth"))
    ok = off <= 5 * F.sqrt(F.col("norm_sq_error") / runs) * F.col("truth") + 1e-9 * F.col("truth")
    return results.select("dataset", "subset", "method", "k", F.round("truth", 0).alias("truth"), ok.alias("unbiased"))


def aggregation_effect(spark: SparkSession, dataset: str, levels: dict[str, DataFrame], keys: Sequence[str], k: int, order: dict[str, Sequence[str]], runs: int = 100) -> DataFrame:
    """The stream method on the same data, added up by key more and more beforehand: the ratio falls to 1."""
    out = None
    for name, points in levels.items():
        got = compare(spark, f"{dataset} {name}", points, keys, [k], ["stream"], order=order[name], runs=runs)
        out = got if out is None else out.unionByName(got)
    return out


def kernel_cost(points: DataFrame, keys: Sequence[str], k: int) -> DataFrame:
    """Seconds to read the points (into a Python worker, as the kernel does) and to read and summarize them, point by point and in batches, and points a second."""
    spark = points.sparkSession
    rows = points.select(*keys, F.col("weight").cast("double"))
    schema = rows.schema

    def passed(batches):
        for batch in batches:
            yield batch.slice(0, 0)

    def seconds(df: DataFrame) -> float:
        start = time.perf_counter()
        df.count()
        return time.perf_counter() - start

    n = rows.count()
    seconds(rows.mapInArrow(passed, schema))
    read = seconds(rows.mapInArrow(passed, schema))
    stream = seconds(leaf_summaries(rows, keys, k, scheme="stream"))
    batch = seconds(leaf_summaries(rows, keys, k, scheme="batch"))
    return spark.createDataFrame([(n, read, stream, batch, n / stream, n / batch)], "points long, read_seconds double, stream_seconds double, batch_seconds double, stream_points_per_second double, batch_points_per_second double")
