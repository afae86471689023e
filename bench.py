"""Headline queries, timed one after the other; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

from subsetsum import experiments
from subsetsum.functions.hashing import shard
from subsetsum.queries import QUERIES
from subsetsum.sources import tables as src

HEADLINE = [
    "agg_flows", "optimal_sumvar_sweep", "stream_parts_invariants", "stream_tokens_invariants", "servers10_invariants", "servers100_invariants", "tree_invariants",
    "parallel_invariants", "pivotal_invariants", "hold_points_lineitem", "count_points_lineitem", "subset_destinations", "traffic_matrix", "period_from_windows",
]


RUNS = 26


def shuffle_bytes(spark: SparkSession) -> int:
    """Bytes of shuffles written so far."""
    executors = spark.sparkContext._jsc.sc().statusStore().executorList(False)
    return sum(executors.apply(i).totalShuffleWrite() for i in range(executors.size()))


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").appName("bench").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "8g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    QUERIES["agg_parts"](spark, sf_dir).count()  # starts workers and compiles the reader
    took = {}
    for name in HEADLINE:
        start = time.perf_counter()
        QUERIES[name](spark, sf_dir).collect()
        took[name] = round(time.perf_counter() - start, 3)
    points = spark.read.parquet(f"{sf_dir}/lineitem.parquet").count()
    written = shuffle_bytes(spark)
    tokens = src.token_points(spark, sf_dir).withColumn("server", shard(10, "doc_id"))
    quality = experiments.compare(spark, "tokens", tokens, ["word"], [200], ["stream", "servers"], order=["doc_id", "pos", "word"], server="server", runs=RUNS).collect()
    extra = {
        "lineitem_points_per_second_in_one_stream": round(points / took["stream_parts_invariants"]),
        "kernel": QUERIES["kernel_cost"](spark, sf_dir).first().asDict(),
        "shuffle_bytes": written,
        "tokens": {r["method"]: {"k": r["k"], "runs": r["runs"], "normalized_sum_var": r["normalized"], "ratio_to_optimum": r["ratio"]} for r in quality},
    }
    print(json.dumps({"metric": "headline_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": sf_dir.rstrip("/").rsplit("sf", 1)[-1], **extra}))
    spark.stop()


if __name__ == "__main__":
    main()
