"""Scratch tables that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def scratch_root(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; only a local session may go without and gets a temporary folder."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        root = tempfile.mkdtemp(prefix="scratch-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Write once and read back, so that random draws behind ``df`` are made once and a lost executor loses no work."""
    path = f"{scratch_root(df.sparkSession)}/subsetsum-{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def discard(*tables: DataFrame) -> None:
    """Delete scratch tables that nothing reads any more; frames that are no scratch tables are left alone."""
    for df in tables:
        path = df.inputFiles()[0].rsplit("/", 1)[0] if df.inputFiles() else None
        if path and "/subsetsum-" in path:
            spark = df.sparkSession
            target = spark._jvm.org.apache.hadoop.fs.Path(path)
            target.getFileSystem(spark._jsc.hadoopConfiguration()).delete(target, True)


def sweep(spark: SparkSession) -> None:
    """Have the shuffles of finished jobs deleted now: Spark deletes them when the JVM collects their plans, which may be long after."""
    spark._jvm.System.gc()
