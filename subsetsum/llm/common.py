"""Shared pieces of the training-data operators: scratch tables, slicing, names."""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from subsetsum.plans.scratch import discard, materialize, scratch_root

__all__ = ["discard", "fresh", "give_back", "map_batches", "materialize", "read_table", "release_others", "scratch_root", "small_batches", "text_slices", "unit_hash"]

#: Characters of text that a Python kernel holds in split form at one time.
SLICE_CHARS = 1 << 20


def fresh(taken: Iterable[str], name: str) -> str:
    """``name``, with underscores added until no column has it (names differ in more than case)."""
    low = {c.lower() for c in taken}
    while name.lower() in low:
        name += "_"
    return name


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Bytes of a batch that a kernel gets at one time; a row is never cut.
SLICE_BYTES = 2 << 20


def small_batches(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """The rows of a batch in pieces of about SLICE_BYTES, so that a kernel's own copies stay small."""
    if batch.num_rows:
        step = max(1, batch.num_rows * SLICE_BYTES // max(1, batch.nbytes))
        for at in range(0, batch.num_rows, step):
            yield batch.slice(at, step)


#: Tables that a worker keeps from task to task, by name, and how to drop them.
HELD: dict[str, Callable[[], None]] = {}


def release_others(own: str = "") -> None:
    """Drop what other operators keep in this worker: workers live on, and their memory adds up."""
    for name, drop in HELD.items():
        if name != own:
            drop()
    give_back()


def give_back() -> None:
    """Return freed memory to the system; allocators keep it otherwise, for as long as the worker lives."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def map_batches(df: DataFrame, kernel: Callable[[pa.RecordBatch], pa.RecordBatch], schema: str, keeps: str = "", at_end: Callable[[], None] | None = None) -> DataFrame:
    """Apply ``kernel`` to small Arrow batches; whole rows in, whole rows out, nothing kept between batches but the tables named ``keeps``.

    ``at_end`` runs when a task's batches are through: a worker may stand idle after it, with all that it still holds."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        release_others(keeps)
        for batch in batches:
            for part in small_batches(batch):
                yield kernel(part)
        if at_end is not None:
            at_end()
        give_back()

    return df.mapInArrow(run, schema)


def text_slices(text: str, size: int = SLICE_CHARS) -> Iterator[str]:
    """Cut a text just before white space, so that no word is split; slices are about ``size`` characters."""
    if len(text) <= size:
        yield text
        return
    start, n = 0, len(text)
    while start < n:
        end = min(n, start + size)
        while end < n and not text[end].isspace():
            end += 1
        yield text[start:end]
        start = end


def unit_hash(*cols: Column | str, seed: int = 0) -> Column:
    """Uniform number in [0, 1) that depends on the given columns only."""
    h = F.xxhash64(*[F.col(c) if isinstance(c, str) else c for c in cols], F.lit(seed))
    return F.pmod(h, F.lit(1 << 40)) / F.lit(float(1 << 40))
