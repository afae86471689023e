"""Best-fit packing of token pieces into sequences of fixed capacity (operator 2).

Lengths are whole numbers up to the capacity, so the corpus is described by how many pieces have each length. The plan
is made on those counts, with whole runs of equal bins at a time: pieces above a third of the capacity are matched
greedily, two to a bin at most (each longest one with the longest that still fits beside it); shorter ones then go,
longest first, to the open bins whose gap they fit best. Plan and cost depend on the capacity, not on the
number of pieces. Pieces get their numbers within their length by counting buckets of documents, and a number is
looked up in the plan.
"""

from __future__ import annotations

import bisect
import zlib
from collections import Counter

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from subsetsum.llm.bpe import LibraryEncoder, default_vocabulary, encoder, rest
from subsetsum.llm.common import map_batches, materialize

CAPACITY = 2048
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def plan_bins(counts: dict[int, int], capacity: int) -> list[tuple[int, int, int, int]]:
    """Runs ``(length, count, first_bin, offset)``: the next ``count`` pieces of ``length`` go to bins first_bin, first_bin + 1 … at ``offset``."""
    left = Counter({n: c for n, c in counts.items() if c})
    if any(not 0 < n <= capacity for n in left):
        raise ValueError("lengths must lie between 1 and the capacity")
    large = sorted(n for n in left if 3 * n > capacity)
    runs: list[tuple[int, int, int, int]] = []
    gaps: dict[int, list[tuple[int, int]]] = {}  # gap -> runs of equal open bins (first, count)
    keys: list[int] = []
    bins = 0

    def open_bins(gap: int, first: int, count: int) -> None:
        if gap:
            if gap not in gaps:
                bisect.insort(keys, gap)
                gaps[gap] = []
            gaps[gap].append((first, count))

    while large:
        n = large[-1]
        if not left[n]:
            large.pop()
            continue
        at = bisect.bisect_right(large, capacity - n) - 1
        while at >= 0 and not left[large[at]]:
            large.pop(at)
            at -= 1
        m = large[at] if at >= 0 else 0
        count = left[n] if not m else left[n] // 2 or left[n] if m == n else min(left[n], left[m])
        if m == n and left[n] < 2:
            at -= 1
            while at >= 0 and not left[large[at]]:
                at -= 1
            m = large[at] if at >= 0 else 0
            count = 1
        runs.append((n, count, bins, 0))
        left[n] -= count
        if m:
            runs.append((m, count, bins, n))
            left[m] -= count
        open_bins(capacity - n - m, bins, count)
        bins += count
    for n in sorted((n for n in left if left[n]), reverse=True):
        while left[n]:
            at = bisect.bisect_left(keys, n)
            if at == len(keys):
                each = capacity // n
                full, rest = divmod(left[n], each)
                for count, fill in ((full, each), (1, rest)):
                    if count and fill:
                        runs += [(n, count, bins, n * k) for k in range(fill)]
                        open_bins(capacity - n * fill, bins, count)
                        bins += count
                left[n] = 0
                break
            gap = keys[at]
            first, count = gaps[gap].pop()
            if not gaps[gap]:
                del gaps[gap], keys[at]
            used = min(count, left[n])
            if used < count:
                open_bins(gap, first + used, count - used)
            runs.append((n, used, first, capacity - gap))
            left[n] -= used
            open_bins(gap - n, first, used)
    return runs


def cut_documents(docs: DataFrame, capacity: int, path: str, end_id: int) -> DataFrame:
    """Tokenize ``docs(doc_id, text)``, add ``end_id`` and cut what is longer than ``capacity``; one row for each piece."""

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        enc = encoder(path, LibraryEncoder)
        end = end_id.to_bytes(4, "little")
        ids = batch.column("doc_id").to_pylist()
        out: list[tuple] = []
        texts = [t or "" for t in batch.column("text").to_pylist()]
        for doc, parts in zip(ids, enc.encode_slices(texts)):
            whole = b"".join([*parts, end])
            for k, at in enumerate(range(0, len(whole), 4 * capacity)):
                piece = whole[at : at + 4 * capacity]
                out.append((doc, k, at // 4, len(piece) // 4, zlib.crc32(piece)))
        names = ["doc_id", "piece", "start", "length", "ids_crc32"]
        kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()]
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], names)

    return map_batches(docs.select(F.col("doc_id").cast("long"), "text"), kernel, PIECES, keeps="encoders", at_end=rest)


def place_pieces(spark: SparkSession, pieces: DataFrame, capacity: int = CAPACITY, buckets: int = 1024) -> DataFrame:
    """Give each row of ``pieces(doc_id, piece, length, …)`` its ``sequence_id`` and ``offset``.

    The driver gets one count for each length (``capacity`` of them at most). A piece's number within its length is
    the sum of the counts of earlier buckets of documents plus its place in its own bucket, so no task holds a length.
    Lengths are 1 to ``capacity``; a null doc_id, ties and repeated rows are placed like any other, each row once; an empty table gives an empty result; other columns stay.
    """
    runs = plan_bins({r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}, capacity)
    first: Counter[int] = Counter()
    rows = []
    for n, count, at, offset in runs:
        rows.append((n, first[n], count, at, offset))
        first[n] += count
    # One row for each run: their number follows the capacity, not the pieces.
    plan = spark.createDataFrame(rows, "length long, first long, count long, bin long, offset long")
    steps = plan.groupBy("length").agg(F.array_sort(F.collect_list(F.struct("first", "count", "bin", "offset"))).alias("runs"))
    dealt = pieces.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets)))
    counts = dealt.groupBy("length", "bucket").agg(F.count("*").alias("n"))
    before = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    counts = counts.select("length", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    own = Window.partitionBy("length", "bucket").orderBy("doc_id", "piece", "ids_crc32")
    number = (F.col("before") + F.row_number().over(own) - 1).alias("number")
    placed = (
        dealt.join(counts, ["length", "bucket"])
        .select(*pieces.columns, number)
        .join(F.broadcast(steps), "length")
        .withColumn("run", F.filter("runs", lambda r: (F.col("number") >= r["first"]) & (F.col("number") < r["first"] + r["count"]))[0])
    )
    return placed.select(*pieces.columns, (F.col("run.bin") + F.col("number") - F.col("run.first")).alias("sequence_id"), F.col("run.offset").alias("offset"))


def pack_documents(docs: DataFrame, capacity: int = CAPACITY, path: str | None = None, end_id: int = 0) -> DataFrame:
    """Pack the tokens of ``docs(doc_id, text)`` into as few sequences of ``capacity`` as best fit gives.

    Only documents longer than the capacity are cut. Null or empty text is a piece that holds ``end_id`` alone; repeated
    rows are packed as often as they occur; an empty table gives an empty result; other columns are ignored.
    Returns doc_id, piece, start, length, ids_crc32, sequence_id, offset.
    """
    pieces = materialize(cut_documents(docs, capacity, path or default_vocabulary(), end_id), "pieces")
    return place_pieces(docs.sparkSession, pieces, capacity)
