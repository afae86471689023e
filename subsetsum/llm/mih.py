"""Exact top-k search in Hamming space by incremental multi-index hashing (operator 8).

A code is cut into segments. Two codes within distance m * (r + 1) - 1 agree in one of the m segments up to r bits, so
after probing all segment values within radius r, every code at that distance or nearer has been seen. The radius grows for the
queries whose k-th verified distance is not covered yet. Equal codes are one entry that keeps its k smallest ids, so a
bucket never holds more than its distinct codes.
"""

from __future__ import annotations

from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from subsetsum.llm.common import discard, materialize

BITS = 64


def sign_code(vector: str | Column, bits: int = BITS) -> Column:
    """Code whose bit i is set where component i is above zero, for components below ``bits``; null if the vector is null, empty or has a null or NaN component.

    A long for up to 64 bits, an array of longs beyond."""
    v = F.col(vector) if isinstance(vector, str) else vector
    bit = lambda i: F.when(F.get(v, F.lit(i)) > 0, F.shiftleft(F.lit(1).cast("long"), i % 64)).otherwise(F.lit(0).cast("long"))
    words = [reduce(Column.bitwiseOR, [bit(i) for i in range(at, min(bits, at + 64))]) for at in range(0, max(bits, 1), 64)]
    code = words[0] if len(words) == 1 else F.array(*words)
    return F.when((F.size(v) > 0) & ~F.exists(v, lambda x: x.isNull() | F.isnan(x)), code)


def sign_bits(vectors: DataFrame, column: str) -> int:
    """Bits that the longest vector needs."""
    return max(1, vectors.agg(F.max(F.size(column))).first()[0] or 1)


def masks(width: int, radius: int) -> list[int]:
    """All values of ``width`` bits with ``radius`` bits set."""
    return [sum(1 << b for b in bits) for bits in combinations(range(width), radius)]


def hamming_top_k(codes: DataFrame, queries: DataFrame, k: int = 10, segments: int = 4, words: int = 1) -> DataFrame:
    """The k nearest rows of ``codes(id, code)`` for each row of ``queries(query_id, code)``, by distance, then id.

    Returns query_id, rank (from 1), id, distance; fewer rows where there are fewer codes. Rows with a null code or id are left out on
    either side, repeated rows count once; texts play no part, other columns are ignored, an empty table on either side gives an empty result.
    Codes are longs, or arrays of ``words`` longs, each cut into ``segments``. Exact for any data: rounds go on until the k-th distance of each query is covered.
    """
    width, segments, size = BITS // segments, words * segments, words * BITS
    word = (lambda code, i: F.col(code)) if words == 1 else (lambda code, i: F.get(code, F.lit(i)))
    apart = lambda a, b: reduce(Column.__add__, [F.bit_count(word(a, i).bitwiseXOR(word(b, i))) for i in range(words)])
    spark = codes.sparkSession
    rows = codes.select(F.col("id").cast("long").alias("id"), "code").where("id is not null and code is not null").distinct()
    # Ranks within a code are cut at k before they meet, so a hot code is pre-aggregated in each task.
    own = Window.partitionBy("code", "part").orderBy("id")
    first = rows.withColumn("part", F.pmod(F.xxhash64("id"), F.lit(64))).withColumn("n", F.row_number().over(own)).where(F.col("n") <= k)
    entries = first.groupBy("code").agg(F.slice(F.array_sort(F.collect_list("id")), 1, k).alias("ids"))
    entries = materialize(entries, "codes")
    segment = lambda code, s: F.shiftrightunsigned(word(code, s * width // BITS), s * width % BITS).bitwiseAND((1 << width) - 1)
    index = entries.select("code", F.posexplode(F.array(*[segment("code", s) for s in range(segments)])).alias("segment", "value"))
    index = materialize(index.repartition("segment", "value"), "segments")
    asked = materialize(queries.select(F.col("query_id").cast("long").alias("query_id"), F.col("code").alias("asked"), F.lit(size).alias("bound")).where("query_id is not null and asked is not null").distinct(), "queries")
    total = entries.agg(F.sum(F.size("ids"))).first()[0] or 0
    want = min(k, total)
    best, active, parts = None, asked, []
    for radius in range(width + 1):
        if want == 0:
            break
        # A literal of at most C(16, 8) = 12,870 values, whatever the data.
        flips = F.explode(F.from_json(F.lit(str(masks(width, radius))), "array<long>"))
        probes = active.select("query_id", "asked", "bound", F.posexplode(F.array(*[segment("asked", s) for s in range(segments)])).alias("segment", "own"))
        probes = probes.select("query_id", "asked", "bound", "segment", "own", flips.alias("flip"))
        probes = probes.select("query_id", "asked", "bound", "segment", F.col("own").bitwiseXOR(F.col("flip")).alias("value"))
        # What is farther than the k-th so far is dropped inside the join. Probes are many more than their estimate says, so neither side is broadcast.
        distance = apart("asked", "code")
        met = (probes["segment"] == index["segment"]) & (probes["value"] == index["value"]) & (distance <= F.col("bound"))
        seen = probes.hint("merge").join(index, met).select("query_id", "asked", "code").distinct()
        hits = seen.join(entries, "code").select("query_id", "asked", apart("asked", "code").alias("distance"), F.explode("ids").alias("id"))
        if best is not None:
            hits = hits.unionByName(best.join(active.select("query_id"), "query_id", "left_semi")).distinct()
        order = Window.partitionBy("query_id", "asked").orderBy("distance", "id")
        ranked = hits.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
        now = materialize(ranked, "ranked")
        covered = segments * (radius + 1) - 1
        done = now.groupBy("query_id", "asked").agg(F.max("distance").alias("far"), F.count("*").alias("n")).where((F.col("n") >= want) & (F.col("far") <= covered)).select("query_id", "asked")
        far = now.groupBy("query_id", "asked").agg(F.max("distance").alias("far"), F.count("*").alias("n")).where(F.col("n") >= want).drop("n")
        open_now = active.drop("bound").join(done, ["query_id", "asked"], "left_anti").join(far, ["query_id", "asked"], "left")
        left = materialize(open_now.select("query_id", "asked", F.coalesce("far", F.lit(size)).alias("bound")), "active")
        parts.append(now.join(done, ["query_id", "asked"], "left_semi"))
        best, active = now.drop("rank"), left
        if active.isEmpty():
            break
    discard(index)
    if not parts:
        return spark.createDataFrame([], "query_id long, rank int, id long, distance int")
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.select("query_id", "rank", "id", "distance")
