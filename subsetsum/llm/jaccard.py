"""N-gram Jaccard join, size-aware and heavy-light (operator 3).

A document is its set of word shingles, as 64-bit hashes. Sets are ordered by one global order: rare shingles by hash,
then heavy ones (shared by many documents) by hash. Two sets that reach the threshold share a shingle among the first
few of each (their prefix), and two shingles if the prefix is one longer. Small sets publish every 2-subset of the
longer prefix, large sets each shingle of the prefix, whose inverted lists are scanned; the size at which one becomes
cheaper than the other is found from the sizes of all sets and the mean length of the lists. Sets between 3/4 of that
size and that size publish both ways, so no pair across it is missed.

What is shuffled for every set is its first shingles by hash, once, to find which keys are shared and which shingles are heavy; all
else concerns shared keys only. A set with too few rare shingles among its first ones gets its prefix from the text.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subsetsum.llm.common import discard, map_batches, materialize
from subsetsum.llm.linking import array_rows, bloom_filter, key_counts, linked_components, list_rows, may_hold

WORDS = 5
PERCENT = 75
MIN_BITS = 256
#: Sizes that are weighed as border between small and large sets.
BORDERS = (0, 4, 8, 12, 16, 24, 32, 48, 64)
_A, _B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * _B
    return x ^ (x >> np.uint64(29))


def shingle_set(text: str | None, words: int = WORDS) -> np.ndarray:
    """Distinct shingles of the whole text as sorted 64-bit hashes: ASCII capitals lowered, words parted by ASCII white space."""
    tokens = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not tokens:
        return np.zeros(0, np.int64)
    codes = np.fromiter(map(xxhash.xxh64_intdigest, tokens), np.uint64, len(tokens))
    width = min(words, len(codes))
    n = len(codes) - width + 1
    out = np.full(n, width, np.uint64)
    for k in range(width):
        out = _mixed(out * _A + codes[k : k + n])
    return np.unique(out.view(np.int64))


def needed(size: int, percent: int = PERCENT) -> int:
    """Least intersection with any set, for a set of this size."""
    return -(-percent * size // 100)


def prefix_length(size: int, percent: int = PERCENT) -> int:
    return size - needed(size, percent) + 1


def parity_bits(tokens: np.ndarray) -> np.ndarray:
    """Bitmap, as longs, of the parity of the number of elements at each place; two sets differ in at least as many elements as bitmaps in bits.

    It has a place for each element or more, as a power of two; a longer one folds onto a shorter one.
    """
    bits = max(MIN_BITS, 1 << max(0, len(tokens) - 1).bit_length())
    n = np.bincount((tokens.view(np.uint64) >> np.uint64(20)).astype(np.int64) & (bits - 1), minlength=bits)
    return np.packbits((n & 1).astype(np.uint8), bitorder="little").view(np.int64)


def bits_apart(a: str, b: str) -> Column:
    """Bits in which two bitmaps differ, the longer one folded; for lengths that differ twofold at most."""
    k = F.least(F.size(a), F.size(b))
    other = lambda c, i: F.when(F.size(c) > k, F.get(c, i + k)).otherwise(F.lit(0).cast("long"))
    return F.aggregate(
        F.sequence(F.lit(0), k - 1), F.lit(0), lambda n, i: n + F.bit_count(F.get(a, i).bitwiseXOR(F.get(b, i)).bitwiseXOR(other(a, i)).bitwiseXOR(other(b, i)))
    )


def links(a: np.ndarray, b: np.ndarray, percent: int = PERCENT) -> bool:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return bool(both) and 100 * both >= percent * (len(a) + len(b) - both)


def _lists(parts: list[np.ndarray]) -> pa.ListArray:
    ends = np.zeros(len(parts) + 1, np.int32)
    np.cumsum([len(p) for p in parts], out=ends[1:])
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([*parts, np.zeros(0, np.int64)])))


def describe_sets(docs: DataFrame, words: int, percent: int) -> DataFrame:
    """For each document: size and digest of its set, parity bitmap as longs, and the first shingles by hash: the prefix and a third more."""

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        sizes, keys, bits, zones = [], [], [], []
        for t in batch.column("text"):
            s = shingle_set(t.as_py(), words)
            p = prefix_length(len(s), percent) if len(s) else 0
            sizes.append(len(s))
            keys.append(xxhash.xxh128_digest(s.tobytes()) if len(s) else None)
            bits.append(parity_bits(s))
            zones.append(s[: p + max(8, p // 3)])
        names = ["doc_id", "n", "set_key", "bits", "zone"]
        return pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(sizes, pa.int64()), pa.array(keys, pa.binary()), _lists(bits), _lists(zones)], names)

    return map_batches(docs.select(F.col("doc_id").cast("long"), "text"), kernel, "doc_id long, n long, set_key binary, bits array<long>, zone array<long>")


def whole_sets(docs: DataFrame, ids: DataFrame, words: int) -> DataFrame:
    """``(id, tokens)`` of the documents whose doc_id is in ``ids(id)``; one of them where a doc_id is repeated."""

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        sets = [shingle_set(t.as_py(), words).tobytes() for t in batch.column("text")]
        return pa.RecordBatch.from_arrays([batch.column("id"), pa.array(sets, pa.binary())], ["id", "tokens"])

    chosen = docs.select(F.col("doc_id").cast("long").alias("id"), "text").join(ids.distinct(), "id", "left_semi")
    return map_batches(chosen, kernel, "id long, tokens binary")


def single_keys(tokens: np.ndarray) -> np.ndarray:
    """Keys of single shingles are even, those of 2-subsets odd."""
    return tokens & ~1


def subset_keys(tokens: np.ndarray) -> np.ndarray:
    i, j = np.triu_indices(len(tokens), 1)
    x = tokens.view(np.uint64)
    low, high = np.minimum(x[i], x[j]), np.maximum(x[i], x[j])
    return _mixed(_mixed(low * _A) + high).view(np.int64) | 1


def publishes_singles(size: int, border: int, percent: int = PERCENT) -> bool:
    return size > border or 100 * size >= percent * border or size < 2


def small_keys(zone: np.ndarray, size: int, border: int, percent: int = PERCENT) -> np.ndarray:
    """2-subsets of a small set's prefix by hash, one longer than for single shingles; nothing for a large set."""
    if not 1 < size <= border:
        return zone[:0]
    return subset_keys(zone[: prefix_length(size, percent) + 1])


def large_prefix(tokens: np.ndarray, size: int, heavy: np.ndarray, percent: int = PERCENT) -> np.ndarray | None:
    """Keys of the prefix in the global order, rare before heavy, from the first ``tokens`` by hash; None if it needs more of the set."""
    want = prefix_length(size, percent)
    keys = single_keys(tokens)
    at = np.searchsorted(heavy, keys)
    is_heavy = heavy[np.minimum(at, len(heavy) - 1)] == keys if len(heavy) else np.zeros(len(keys), bool)
    light = keys[~is_heavy]
    if len(light) >= want:
        return light[:want]
    return np.concatenate([light, keys[is_heavy]])[:want] if len(tokens) == size else None


def best_border(sets: DataFrame, mean_list: float, percent: int) -> int:
    """The border with the least expected rows published and list entries scanned, over the sizes of all sets."""
    prefix = F.col("n") - F.ceil(F.col("n") * percent / 100) + 1
    costs = []
    for x in BORDERS:
        subsets = F.when(F.col("n") <= x, prefix * (prefix + 1)).otherwise(0)
        singles = F.when(F.col("n") * 100 >= percent * x, prefix * 2 * (1 + mean_list)).otherwise(0)
        costs.append(F.sum(subsets + singles).alias(str(x)))
    row = sets.agg(*costs).first()
    return min(BORDERS, key=lambda x: (row[str(x)] or 0, x))


def join_sets(docs: DataFrame, words: int = WORDS, percent: int = PERCENT, heavy_from: int = 8, max_heavy: int = 2_000_000) -> DataFrame:
    """Link ``docs(doc_id, text)`` whose shingle sets reach ``percent`` of their union.

    Returns doc_id, n_shingles, component_id (smallest doc_id reachable by links). Null, empty and blank texts have no
    shingles and link with nothing; a text with fewer words than a shingle is one shingle. Equal sets are joined once;
    rows with the same doc_id count as one document; a null doc_id has a null component. An empty table gives an empty
    result; other columns are ignored. Sets are compared by 64-bit hashes of their shingles.

    A shingle is heavy from ``heavy_from`` documents on, or from more if over ``max_heavy`` shingles could be: what is
    broadcast stays under 8 * max_heavy bytes at any scale, and only cost depends on it, never the result.
    """
    spark = docs.sparkSession
    described = materialize(describe_sets(docs, words, percent), "sets")
    members = materialize(described.select("doc_id", "n", "set_key"), "members")
    classes = materialize(members.where("n > 0 and doc_id is not null").groupBy("set_key").agg(F.min("doc_id").alias("id")), "classes")
    # Equal sets are one set from here on.
    reps = materialize(described.where("n > 0").join(classes.hint("merge"), (described["set_key"] == classes["set_key"]) & (described["doc_id"] == classes["id"])).select("id", "n", "bits", "zone").dropDuplicates(["id"]), "reps")
    discard(described)
    size = reps.agg(F.sum(F.size("zone")).alias("rows"), F.sum(F.aggregate("zone", F.lit(0), lambda n, t: n + (t.bitwiseAND(63 << 20) == 0).cast("int"))).alias("probed")).first()
    total = size["rows"] or 0
    probe = reps.select(F.explode(F.filter("zone", lambda t: t.bitwiseAND(63 << 20) == 0)).alias("key")).groupBy("key").agg(F.count("*").alias("n"))
    # Mean number of other sets on a list, from every 64th shingle by hash over all sets.
    mean_list = (probe.agg(F.sum((F.col("n") * (F.col("n") - 1)).cast("double"))).first()[0] or 0.0) / max(size["probed"] or 0, 1)
    least = max(heavy_from, math.ceil(total / max_heavy))
    border = best_border(reps, min(mean_list, float(least)), percent)

    def first_keys(batch: pa.RecordBatch) -> pa.RecordBatch:
        keys = []
        for n, zone in zip(batch.column("n").to_pylist(), batch.column("zone")):
            z = zone.values.to_numpy(zero_copy_only=False)
            keys.append(np.concatenate([small_keys(z, n, border, percent), single_keys(z) if publishes_singles(n, border, percent) else z[:0]]))
        return pa.RecordBatch.from_arrays([batch.column("id"), _lists(keys)], ["id", "keys"])

    keys = key_counts(map_batches(reps.select("id", "n", "zone"), first_keys, "id long, keys array<long>"))
    single = F.col("key").bitwiseAND(1) == 0
    heavy_rows = keys.where(single & (F.col("n") >= least)).select("key").toPandas()["key"].to_numpy(np.int64)  # max_heavy at most
    heavy = spark.sparkContext.broadcast(np.sort(heavy_rows))
    pairs = keys.where("n = 2").select(F.col("head").alias("a"), F.col("last").alias("b"))

    def needs_text(batch: pa.RecordBatch) -> pa.RecordBatch:
        late = [publishes_singles(n, border, percent) and large_prefix(z.values.to_numpy(zero_copy_only=False), n, heavy.value, percent) is None for n, z in zip(batch.column("n").to_pylist(), batch.column("zone"))]
        return batch.select(["id"]).filter(pa.array(late, pa.bool_()))

    late_ids = materialize(map_batches(reps.select("id", "n", "zone"), needs_text, "id long"), "late")

    def from_text(batch: pa.RecordBatch) -> pa.RecordBatch:
        sets = [np.frombuffer(raw, np.int64) for raw in batch.column("tokens").to_pylist()]
        return array_rows(batch.column("id").to_pylist(), [large_prefix(s, len(s), heavy.value, percent) if len(s) else s for s in sets])

    late = materialize(map_batches(whole_sets(docs, late_ids, words), from_text, "id long, key long"), "late")
    # Heavy keys are listed too: sets held whole in their zone publish them.
    listed = keys.where("n > 2").select("key").unionByName(late.select("key").distinct())
    bloom = spark.sparkContext.broadcast(bloom_filter(listed))

    def shared_rows(batch: pa.RecordBatch) -> pa.RecordBatch:
        parts = []
        for n, zone in zip(batch.column("n").to_pylist(), batch.column("zone")):
            z = zone.values.to_numpy(zero_copy_only=False)
            prefix = large_prefix(z, n, heavy.value, percent) if publishes_singles(n, border, percent) else None
            own = np.concatenate([small_keys(z, n, border, percent), z[:0] if prefix is None else prefix])
            parts.append(own[may_hold(bloom.value, own)])
        return array_rows(batch.column("id").to_pylist(), parts)

    index = map_batches(reps.select("id", "n", "zone"), shared_rows, "id long, key long").unionByName(late)
    rows = materialize(index, "rows")
    used = [reps, keys, late_ids, late, rows]

    def fits(a: str, b: str) -> Column:
        n, m = F.col(f"{a}_n"), F.col(f"{b}_n")
        apart = bits_apart(f"{a}_bits", f"{b}_bits")
        # 100 * both >= percent * union, with both = (n + m - difference) / 2
        return (100 * F.least(n, m) >= percent * F.greatest(n, m)) & (apart * (100 + percent) <= (100 - percent) * (n + m))

    def verify(found: DataFrame) -> DataFrame:
        found = materialize(found, "pairs")
        sets = materialize(whole_sets(docs, found.select(F.col("a").alias("id")).union(found.select("b")), words), "tokens")
        used.extend((found, sets))
        left = sets.select(F.col("id").alias("a"), F.col("tokens").alias("left"))
        right = sets.select(F.col("id").alias("b"), F.col("tokens").alias("right"))

        def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
            ok = [links(np.frombuffer(x.as_py(), np.int64), np.frombuffer(y.as_py(), np.int64), percent) for x, y in zip(batch.column("left"), batch.column("right"))]
            return batch.select(["a", "b"]).filter(pa.array(ok, pa.bool_()))

        return map_batches(found.join(left, "a").join(right, "b"), kernel, "a long, b long")

    comps = linked_components(pairs, list_rows(rows), reps.select("id", "n", "bits"), fits, verify)
    discard(*used)
    member = members.join(classes.hint("merge"), "set_key", "left").join(comps, "id", "left")
    return member.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "id", "doc_id")).alias("component_id"))


def drop_near_duplicates(docs: DataFrame, **options) -> DataFrame:
    """One document of each group of linked ones: that with the smallest doc_id. All columns stay, whatever their names; rows with a null doc_id stay.

    Null, empty and blank texts link with nothing and stay; rows that repeat a kept doc_id stay repeated; of ties the smallest doc_id stays; an empty table gives an empty one; long texts are read whole.
    """
    kept = join_sets(docs, **options).where("doc_id = component_id").select("doc_id").distinct()
    return docs.join(kept, "doc_id", "left_semi").select(*docs.columns).unionByName(docs.where("doc_id is null"))
