"""Near-duplicate embeddings by product quantisation (operator 7).

Unit vectors go to the coarse list of their nearest centroid; the rest beside the centroid is coded by subspaces.
Within a list, a query's distances to all codes come from look-up tables (asymmetric: the query is not coded). As each
vector keeps the distance to its own code, the table distance bounds the true one from below, and what the bound
leaves is compared by exact cosine in double precision. A vector also visits the lists on whose side of the border a
near neighbour may lie.

Lists and their visitors are dealt in blocks of bounded size, so a list with a third of all vectors is many tasks; a
task returns counts and a spanning forest of its links, never its pairs.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subsetsum.llm.common import map_batches, materialize
from subsetsum.llm.components import connected_components


#: Bytes of vectors that the driver takes as a sample.
SAMPLE_BYTES = 64 << 20


@dataclass(frozen=True)
class Quantizer:
    centroids: np.ndarray  # lists x dims
    codes: np.ndarray  # parts x codes x dims of a part
    reach: float  # how far beyond the border between two lists a neighbour may lie

    @property
    def parts(self) -> int:
        return len(self.codes)

    def place(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, list[list[int]]]:
        """Home list of each row, distances to the centroids, and the other lists to visit."""
        d2 = np.maximum((x**2).sum(1)[:, None] - 2 * x @ self.centroids.T + (self.centroids**2).sum(1), 0)
        home = d2.argmin(1)
        size, own = (self.centroids**2).sum(1), self.centroids[home]
        between = np.sqrt(np.maximum(size[home][:, None] + size[None] - 2 * own @ self.centroids.T, 1e-12))
        border = (d2 - d2[np.arange(len(x)), home][:, None]) / (2 * between)
        near = border <= self.reach
        near[np.arange(len(x)), home] = False
        return home, d2, [np.flatnonzero(r).tolist() for r in near]

    def encode(self, rest: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Code of each part and the distance from the vector to its code."""
        parts = rest.reshape(len(rest), self.parts, -1)
        d2 = ((parts[:, :, None, :] - self.codes[None]) ** 2).sum(3)
        code = d2.argmin(2)
        return code.astype(np.uint8), np.sqrt(d2.min(2).sum(1))

    def tables(self, rest: np.ndarray) -> np.ndarray:
        """Squared distance of each query part to each code."""
        parts = rest.reshape(len(rest), self.parts, -1)
        return ((parts[:, :, None, :] - self.codes[None]) ** 2).sum(3)


def nearest(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Number of the nearest row of ``c`` for each row of ``x``, a bounded block of distances at a time."""
    step = max(16, (1 << 22) // len(c))
    size = (c**2).sum(1)
    return np.concatenate([(size - 2 * x[at : at + step] @ c.T).argmin(1) for at in range(0, len(x), step)])


def k_means(x: np.ndarray, k: int, rounds: int, rng: np.random.Generator) -> np.ndarray:
    k = min(k, len(x))
    c = x[rng.choice(len(x), k, replace=False)].copy()
    for _ in range(rounds):
        own = nearest(x, c)
        n = np.bincount(own, minlength=k)
        s = np.zeros_like(c)
        np.add.at(s, own, x)
        c[n > 0] = s[n > 0] / n[n > 0][:, None]
        c[n == 0] = x[rng.choice(len(x), int((n == 0).sum()))]
    return c


def effective_dimensions(rest: np.ndarray) -> float:
    """Number of directions that the rests vary in: squared trace of their covariance over the sum of its squared entries, 1 at least."""
    spread = rest.T @ rest
    return max(1.0, float(np.trace(spread) ** 2 / max((spread**2).sum(), 1e-300)))


def fit_quantizer(sample: np.ndarray, total: int, cosine: float, parts: int = 8, codes: int = 32, sigmas: float = 1.5, max_lists: int = 32_768) -> Quantizer:
    """Fit on unit vectors. ``sigmas``: how many standard deviations of a neighbour's place, seen across a border, are covered.

    With ``sigmas`` the square root of the number of dimensions, or more, every link is found: a neighbour within the radius lies no farther beyond any border."""
    rng = np.random.default_rng(7)
    dims = sample.shape[1]
    parts = next(p for p in range(min(parts, dims), 0, -1) if dims % p == 0)
    lists = int(np.clip(math.isqrt(total), 1, min(max_lists, max(1, len(sample) // 8))))
    centroids = k_means(sample, lists, 8, rng)
    rest = sample - centroids[nearest(sample, centroids)]
    books = [k_means(np.ascontiguousarray(p), codes, 8, rng) for p in np.split(rest, parts, axis=1)]
    size = max(map(len, books))
    books = [np.vstack([b, np.repeat(b[:1], size - len(b), axis=0)]) for b in books]
    radius = math.sqrt(2 - 2 * cosine)
    return Quantizer(centroids, np.stack(books), radius * min(1.0, sigmas / math.sqrt(effective_dimensions(rest))))


def component_type(vectors: DataFrame) -> str:
    """Width of components as given: nothing is rounded before the cosine."""
    return "<f4" if vectors.schema["embedding"].dataType.simpleString() == "array<float>" else "<f8"


def unit_rows(blobs: list[bytes], kind: str) -> np.ndarray:
    x = np.stack([np.frombuffer(b, kind) for b in blobs]).astype(np.float64)
    # Scaled first, so that squares of very large or small components stay finite.
    x /= np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt((x**2).sum(axis=1, keepdims=True))


def usable_vectors(vectors: DataFrame) -> DataFrame:
    """``(vec_id, key, blob)`` of rows whose vector is not null, not zero and finite throughout."""

    dtype = component_type(vectors)

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        ids, blobs = [], []
        for i, v in zip(batch.column("vec_id").to_pylist(), batch.column("embedding").to_pylist()):
            if v and None not in v:
                x = np.array(v, dtype)
                if np.isfinite(x).all() and x.any():
                    ids.append(i)
                    blobs.append(x.tobytes())
        return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(blobs, pa.binary())], ["vec_id", "blob"])

    out = map_batches(vectors.select(F.col("vec_id").cast("long"), "embedding"), kernel, "vec_id long, blob binary")
    return out.withColumn("key", F.sha2("blob", 256))


def link_block(group: pd.DataFrame, q: Quantizer, cosine: float, kind: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of one block pair: row numbers of the linked pairs (i, j), each link once over all blocks and lists."""
    lst = int(group["list"].iloc[0])
    two = int(group["left"].iloc[0]) != int(group["right"].iloc[0])
    x = unit_rows(list(group["blob"]), kind)
    home = group["home"].to_numpy()
    side = group["side"].to_numpy()
    at_home = home == lst
    rows, cols = np.flatnonzero(side == 0), np.flatnonzero(side == 1) if two else np.flatnonzero(side == 0)
    if not len(rows) or not len(cols):
        return x, np.zeros(0, int), np.zeros(0, int)
    tables = q.tables(x[rows] - q.centroids[lst])
    code, miss = q.encode(x[cols] - q.centroids[lst])
    d2 = np.zeros((len(rows), len(cols)))
    for p in range(q.parts):
        d2 += tables[:, p, :][:, code[:, p]]
    radius = math.sqrt(2 - 2 * cosine) + 1e-6
    keep = np.sqrt(d2) <= radius + miss[None, :]
    keep &= at_home[rows][:, None] | at_home[cols][None, :]
    if not two:
        keep &= np.arange(len(rows))[:, None] < np.arange(len(cols))[None, :]
    i, j = np.nonzero(keep)
    i, j = rows[i], cols[j]
    good = np.zeros(len(i), bool)
    for s in range(0, len(i), 1 << 16):
        e = s + (1 << 16)
        good[s:e] = np.einsum("ij,ij->i", x[i[s:e]], x[j[s:e]]) >= cosine
    i, j = i[good], j[good]
    # A pair of different homes that meets in both is taken in the list of the smaller number.
    visits = group["visits"].to_numpy()
    owner = np.repeat(np.arange(len(visits)), [len(v) for v in visits])
    lists = len(q.centroids)
    seen = owner * lists + np.concatenate([np.zeros(0, np.int64), *visits]).astype(np.int64)
    member, guest = np.where(at_home[i], i, j), np.where(at_home[i], j, i)
    twice = (home[i] != home[j]) & (home[guest] < lst) & np.isin(member * lists + home[guest], seen)
    return x, i[~twice], j[~twice]


def forest(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Smallest row number reachable from each of n rows by the links."""
    label = np.arange(n)
    while True:
        before = label.copy()
        low = np.minimum(label[i], label[j])
        np.minimum.at(label, i, low)
        np.minimum.at(label, j, low)
        label = label[label]
        if (label == before).all():
            return label


def near_duplicates(vectors: DataFrame, cosine: float = 0.95, sample_rows: int = 32_768, **options) -> DataFrame:
    """Link all rows of ``vectors(vec_id, embedding)`` whose cosine is at least ``cosine``.

    Returns vec_id, n_links (other rows linked directly), component_id (smallest vec_id reachable), kept
    (vec_id = component_id). Rows whose vector is null, empty or zero, or has null or non-finite components, link with
    nothing and are kept; vectors of different lengths don't link, those of each length have an index of their own. Equal vectors are one vector of that weight; rows with a
    null vec_id link with nothing; repeated rows are repeated; an empty table gives an empty result; other columns are ignored.
    A quantiser is fitted on at most about ``sample_rows`` vectors taken by hash, or 8 for each list where those are more
    (64 MB at most); all vectors are indexed. No link below the threshold is made; one above it is missed only where neither vector visits
    the other's list (README: recall), and none with ``sigmas`` the square root of the dimensions.
    """
    kind = component_type(vectors)
    usable = materialize(usable_vectors(vectors).where("vec_id is not null"), "vectors")
    base = vectors.select(F.col("vec_id").cast("long").alias("vec_id"))
    sizes = [r["n"] for r in usable.groupBy(F.length("blob").alias("n")).count().orderBy("n").collect()]  # one row for each length
    lonely = base.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    if not sizes:
        return lonely
    linked = reduce(DataFrame.unionByName, [_linked(usable.where(F.length("blob") == n), kind, cosine, sample_rows, **options) for n in sizes])
    out = linked.select("vec_id", "n_links", "component_id", (F.col("vec_id") == F.col("component_id")).alias("kept"))
    rest = lonely.where("vec_id is not null").join(linked.select("vec_id").distinct(), "vec_id", "left_anti")
    return out.unionByName(rest).unionByName(lonely.where("vec_id is null"))


def _linked(usable: DataFrame, kind: str, cosine: float, sample_rows: int, min_block: int = 128, max_block: int = 2048, **options) -> DataFrame:
    """``(vec_id, n_links, component_id)`` of usable vectors of one length."""
    spark = usable.sparkSession
    classes = materialize(usable.groupBy("key").agg(F.min("vec_id").alias("rep"), F.count("*").alias("weight"), F.first("blob").alias("blob")), "classes")
    facts = classes.agg(F.count("*").alias("n"), F.max(F.length("blob")).alias("bytes")).first()
    total = facts["n"]
    share = min(1.0, min(max(sample_rows, 8 * math.isqrt(total)), max(1024, SAMPLE_BYTES // facts["bytes"])) / total)
    rows = classes.where(F.pmod(F.xxhash64("key"), F.lit(1 << 30)) < share * (1 << 30)).select("key", "blob").collect() or classes.limit(1).select("key", "blob").collect()
    sample = unit_rows([bytes(r["blob"]) for r in sorted(rows, key=lambda r: r["key"])], kind)
    shared = spark.sparkContext.broadcast(fit_quantizer(sample, total, cosine, **options))  # at most max_lists centroids

    def index(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        q = shared.value
        step = int(np.clip((1 << 21) // len(q.centroids), 16, 512))
        for whole in batches:
            for s in range(0, whole.num_rows, step):
                batch = whole.slice(s, step)
                home, _, visits = q.place(unit_rows(batch.column("blob").to_pylist(), kind))
                yield pa.RecordBatch.from_arrays(
                    [*(batch.column(c) for c in ("rep", "weight", "blob")), pa.array(home, pa.int32()), pa.array(visits, pa.list_(pa.int32()))], ["rep", "weight", "blob", "home", "visits"]
                )

    placed = materialize(classes.select("rep", "weight", "blob").mapInArrow(index, "rep long, weight long, blob binary, home int, visits array<int>"), "lists")
    pool = placed.select("*", F.explode(F.concat(F.array("home"), "visits")).alias("list"))
    fill = materialize(pool.groupBy("list").agg(F.count("*").alias("filled")), "fill")  # one row for each list, max_lists at most
    block = int(np.clip(fill.agg(F.avg("filled")).first()[0], min_block, max_block))
    own = F.pmod(F.xxhash64("rep"), F.col("n"))
    dealt = (
        pool.join(F.broadcast(fill), "list")
        .withColumn("n", F.ceil(F.col("filled") / block).cast("int"))
        .withColumn("own", own.cast("int"))
        .select("*", F.posexplode(F.sequence(F.lit(0), F.col("n") - 1)).alias("_", "other"))
        .select(
            "rep", "weight", "blob", "home", "visits", "list",
            F.least("own", "other").alias("left"), F.greatest("own", "other").alias("right"), (F.col("own") > F.col("other")).cast("int").alias("side"),
        )
    )

    def compare(group: pd.DataFrame) -> pd.DataFrame:
        x, i, j = link_block(group, shared.value, cosine, kind)
        weight, rep = group["weight"].to_numpy(), group["rep"].to_numpy()
        n = len(group)
        links = np.zeros(n, np.int64)
        np.add.at(links, i, weight[j])
        np.add.at(links, j, weight[i])
        label = forest(n, i, j)
        hit = links > 0
        return pd.DataFrame({"rep": rep[hit], "links": links[hit], "to": rep[label[hit]]})

    found = materialize(dealt.groupBy("list", "left", "right").applyInPandas(compare, "rep long, links long, to long"), "links")
    links = found.groupBy("rep").agg(F.sum("links").alias("links"))
    comps = connected_components(found.select(F.col("rep").alias("u"), F.col("to").alias("v")))
    by_class = classes.select("key", "rep", "weight").join(links, "rep", "left").join(comps.withColumnRenamed("id", "rep"), "rep", "left")
    # Keys of classes are unique; the rows of a hot class meet one row in a sort-merge join, which Spark can split.
    result = usable.select("vec_id", "key").join(by_class.hint("merge"), "key")
    return result.select("vec_id", (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
