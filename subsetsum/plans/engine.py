"""Merge-and-reduce over trees of nodes: streams, servers, many streams, parallel workers.

A node's input is merged key by key, then reduced to the node's capacity with the node's scheme. Nodes are values of a column, so
partitioning and adaptive planning never change their result; batches go through a kernel whose memory is its reservoirs, not its
input. Random numbers depend on seed, run, level and node, so nodes draw independently and a retried task repeats itself, provided the order
given tells all points of a node apart. Leaves that are input partitions (``parallel_summary``) draw by partition: their result depends on how the input is cut.

Points without a key or a weight, or with a negative one, can't be summarized: they are left out, or stop the job with ``invalid='fail'``;
``points.validate`` sets them aside with the reason.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, ByteType, DoubleType, IntegerType, LongType, ShortType, StringType, StructField, StructType

from subsetsum.kernels import jvm
from subsetsum.kernels.batch import BatchReservoir
from subsetsum.kernels.reservoir import PriorityReservoir, SimpleReservoir, StreamReservoir, seeded
from subsetsum.kernels.skip import Chunk, SkipReservoir
from subsetsum.plans.scratch import discard, materialize
from subsetsum.points import invalid_reason

NODE, RUN, TAU, LARGE, ADJUSTED = "node", "run", "tau", "is_large", "adjusted"
_BLOCK = "_runs"
#: Schemes that a node may reduce with: point by point, the same at O(k) a point, a batch of points at a time, or the k largest priorities (of unique keys).
SCHEMES = ("stream", "simple", "batch", "priority")
#: Types of keys that are their own 64-bit numbers.
WHOLE = (ByteType, ShortType, IntegerType, LongType)
#: Points of a node that are taken in at one time, counted from its first, so that results don't depend on how Arrow cuts batches.
CHUNK = 8192
#: The same for packed streams, whose reservoirs look at the points of a chunk that change them.
LONG_CHUNK = 131_072
#: Independent runs over the same points that one task advances.
RUNS_PER_TASK = 13
#: The same for packed streams whose reservoirs are in the JVM.
RUNS_IN_JVM = 25


@dataclass(frozen=True)
class FlowTree:
    """Parent of each node (None for the root), capacity of the edge that leaves it, and the scheme it reduces with (the caller's where none is named)."""

    parent: dict[str, str | None]
    capacity: dict[str, int]
    scheme: dict[str, str] = field(default_factory=dict)

    def __post_init__(self) -> None:
        if unknown := {*self.scheme.values()} - {*SCHEMES}:
            raise ValueError(f"no scheme {', '.join(sorted(unknown))}")
        for node in self.parent:
            seen, at = set(), node
            while at is not None:
                if at in seen or at not in self.parent:
                    raise ValueError(f"{node} does not lead to a root")
                seen.add(at)
                at = self.parent[at]
        if any(self.capacity.get(n, 0) < 1 for n in self.parent):
            raise ValueError("every node needs a capacity of 1 or more")

    def height(self, node: str) -> int:
        below = [c for c, p in self.parent.items() if p == node]
        return 1 + max(map(self.height, below)) if below else 0

    def levels(self) -> list[list[str]]:
        """Nodes by height; a node's children are all in earlier levels."""
        out: dict[int, list[str]] = {}
        for node in self.parent:
            out.setdefault(self.height(node), []).append(node)
        return [sorted(out[h]) for h in sorted(out)]

    @staticmethod
    def star(leaves: Sequence[str], root: str, k_leaf: int, k: int) -> FlowTree:
        return FlowTree({**dict.fromkeys(leaves, root), root: None}, {**dict.fromkeys(leaves, k_leaf), root: k})

    @staticmethod
    def balanced(leaves: Sequence[str], fanin: int, capacity: Sequence[int]) -> FlowTree:
        """Levels of ``fanin`` children each; capacities by height, the last one for all that are higher."""
        parent: dict[str, str | None] = {}
        caps: dict[str, int] = {}
        now, level = list(leaves), 0
        while True:
            cap = capacity[min(level, len(capacity) - 1)]
            caps.update(dict.fromkeys(now, cap))
            if len(now) == 1:
                parent[now[0]] = None
                return FlowTree(parent, caps)
            up = [f"L{level + 1}.{i}" for i in range(-(-len(now) // fanin))]
            parent.update({n: up[i // fanin] for i, n in enumerate(now)})
            now, level = up, level + 1


def summary_schema(points: DataFrame, keys: Sequence[str], secondary: Sequence[str]) -> str:
    fields = [f"`{NODE}` string", f"`{RUN}` int", *(f"`{k}` {points.schema[k].dataType.simpleString()}" for k in keys), f"`{ADJUSTED}` double"]
    return ", ".join([*fields, *(f"`{s}` double" for s in secondary), f"`{LARGE}` boolean", f"`{TAU}` double"])


def check_names(keys: Sequence[str], secondary: Sequence[str] = ()) -> None:
    """Columns of a summary have fixed names, which keys and secondary weights can't have too."""
    names = [c.lower() for c in (*keys, *secondary)]
    if clash := {*names} & {NODE, RUN, TAU, LARGE, ADJUSTED, _BLOCK}:
        raise ValueError(f"rename the key or weight {', '.join(sorted(clash))}: summaries have a column of that name")
    if len({*names}) < len(names):
        raise ValueError("keys and secondary weights need names of their own")


def usable(points: DataFrame, keys: Sequence[str], weight: str, secondary: Sequence[str] = (), invalid: str = "skip") -> DataFrame:
    """The points that can be summarized; the others are left out, or stop the job."""
    if invalid not in ("skip", "fail"):
        raise ValueError("invalid must be 'skip' or 'fail'")
    reason = invalid_reason(keys, weight, secondary)
    return points.where(reason.isNull() if invalid == "skip" else F.when(reason.isNotNull(), F.raise_error(reason)).isNull())


def _coded(columns: Sequence[pa.Array]) -> tuple[np.ndarray, list[tuple]]:
    """Rows of the columns as numbers from 0 on, and the distinct rows they stand for."""
    code = np.zeros(len(columns[0]), np.int64)
    parts = []
    for c in columns:
        d = c.dictionary_encode(null_encoding="encode")
        own = d.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        parts.append((own, d.dictionary))
        code = code * len(d.dictionary) + own
    _, first, place = np.unique(code, return_index=True, return_inverse=True)
    return place, list(zip(*(values.take(pa.array(own[first])).to_pylist() for own, values in parts)))


class Keys:
    """Numbers for keys, dealt as they come; those that no reservoir holds are forgotten from time to time."""

    def __init__(self) -> None:
        self.number: dict[tuple, int] = {}
        self.key: dict[int, tuple] = {}
        self.next = 0

    def deal(self, keys: list[tuple]) -> np.ndarray:
        for key in keys:
            if key not in self.number:
                self.number[key] = self.next
                self.key[self.next] = key
                self.next += 1
        return np.fromiter(map(self.number.__getitem__, keys), np.int64, len(keys))

    def forget(self, held: set[int]) -> None:
        self.key = {i: self.key[i] for i in held}
        self.number = {key: i for i, key in self.key.items()}


def _reservoir(scheme: str, k: int, secondary: int, *seeds: object):
    if scheme == "batch":
        return BatchReservoir(k, np.random.default_rng(seeded(*seeds).getrandbits(64)), secondary)
    if scheme == "priority":
        return PriorityReservoir(k, seeded(*seeds))
    return SimpleReservoir(k, seeded(*seeds)) if scheme == "simple" else StreamReservoir(k, seeded(*seeds), secondary)


def reservoir_kernel(
    keys: Sequence[str], weight: str, secondary: Sequence[str], capacity: Callable[[str], int], scheme: Callable[[str], str], runs: int | None, seed: object
) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Kernel over rows grouped by node (and run, if ``runs`` is None; or block of runs, if there is such a column): reservoirs of one node at a time.

    With ``runs`` every point goes to that many independent reservoirs in one pass over the data."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now: tuple[str, int] | None = None
        held: list = []
        names = Keys()

        def numbers(block: int) -> range:
            if runs is None:
                return range(block, block + 1)
            return range(runs) if block < 0 else range(block * RUNS_PER_TASK, min(runs, (block + 1) * RUNS_PER_TASK))

        def emit(node: str, block: int, like: pa.Schema) -> pa.RecordBatch:
            rows: list[list] = [[] for _ in range(len(keys) + len(secondary) + 5)]
            for r, s in zip(numbers(block), held):
                at_hand = s.more.T.tolist() if isinstance(s, BatchReservoir) else None
                for i, (key, adjusted, large) in enumerate(s.items()):
                    more = () if not secondary else at_hand[i] if at_hand is not None else s.secondary(key, adjusted)
                    for col, value in zip(rows, (node, r, *names.key[key], adjusted, *more, large, s.tau)):
                        col.append(value)
            kinds = [pa.string(), pa.int32(), *(like.field(k).type for k in keys), pa.float64(), *[pa.float64()] * len(secondary), pa.bool_(), pa.float64()]
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, kinds)], [NODE, RUN, *keys, ADJUSTED, *secondary, LARGE, TAU])

        pending: list[tuple[np.ndarray, np.ndarray, np.ndarray | None]] = []
        filled = 0

        def take_in() -> None:
            nonlocal filled
            if not filled:
                return
            ids, w = (np.concatenate([p[i] for p in pending]) for i in (0, 1))
            more = np.concatenate([p[2] for p in pending], axis=1) if secondary else None
            pending.clear()
            filled = 0
            if isinstance(held[0], BatchReservoir):
                for s in held:
                    s.extend(ids, w, more)
            elif more is None:
                points = list(zip(ids.tolist(), w.tolist()))
                for s in held:
                    s.extend(points)
            else:
                for i, x, h in zip(ids.tolist(), w.tolist(), more.T.tolist()):
                    for s in held:
                        s.add(i, x, h)
            if len(names.key) > 65_536 + 4 * sum(map(len, held)):
                names.forget({key for s in held for key, _, _ in s.items()})

        for batch in batches:
            if not batch.num_rows:
                continue
            schema = batch.schema
            group = RUN if runs is None else _BLOCK if _BLOCK in schema.names else None
            spots = [batch.column(c) for c in (NODE, group) if c in schema.names]
            place, found = _coded([batch.column(k) for k in keys])
            weights = batch.column(weight).cast(pa.float64()).to_numpy(zero_copy_only=False)
            extra = np.stack([np.nan_to_num(batch.column(c).cast(pa.float64()).to_numpy(zero_copy_only=False)) for c in secondary]) if secondary else None
            if spots:
                cuts = np.flatnonzero(np.diff(_coded(spots)[0])) + 1
            else:
                cuts = np.zeros(0, np.int64)
            edges = [0, *cuts.tolist(), batch.num_rows]
            for start, end in zip(edges, edges[1:]):
                node = batch.column(NODE)[start].as_py() if NODE in schema.names else str(TaskContext.get().partitionId())
                at = (node, batch.column(group)[start].as_py() if group else -1)
                if at != now:
                    if now is not None:
                        take_in()
                        yield emit(*now, schema)
                    now, names = at, Keys()
                    kind = scheme(node)
                    held = [_reservoir(kind, capacity(node), len(secondary), seed, r, node) for r in numbers(at[1])]
                while start < end:
                    stop = min(end, start + CHUNK - filled)
                    own, first, inverse = np.unique(place[start:stop], return_index=True, return_inverse=True)
                    # Numbers follow the order in which keys first come.
                    rank = np.argsort(first)
                    ids = np.empty(len(own), np.int64)
                    ids[rank] = names.deal([found[i] for i in own[rank].tolist()])
                    pending.append((ids[inverse], weights[start:stop], None if extra is None else extra[:, start:stop]))
                    filled += stop - start
                    start = stop
                    if filled == CHUNK:
                        take_in()
        if now is not None:
            take_in()
            yield emit(*now, schema)

    return run


def leaf_summaries(
    points: DataFrame,
    keys: Sequence[str],
    k: int | dict[str, int],
    *,
    node: str | None = None,
    order: Sequence[str] = (),
    weight: str = "weight",
    secondary: Sequence[str] = (),
    runs: int = 1,
    seed: object = 0,
    pre_aggregate: bool = False,
    scheme: str | dict[str, str] = "",
    invalid: str = "skip",
) -> DataFrame:
    """One summary for each value of ``node``, or for each input partition where there is none (no shuffle at all).

    ``order`` is that of the stream within a node. ``pre_aggregate`` merges before reducing: each node's points are
    added up by key first, in the shuffle that brings them together, which is closer to the optimum and cheaper where keys repeat. The scheme is 'stream' if there is an order, else 'batch', which
    reduces once for each batch of points. Many runs are dealt over tasks."""
    check_names(keys, secondary)
    points = usable(points, keys, weight, secondary, invalid)
    wanted = [*keys, weight, *secondary]
    capacity = k if callable(k) else (lambda n: k) if isinstance(k, int) else k.__getitem__
    default = "stream" if order and not pre_aggregate else "batch"
    named = {} if isinstance(scheme, str) else scheme
    chosen = lambda n: named.get(n) or (scheme if isinstance(scheme, str) and scheme else default)
    kernel = reservoir_kernel(keys, weight, secondary, capacity, chosen, runs, (seed, 0))
    schema = summary_schema(points, keys, secondary)
    if node is None:
        return points.select(*wanted).mapInArrow(kernel, schema)
    rows = points.withColumn(NODE, F.col(node).cast("string"))
    if pre_aggregate:
        rows = rows.groupBy(NODE, *keys).agg(*[F.sum(c).alias(c) for c in (weight, *secondary)])
        order = keys
    rows = rows.select(NODE, *wanted, *[c for c in order if c not in wanted])
    group = [NODE]
    if runs > RUNS_PER_TASK:
        rows = rows.withColumn(_BLOCK, F.explode(F.sequence(F.lit(0), F.lit((runs - 1) // RUNS_PER_TASK))))
        group.append(_BLOCK)
    rows = rows.repartition(*group).sortWithinPartitions(*group, *order)
    return rows.select(*group, *wanted).mapInArrow(kernel, schema)


def reduce_level(
    summaries: DataFrame, parent: Column, keys: Sequence[str], k: int | dict[str, int], *, secondary: Sequence[str] = (), seed: object = 0, level: int = 1, merged: bool = True, scheme: dict[str, str] | None = None
) -> DataFrame:
    """Merge the summaries that share a parent and reduce each result to the parent's capacity.

    ``merged=False`` hands the children's rows to the reservoir one by one instead (for comparison)."""
    capacity = (lambda n: k) if isinstance(k, int) else k.__getitem__
    rows = summaries.withColumn(NODE, parent.cast("string"))
    if merged:
        rows = rows.groupBy(NODE, RUN, *keys).agg(*[F.sum(c).alias(c) for c in (ADJUSTED, *secondary)])
    rows = rows.select(NODE, RUN, *keys, ADJUSTED, *secondary).repartition(NODE, RUN).sortWithinPartitions(NODE, RUN, *(keys if merged else [F.xxhash64(ADJUSTED, *keys), *keys, ADJUSTED]))
    named, default = scheme or {}, "batch" if merged else "stream"
    kernel = reservoir_kernel(keys, ADJUSTED, secondary, capacity, lambda n: named.get(n, default), None, (seed, level))
    return rows.mapInArrow(kernel, summary_schema(summaries, keys, secondary))


def optimal_sample(weighted: DataFrame, keys: Sequence[str], k: int, *, weight: str = "weight", secondary: Sequence[str] = (), runs: int = 1, seed: object = 0) -> DataFrame:
    """Optimal sample of a set unique on its keys: the offline reference. For very large sets see ``pivotal_sample``."""
    return leaf_summaries(weighted.withColumn(NODE, F.lit("root")), keys, k, node=NODE, order=keys, weight=weight, secondary=secondary, runs=runs, seed=seed, scheme="batch")


def summarize_stream(points: DataFrame, keys: Sequence[str], k: int, order: Sequence[str], **options) -> DataFrame:
    """One stream in the given order through one reservoir, or one for each of many runs.

    Many runs of a stream whose key is one whole number look at the points that change them, and only blocks of points meet in one task."""
    if options.get("runs", 1) > 1 and order and len(keys) == 1 and isinstance(points.schema[keys[0]].dataType, WHOLE) and {*options} <= {"runs", "seed", "weight", "secondary", "invalid"}:
        weight, secondary = options.get("weight", "weight"), tuple(options.get("secondary", ()))
        check_names(keys, secondary)
        rows = usable(points, keys, weight, secondary, options.get("invalid", "skip"))
        blocks = ordered_blocks(rows, keys[0], (weight, *secondary), order).withColumn("server", F.lit("stream"))
        found = packed_streams(blocks, k, options["runs"], options.get("seed", 0), secondary=secondary)
        return found.select(NODE, RUN, F.col("code").cast(points.schema[keys[0]].dataType).alias(keys[0]), ADJUSTED, *secondary, LARGE, TAU)
    return leaf_summaries(points.withColumn(NODE, F.lit("stream")), keys, k, node=NODE, order=order, **options)


def ordered_blocks(points: DataFrame, key: str, weights: Sequence[str], order: Sequence[str]) -> DataFrame:
    """Points in order, which all tasks sort, some thousand to a row: rows (at, codes, weights, more), ``at`` the order of rows, and in ``more`` one weight after the other."""
    # What is sent already is not sent twice.
    names = {c: "_code" if c == key else f"_w{weights.index(c)}" if c in weights else f"_o{i}" for i, c in enumerate(order)}
    sent = [F.col(key).cast("long").alias("_code"), *(F.col(c).cast("double").alias(f"_w{i}") for i, c in enumerate(weights)), *(F.col(c).alias(n) for c, n in names.items() if n.startswith("_o"))]
    rows = points.select(*sent).repartitionByRange(*names.values()).sortWithinPartitions(*names.values())

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, number = np.zeros((1 + len(weights), 0), np.int64), 0

        def block(own: np.ndarray) -> pa.RecordBatch:
            nonlocal number
            number += 1
            return pa.RecordBatch.from_arrays([pa.array([number], pa.int64()), *(pa.array([part.tobytes()], pa.binary()) for part in (own[0], own[1], own[2:]))], ["number", "codes", "weights", "more"])

        for batch in batches:
            codes, *ws = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
            held = np.concatenate([held, np.stack([codes, *(np.nan_to_num(w.astype(np.float64)).view(np.int64) for w in ws)])], axis=1)
            while held.shape[1] >= CHUNK:
                yield block(held[:, :CHUNK])
                held = held[:, CHUNK:]
        if held.shape[1]:
            yield block(held)

    blocks = rows.select("_code", *(f"_w{i}" for i in range(len(weights)))).mapInArrow(pack, "number long, codes binary, weights binary, more binary")
    # Partitions follow the order, and so do the blocks of each.
    return blocks.select((F.spark_partition_id().cast("long") * (1 << 40) + F.col("number")).alias("at"), "codes", "weights", "more")


def packed_streams(blocks: DataFrame, k: int, runs: int, seed: object = 0, deal: bool = False, secondary: Sequence[str] = ()) -> DataFrame:
    """A stream for each ``server`` through ``runs`` reservoirs, from rows (server, at, codes, weights) of many points each: keys as 64-bit and weights as double numbers, ``at`` the order of rows.
    With ``secondary`` weights, ``more`` has them one after the other.

    All runs of a server advance in one task, unless ``deal`` gives each task a copy of the points for some of them: worth it where most points are of keys that are held.
    Such points are taken in one by one, in the JVM where that is possible."""

    def dealt(size: int) -> DataFrame:
        rows = blocks.select(F.col("server").alias(NODE), F.explode(F.sequence(F.lit(0), F.lit((runs - 1) // size))).alias(_BLOCK), "at", "codes", "weights", *(["more"] if secondary else []))
        return rows.repartition(NODE, _BLOCK).sortWithinPartitions(NODE, _BLOCK, "at").drop("at")

    if deal and not secondary:
        fields = [(NODE, StringType()), (RUN, IntegerType()), ("code", LongType()), (ADJUSTED, DoubleType()), (LARGE, BooleanType()), (TAU, DoubleType())]
        found = jvm.streams(dealt(RUNS_IN_JVM), k, runs, RUNS_IN_JVM, (seed, 0), StructType([StructField(*f) for f in fields]))
        if found is not None:
            return found
    size = RUNS_PER_TASK if deal else runs
    rows = dealt(size)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now: tuple[str, int] | None = None
        held: list[SkipReservoir] = []
        pending: list[tuple[np.ndarray, ...]] = []
        filled = 0

        def take_in(least: int) -> None:
            nonlocal filled
            if filled < least or not filled:
                return
            parts = [np.concatenate(part, axis=-1) for part in zip(*pending)]
            pending.clear()
            while filled >= max(least, 1):
                chunk = Chunk(*(part[..., :LONG_CHUNK] for part in parts))
                for s in held:
                    s.take(chunk)
                parts = [part[..., LONG_CHUNK:] for part in parts]
                filled = len(parts[0])
            if filled:
                pending.append(tuple(parts))

        def emit() -> Iterator[pa.RecordBatch]:
            node, block = now
            for r, s in enumerate(held, block * size):
                items = s.items()
                if items:
                    keys, weights, large = zip(*items)
                    more = zip(*(s.secondary(key, adjusted) for key, adjusted, _ in items)) if secondary else ()
                    n = len(items)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([node] * n, pa.string()), pa.array([r] * n, pa.int32()), pa.array(keys, pa.int64()), pa.array(weights, pa.float64()), *(pa.array(c, pa.float64()) for c in more), pa.array(large, pa.bool_()), pa.array([s.tau] * n, pa.float64())],
                        [NODE, RUN, "code", ADJUSTED, *secondary, LARGE, TAU],
                    )

        for batch in batches:
            for node, block, *own in zip(*batch.columns):
                at = (node.as_py(), block.as_py())
                if at != now:
                    if now is not None:
                        take_in(0)
                        yield from emit()
                    now = at
                    held = [SkipReservoir(k, seeded((seed, 0), r, at[0]), len(secondary)) for r in range(at[1] * size, min(runs, (at[1] + 1) * size))]
                ids, w, *more = (np.frombuffer(x.as_buffer(), kind).copy() for x, kind in zip(own, (np.int64, np.float64, np.float64)))
                pending.append((ids, w, *(x.reshape(len(secondary), -1) for x in more)))
                filled += len(ids)
                take_in(LONG_CHUNK)
        if now is not None:
            take_in(0)
            yield from emit()

    return rows.mapInArrow(run, f"{NODE} string, {RUN} int, code long, {ADJUSTED} double, {''.join(f'`{c}` double, ' for c in secondary)}{LARGE} boolean, {TAU} double")


def server_summary(
    points: DataFrame, keys: Sequence[str], server: str, k: int, *, local_mode: str = "aggregate", k_leaf: int | None = None, order: Sequence[str] = (), merged: bool = True, **options
) -> DataFrame:
    """Each server summarizes its own points; a collector merges the summaries and reduces to k.

    ``local_mode``: 'aggregate' adds up a server's points before sampling, 'stream' takes them in ``order``."""
    if local_mode not in ("aggregate", "stream"):
        raise ValueError("local_mode must be 'aggregate' or 'stream'")
    local = leaf_summaries(points, keys, k_leaf or k, node=server, order=order, pre_aggregate=local_mode == "aggregate", **options)
    return reduce_level(local, F.lit("root"), keys, k, secondary=options.get("secondary", ()), seed=options.get("seed", 0), merged=merged)


def run_tree(
    points: DataFrame, keys: Sequence[str], leaf: str, tree: FlowTree, *, order: Sequence[str] = (), keep_all: bool = False, parent_of: Callable[[str], str | None] | None = None, **options
) -> DataFrame:
    """Summaries of a whole tree, bottom up: the root's, or every node's with ``keep_all``.

    ``leaf`` names the leaf a point arrives at. One shuffle of at most fan-in x capacity rows for each node and level, and one run of
    the kernel for each level: a level whose rows go to several later ones is written once. ``parent_of`` may choose parents by rule; without it they are the tree's."""
    spark = points.sparkSession
    secondary, seed = options.get("secondary", ()), options.get("seed", 0)
    if parent_of is not None:
        tree = FlowTree({n: parent_of(n) for n in tree.parent}, tree.capacity, tree.scheme)
    levels = tree.levels()
    height = {n: h for h, nodes in enumerate(levels) for n in nodes}
    done: list[DataFrame] = []
    for h, nodes in enumerate(levels):
        if h == 0:
            now = leaf_summaries(points, keys, tree.capacity, node=leaf, order=order, scheme=tree.scheme or "", **options)
        else:
            ready = None
            for g in range(h):
                # One row for each edge between the two levels: bounded by the tree.
                edges = [(n, tree.parent[n]) for n in levels[g] if tree.parent[n] is not None and height[tree.parent[n]] == h]
                if edges:
                    up = F.broadcast(spark.createDataFrame(edges, f"{NODE} string, _parent string"))
                    part = done[g].join(up, NODE)
                    ready = part if ready is None else ready.unionByName(part)
            now = reduce_level(ready.drop(NODE), F.col("_parent"), keys, tree.capacity, secondary=secondary, seed=seed, level=h, scheme=tree.scheme)
        later = {height[tree.parent[n]] for n in nodes if tree.parent[n] is not None}
        done.append(materialize(now, f"level{h}") if len(later) + keep_all > 1 else now)
    if keep_all:
        out = done[0]
        for d in done[1:]:
            out = out.unionByName(d)
        return out
    root = next(n for n, p in tree.parent.items() if p is None)
    return done[-1].where(F.col(NODE) == root)


def multi_stream_summary(
    points: DataFrame, keys: Sequence[str], stream: str, order: Sequence[str], k_local: int, k_edge: int, k: int, fanin: int = 4, tree: FlowTree | None = None, **options
) -> DataFrame:
    """Many streams, each kept at ``k_local``, sent on at ``k_edge`` through a communication tree, k at its root.

    ``tree`` may be any tree whose leaves are the streams; its shape is kept, and its inner capacities are those of its edges. Without it a balanced one is made."""
    if tree is None:
        streams = sorted(str(r[0]) for r in points.select(stream).distinct().collect())  # one name for each stream
        if not streams:
            return leaf_summaries(points, keys, k, node=stream, order=order, **options)
        tree = FlowTree.balanced(streams, fanin, [k_local, k_edge])
        root = next(n for n, p in tree.parent.items() if p is None)
        tree.capacity[root] = k
    else:
        root = next(n for n, p in tree.parent.items() if p is None)
        leaves = {*tree.parent} - {*tree.parent.values()}
        tree = FlowTree(tree.parent, {**tree.capacity, **dict.fromkeys(leaves, k_local), root: k}, tree.scheme)
    return run_tree(points, keys, stream, tree, order=order, **options)


def parallel_summary(points: DataFrame, keys: Sequence[str], k: int, *, k_leaf: int | None = None, fanin: int = 32, leaves: int | None = None, **options) -> DataFrame:
    """Workers summarize the partitions they read, without a shuffle; levels of ``fanin`` combine them.

    Leaves should hold at least 20 x k_leaf rows (``spark.sql.files.maxPartitionBytes``), or their summaries are as large as their input."""
    rows = points.coalesce(leaves) if leaves else points
    n = rows.rdd.getNumPartitions() if leaves is None else leaves
    local = leaf_summaries(rows, keys, k_leaf or k, **options)
    level = 1
    secondary, seed = options.get("secondary", ()), options.get("seed", 0)
    while n > 1:
        n = -(-n // fanin)
        local = reduce_level(local, F.floor(F.col(NODE).cast("int") / fanin) if n > 1 else F.lit("0"), keys, (k_leaf or k) if n > 1 else k, secondary=secondary, seed=seed, level=level)
        level += 1
    return local if level > 1 else reduce_level(local, F.lit("0"), keys, k, secondary=secondary, seed=seed)


def merge_adaptively(summaries: Sequence[DataFrame], keys: Sequence[str], k: int, *, secondary: Sequence[str] = (), seed: object = 0) -> DataFrame:
    """A tree whose shape depends on the data: the two summaries with the fewest rows are merged next (sizes are counted)."""
    pool = [(s.count(), i, s) for i, s in enumerate(summaries)]
    given, level = len(pool), 1
    while len(pool) > 1:
        pool.sort(key=lambda x: x[:2])
        (_, i, a), (_, j, b), *rest = pool
        got = materialize(reduce_level(a.unionByName(b), F.lit(f"m{level}"), keys, k, secondary=secondary, seed=seed, level=level), "merged")
        pool = [*rest, (got.count(), given + level, got)]
        discard(*(x for n, x in ((i, a), (j, b)) if n >= given))
        level += 1
    return pool[0][2]


def signed_summary(points: DataFrame, keys: Sequence[str], k: int, *, mode: str = "split", signed: str = "signed_weight", order: Sequence[str] = (), runs: int = 1, seed: object = 0) -> DataFrame:
    """Net weights of points of either sign.

    'split': separate summaries of the positive and the negative points, the estimate is their difference (unbiased).
    'reset': one reservoir of net weights, reset to their absolute values before each drop (a heuristic)."""
    if mode == "split":
        plus = points.where(F.col(signed) > 0).withColumn("_w", F.col(signed).cast("double"))
        minus = points.where(F.col(signed) < 0).withColumn("_w", -F.col(signed).cast("double"))
        parts = [
            leaf_summaries(p.withColumn(NODE, F.lit(name)), keys, k, node=NODE, order=order, weight="_w", runs=runs, seed=(seed, name)).withColumn(ADJUSTED, F.lit(sign) * F.col(ADJUSTED))
            for p, name, sign in ((plus, "plus", 1.0), (minus, "minus", -1.0))
        ]
        return parts[0].unionByName(parts[1]).groupBy(RUN, *keys).agg(F.sum(ADJUSTED).alias(ADJUSTED))
    if mode != "reset":
        raise ValueError("mode must be 'split' or 'reset'")
    from subsetsum.kernels.reservoir import SignedReservoir

    fields = ", ".join(f"`{c}` {points.schema[c].dataType.simpleString()}" for c in keys)
    schema = f"`{RUN}` int, {fields}, `{ADJUSTED}` double"
    if order and len(keys) == 1 and isinstance(points.schema[keys[0]].dataType, WHOLE):
        # Points without a key are a key of their own, told by a further column.
        kind = points.schema[keys[0]].dataType
        flagged = points.withColumn("_null", F.col(keys[0]).isNull().cast("double")).withColumn(keys[0], F.coalesce(keys[0], F.lit(0).cast(kind)))
        blocks = ordered_blocks(flagged, keys[0], (signed, "_null"), [*order, "_null"])

        def blocked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = [SignedReservoir(k, seeded(seed, "signed", r)) for r in range(runs)]
            for batch in batches:
                for own in zip(*batch.columns):
                    ids, w, null = (np.frombuffer(x.as_buffer(), form) for x, form in zip(own, (np.int64, np.float64, np.float64)))
                    codes = ids.tolist()
                    for i in np.flatnonzero(null).tolist():
                        codes[i] = None
                    taken = list(zip(codes, w.tolist()))
                    for s in held:
                        s.extend(taken)
            got = [(r, key, w) for r, s in enumerate(held) for key, w, _ in s.items()]
            if got:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*got), (pa.int32(), pa.int64(), pa.float64()))], [RUN, "code", ADJUSTED])

        found = blocks.repartition(1).sortWithinPartitions("at").drop("at").mapInArrow(blocked, f"`{RUN}` int, code long, `{ADJUSTED}` double")
        return found.select(RUN, F.col("code").cast(kind).alias(keys[0]), ADJUSTED)
    rows = points.select(*keys, signed, *[c for c in order if c not in (*keys, signed)])
    rows = rows.coalesce(1).sortWithinPartitions(*order) if order else rows.coalesce(1)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [SignedReservoir(k, seeded(seed, "signed", r)) for r in range(runs)]
        kinds = None
        for batch in batches:
            kinds = [batch.schema.field(c).type for c in keys]
            rows = list(zip(zip(*(batch.column(c).to_pylist() for c in keys)), batch.column(signed).cast(pa.float64()).to_pylist()))
            for s in held:
                s.extend(rows)
        if kinds is not None:
            got = [(r, *key, w) for r, s in enumerate(held) for key, w, _ in s.items()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*got) if got else [[]] * (len(keys) + 2), [pa.int32(), *kinds, pa.float64()])], [RUN, *keys, ADJUSTED])

    return rows.select(*keys, signed).mapInArrow(kernel, schema)


def seconds(points: DataFrame, at: str) -> Column:
    """A time or number column as a number; times without a zone are those of the session's."""
    kind = points.schema[at].dataType.simpleString()
    return (F.col(at).cast("timestamp") if kind == "timestamp_ntz" else F.col(at)).cast("double")


def export_expired(points: DataFrame, keys: Sequence[str], k: int, timeout: float, at: str, *, node: str | None = None, weight: str = "weight", seed: object = 0) -> DataFrame:
    """Keys idle for over ``timeout`` (in units of ``at``) leave a node's summary with their adjusted weight.

    Returns node, keys, adjusted, last_at and ``resident`` (true for what is still held at the end); together unbiased, with the total kept."""
    from subsetsum.kernels.reservoir import ExpiringReservoir

    rows = points.withColumn(NODE, F.col(node).cast("string") if node else F.lit("stream")).select(NODE, *keys, weight, seconds(points, at).alias("_at"))
    rows = rows.repartition(NODE).sortWithinPartitions(NODE, "_at", *keys, weight)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held, out, kinds = None, None, [], None

        def flush(final: bool) -> pa.RecordBatch | None:
            if final and held is not None:
                out.extend((now, *key, a, held.seen.get(key), True) for key, a, _ in held.inner.items())
            if not out:
                return None
            batch = pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), [pa.string(), *kinds, pa.float64(), pa.float64(), pa.bool_()])], [NODE, *keys, ADJUSTED, "last_at", "resident"])
            out.clear()
            return batch

        for batch in batches:
            kinds = [batch.schema.field(c).type for c in keys]
            for own, *key, w, t in zip(*(batch.column(c).to_pylist() for c in (NODE, *keys)), batch.column(weight).cast(pa.float64()).to_pylist(), batch.column("_at").to_pylist()):
                if own != now:
                    if (got := flush(True)) is not None:
                        yield got
                    now, held = own, ExpiringReservoir(k, seeded(seed, "expire", own), timeout)
                out.extend((now, *x, a, last, False) for x, a, last in held.add(tuple(key), w, t))
            if len(out) > 10_000 and (got := flush(False)) is not None:
                yield got
        if (got := flush(True)) is not None:
            yield got

    fields = ", ".join(f"`{c}` {points.schema[c].dataType.simpleString()}" for c in keys)
    return rows.mapInArrow(kernel, f"`{NODE}` string, {fields}, `{ADJUSTED}` double, last_at double, resident boolean")
