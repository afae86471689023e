"""Near-duplicate lines by a segment-partition edit join (operator 9).

Lines within ``edits`` insertions, deletions or replacements of each other form classes; the first line of a class
stays, the others go. A line is cut into ``edits + 1`` even segments. Of two lines that near, one has a segment that
occurs unchanged in the other, at one of few places that follow from both lengths: a line publishes its own segments
and probes, for each length a partner may have, the substrings at those places. Substrings are compared by rolling hashes,
worked out for a whole batch of lines at once; candidates are verified by banded bit-parallel edit distance.

With ``every_length``, lines shorter than ``min_chars`` take part too, with fewer edits the shorter they are, down to exact
repeats; two lines are as near as the shorter of them must be.
"""

from __future__ import annotations

from functools import cache, lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subsetsum.llm.common import SLICE_CHARS, discard, fresh, give_back, map_batches, materialize, release_others
from subsetsum.llm.linking import key_counts, linked_components, list_rows, sifted

EDITS = 2
MIN_CHARS = 24
BAGS = 16
_BASE = 0x2545F4914F6CDD1D
_INVERSE = pow(_BASE, -1, 1 << 64)
_MIX = np.uint64(0x9E3779B97F4A7C15)


@cache
def probe_plan(edits: int) -> list[tuple[int, int, int]]:
    """``(shorter, segment, shift)``: partner shorter by so much, its segment of that number, place of the substring
    against the segment's own start. The first ``edits + 1`` are the line's own segments."""
    own = [(0, i, 0) for i in range(edits + 1)]
    more = []
    for d in range(edits + 1):
        for i in range(edits + 1):
            # Edits left of the segment are at most i, right of it at most edits - i.
            low = max(-i, d - (edits - i))
            high = min(i, d + (edits - i))
            more += [(d, i, s) for s in range(low, high + 1)]
    return own + [p for p in more if p not in own]


@lru_cache(8)
def _powers(base: int, n: int) -> np.ndarray:
    out = np.empty(n, np.uint64)
    out[0] = 1
    out[1:] = np.uint64(base)
    return np.multiply.accumulate(out)


def edit_bound(size: int, edits: int, min_chars: int) -> int:
    """Edits that a line of this length allows: all from ``min_chars`` on, below that in proportion."""
    return min(edits, size * edits // min_chars)


@lru_cache(1024)
def line_plan(size: int, edits: int, min_chars: int) -> tuple[tuple[int, int, int, int], ...]:
    """``(edits, shorter, segment, shift)``: the probe plan of a line of this length, and what it probes of shorter partners with fewer edits."""
    own = edit_bound(size, edits, min_chars)
    plan = [(own, *p) for p in probe_plan(own)] if own else []
    for d in range(1, own + 1):
        bound = edit_bound(size - d, edits, min_chars)
        if d <= bound < own:
            plan += [(bound, *p) for p in probe_plan(bound) if p[0] == d]
    return tuple(plan)


def line_keys(lines: list[str], edits: int, plan: tuple[tuple[int, int, int, int], ...] | None = None) -> np.ndarray:
    """One row for each line (all longer than edits + 1): keys of its own segments, then of the substrings it probes; or those of ``plan``."""
    if plan is None:
        plan = tuple((edits, *p) for p in probe_plan(edits))
    sizes = np.fromiter(map(len, lines), np.int64, len(lines))
    codes = np.frombuffer("".join(lines).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64) + np.uint64(1)
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    room = 1 << max(16, int(len(codes)).bit_length())
    rolled = np.concatenate([np.zeros(1, np.uint64), np.cumsum(codes * _powers(_BASE, room)[: len(codes)], dtype=np.uint64)])
    back = _powers(_INVERSE, room)
    out = np.empty((len(lines), len(plan)), np.int64)
    for k, (bound, shorter, i, shift) in enumerate(plan):
        parts = bound + 1
        size = sizes - shorter
        base, extra = size // parts, size % parts
        # The last segments are one longer where the length is no multiple.
        first = i * base + np.maximum(0, i - (parts - extra))
        length = base + (i >= parts - extra)
        at = starts + first + shift
        h = (rolled[at + length] - rolled[at]) * back[at]
        h = (h ^ (h >> np.uint64(32))) * _MIX + (size * parts + i).astype(np.uint64)
        out[:, k] = ((h ^ (h >> np.uint64(29))) * _MIX).view(np.int64)
    return out


def bags(lines: list[str]) -> np.ndarray:
    """For each line, how many characters fall to each of BAGS classes, modulo 128; one edit changes two of them by one at most."""
    codes = np.frombuffer("".join(lines).encode("utf-32-le", "surrogatepass"), np.uint32)
    rows = np.repeat(np.arange(len(lines)) * BAGS, np.fromiter(map(len, lines), np.int64, len(lines)))
    n = np.bincount(rows + ((codes * np.uint32(0x9E3779B1)) >> np.uint32(28)), minlength=BAGS * len(lines))
    return (n & 127).astype(np.int8)


def within(a: str, b: str, edits: int) -> bool:
    """Whether the edit distance is at most ``edits``: ends that agree are set aside, then a band of bit vectors moves down the diagonal."""
    if a == b:
        return True
    if abs(len(a) - len(b)) > edits:
        return False
    n = min(len(a), len(b))
    i = next((k for k in range(n) if a[k] != b[k]), n)
    a, b = a[i:], b[i:]
    n = min(len(a), len(b))
    j = next((k for k in range(1, n + 1) if a[-k] != b[-k]), n + 1) - 1
    if j:
        a, b = a[:-j], b[:-j]
    if not a or not b:
        return max(len(a), len(b)) <= edits
    # Vertical differences of the band of rows around the diagonal, one column at a time.
    width = 2 * edits + 1
    full = (1 << width) - 1
    place: dict[str, int] = {}
    for k, c in enumerate(a):
        place[c] = place.get(c, 0) | 1 << (k + edits)
    plus, minus, score = full & ~((1 << edits) - 1), 0, min(edits, len(a))
    # The band of column k has rows k - edits to k + edits; ``score`` is the value at its lowest row, later at the last row.
    last = len(a) - 1
    for k, c in enumerate(b):
        match = (place.get(c, 0) >> k) & full
        zero = ((((match & plus) + plus) ^ plus) | match | minus) & full
        right_plus = minus | (full & ~(zero | plus))
        right_minus = zero & plus
        down = zero >> 1
        plus = (right_minus | (full & ~(down | right_plus))) & full
        minus = down & right_plus
        if k + edits <= last:
            score += not (zero >> (width - 1)) & 1
        else:
            bit = last - k + edits
            if bit < 0:
                return False
            score += ((right_plus >> bit) & 1) - ((right_minus >> bit) & 1)
    return score <= edits


def split_lines(text: str) -> list[str]:
    return text.split("\n")


def describe_lines(docs: DataFrame, edits: int, min_chars: int, every_length: bool = False) -> DataFrame:
    """``(doc_id, line, digest, size, bags, keys)`` of every line that has ``min_chars`` characters (or any) without outer white space."""
    least = 1 if every_length else min_chars
    names = ["doc_id", "line", "digest", "size", "bags", "keys"]

    def rows(ids: list[int | None], numbers: list[int], lines: list[str], plan: tuple) -> pa.RecordBatch:
        keys = line_keys(lines, edits, plan) if plan else np.zeros((len(lines), 0), np.int64)
        width = keys.shape[1]
        cols = [
            pa.array(ids, pa.int64()),
            pa.array(numbers, pa.int64()),
            pa.array([xxhash.xxh128_digest(x.encode("utf-8", "surrogatepass")) for x in lines], pa.binary()),
            pa.array(list(map(len, lines)), pa.int32()),
            pa.ListArray.from_arrays(pa.array(np.arange(0, BAGS * len(lines) + 1, BAGS, dtype=np.int32)), pa.array(bags(lines))),
            pa.ListArray.from_arrays(pa.array(np.arange(len(lines) + 1, dtype=np.int32) * np.int32(width)), pa.array(keys.reshape(-1))),
        ]
        return pa.RecordBatch.from_arrays(cols, names)

    def by_plan(groups: dict[tuple, tuple[list, list, list]]):
        for plan, (ids, numbers, lines) in groups.items():
            yield rows(ids, numbers, lines, plan)

    def run(batches):
        release_others()
        for batch in batches:
            groups, size = {}, 0
            for doc, value in zip(batch.column("doc_id").to_pylist(), batch.column("text")):
                for k, line in enumerate(split_lines(value.as_py() or "")):
                    line = line.strip()
                    if len(line) >= least:
                        # Lines longer than min_chars + edits have one plan.
                        plan = line_plan(min(len(line), min_chars + edits), edits, min_chars)
                        ids, numbers, lines = groups.setdefault(plan, ([], [], []))
                        ids.append(doc)
                        numbers.append(k)
                        lines.append(line)
                        size += len(line)
                    if size > SLICE_CHARS // 4:
                        yield from by_plan(groups)
                        groups, size = {}, 0
            yield from by_plan(groups)
        give_back()

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, line long, digest binary, size int, bags array<tinyint>, keys array<long>")


def line_classes(docs: DataFrame, edits: int = EDITS, min_chars: int = MIN_CHARS, every_length: bool = False) -> tuple[DataFrame, DataFrame]:
    """Every line with its class: ``(doc_id, line, digest)`` and ``(digest, class_id, first_doc, first_line)``.

    Classes are the components of lines within ``edits`` of each other, or fewer if the shorter line has less than ``min_chars``. Ids of distinct lines are dealt once, in a
    written table; the class has the place of its first line, by doc_id (null last) and line number.
    """
    if min_chars <= 2 * edits + 1:
        raise ValueError("min_chars must exceed 2 * edits + 1")
    lines = materialize(describe_lines(docs, edits, min_chars, every_length), "lines")
    place = F.min(F.struct(F.col("doc_id").isNull().alias("no_doc"), "doc_id", "line")).alias("place")
    distinct = lines.groupBy("digest").agg(place, F.first("size").alias("size"), F.first("bags").alias("bags"), F.first("keys").alias("keys"))
    distinct = materialize(distinct.withColumn("id", F.monotonically_increasing_id()), "distinct")
    # Only distinct lines need their keys from here on: where each line stands is kept without them, before the keys are shuffled.
    described, lines = lines, materialize(lines.select("doc_id", "line", "digest"), "places")
    discard(described)
    # Lines with fewer edits have fewer segments of their own; that a probe of theirs counts as one only keeps more keys.
    keys = key_counts(distinct.select("id", "keys"), own=edits + 1)
    pairs = keys.where("n = 2").select(F.col("head").alias("a"), F.col("last").alias("b"))
    rows = materialize(sifted(distinct, keys.where("n > 2")).join(keys.where("n > 2").select("key").hint("merge"), "key", "left_semi").select("id", "key"), "rows")
    used = [distinct, keys, rows]

    def fits(a: str, b: str) -> Column:
        apart = sum((F.abs(F.col(f"{a}_bags")[k].cast("int") - F.col(f"{b}_bags")[k].cast("int")) for k in range(BAGS)), F.lit(0))
        # A count that wraps around at 128 looks far away; such classes are rare and left to verification.
        wrap = F.exists(F.concat(f"{a}_bags", f"{b}_bags"), lambda x: x > 127 - 2 * edits)
        bound = F.least(F.lit(edits), F.floor(F.least(f"{a}_size", f"{b}_size") * edits / min_chars))
        return (F.abs(F.col(f"{a}_size") - F.col(f"{b}_size")) <= bound) & ((apart <= 2 * bound) | wrap)

    def texts(found: DataFrame) -> DataFrame:
        wanted = found.select(F.col("a").alias("id")).union(found.select("b")).distinct().join(distinct.select("id", "place"), "id")
        by_doc = wanted.groupBy("place.doc_id").agg(F.collect_list(F.struct("place.line", "id")).alias("wanted"))
        rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
        chosen = rows.alias("d").join(by_doc.alias("w"), F.expr("d.doc_id <=> w.doc_id")).select("d.text", "w.wanted")

        def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
            ids, out = [], []
            for value, want in zip(batch.column("text"), batch.column("wanted").to_pylist()):
                own = split_lines(value.as_py() or "")
                for w in want:
                    if w["line"] < len(own):
                        ids.append(w["id"])
                        out.append(own[w["line"]].strip())
            digests = [xxhash.xxh128_digest(x.encode("utf-8", "surrogatepass")) for x in out]
            return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(out, pa.string()), pa.array(digests, pa.binary())], ["id", "text", "digest"])

        # Where a doc_id is repeated with other texts, the digest tells the right one.
        got = map_batches(chosen, kernel, "id long, text string, digest binary")
        return got.join(distinct.select("id", "digest"), ["id", "digest"], "left_semi").dropDuplicates(["id"]).select("id", "text")

    def verify(found: DataFrame) -> DataFrame:
        found = materialize(found, "pairs")
        known = materialize(texts(found), "texts")
        used.extend((found, known))
        left = known.select(F.col("id").alias("a"), F.col("text").alias("left"))
        right = known.select(F.col("id").alias("b"), F.col("text").alias("right"))

        def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
            ok = [within(x, y, edit_bound(min(len(x), len(y)), edits, min_chars)) for x, y in zip(batch.column("left").to_pylist(), batch.column("right").to_pylist())]
            return batch.select(["a", "b"]).filter(pa.array(ok, pa.bool_()))

        return map_batches(found.join(left, "a").join(right, "b"), kernel, "a long, b long")

    comps = linked_components(pairs, list_rows(rows), distinct.select("id", "size", "bags"), fits, verify)
    placed = distinct.select("digest", "id", "place").join(comps, "id", "left").withColumn("class_id", F.coalesce("component", "id"))
    first = placed.groupBy("class_id").agg(F.min("place").alias("first"))
    classes = placed.join(first.hint("merge"), "class_id").select("digest", "class_id", F.col("first.doc_id").alias("first_doc"), F.col("first.line").alias("first_line"))
    classes = materialize(classes, "classes")
    discard(*used)
    return lines, classes


def repeated_lines(docs: DataFrame, edits: int = EDITS, min_chars: int = MIN_CHARS, every_length: bool = False) -> DataFrame:
    """``(doc_id, lines)``: numbers of the lines that are not the first of their class, for documents that have any."""
    lines, classes = line_classes(docs, edits, min_chars, every_length)
    again = lines.join(classes.hint("merge"), "digest").where("not (doc_id <=> first_doc and line = first_line)")
    return again.groupBy("doc_id").agg(F.array_sort(F.collect_set("line")).alias("lines"))


def _without(docs: DataFrame, edits: int, min_chars: int, every_length: bool) -> DataFrame:
    """``docs`` with a column (the last one) of the numbers of the lines to drop, or null."""
    doc, lines = fresh(docs.columns, "_doc"), fresh(docs.columns, "_cut")
    cut = repeated_lines(docs, edits, min_chars, every_length).select(F.col("doc_id").alias(doc), F.col("lines").alias(lines))
    return docs.join(cut, F.col("doc_id").cast("long").eqNullSafe(F.col(doc)), "left").drop(doc)


def drop_repeated_lines(docs: DataFrame, edits: int = EDITS, min_chars: int = MIN_CHARS, every_length: bool = False) -> DataFrame:
    """``docs`` without the lines that repeat an earlier one but for ``edits`` edits; all columns stay, n_chars (if there) follows.

    Lines of fewer than ``min_chars`` characters are left alone unless ``every_length`` is set; blank lines always are. A document whose text is used up by this goes;
    null, empty and blank texts stay as they are. Rows that repeat a doc_id are cut alike. An empty table gives an empty one.
    """
    cut = _without(docs, edits, min_chars, every_length)
    gone = cut.columns[-1]
    lines = F.filter(F.split("text", "\n", -1), lambda _, k: ~F.array_contains(gone, k.cast("long")))
    out = cut.withColumn("text", F.when(F.col(gone).isNull(), F.col("text")).otherwise(F.array_join(lines, "\n")))
    out = out.where(F.col(gone).isNull() | (F.trim(F.translate("text", "\n\r\t", "   ")) != ""))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(F.col(gone).isNull(), F.col("n_chars")).otherwise(F.length("text")).cast(docs.schema["n_chars"].dataType))
    return out.select(*docs.columns)


def line_report(docs: DataFrame, edits: int = EDITS, min_chars: int = MIN_CHARS, every_length: bool = False) -> DataFrame:
    """One row for each document: doc_id, n_lines, n_dropped, and kept_sha256 of the text that stays (null text: empty)."""
    cut = _without(docs.select("doc_id", "text"), edits, min_chars, every_length)
    text = F.coalesce("text", F.lit(""))
    lines = F.split(text, "\n", -1)
    kept = F.when(F.col("_cut").isNull(), text).otherwise(F.array_join(F.filter(lines, lambda _, k: ~F.array_contains("_cut", k.cast("long"))), "\n"))
    return cut.select("doc_id", F.size(lines).cast("long").alias("n_lines"), F.coalesce(F.size("_cut"), F.lit(0)).cast("long").alias("n_dropped"), F.sha2(kept.cast("binary"), 256).alias("kept_sha256"))
