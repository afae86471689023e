"""Language identification by string kernels (operator 10).

A text is the set of its character n-grams of every length from 1 to ``max_n`` (blended spectrum, presence only); the
kernel of two texts is the size of the sets' intersection over the geometric mean of their sizes. Nyström landmarks
turn the kernel into features, one-versus-rest kernel ridge regression is fitted on them, and as a presence kernel is
a product of indicator vectors, landmarks and weights fold into one matrix (n-gram slots x languages): a batch of
texts is scored by one matrix product.

N-grams are hashed to ``SLOTS`` slots, so a set is a bitmap of fixed size. A long text is scored slice by slice, so that
no set fills up; neither training nor scoring keeps more of a text than a bitmap for each slice.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from subsetsum.llm.common import discard, fresh, give_back, map_batches, materialize, text_slices, unit_hash

SLOTS = 1 << 16
UNKNOWN = "und"
#: Documents whose crc32(doc_id as text) mod 4 is this are never learned from.
HELD_OUT = 2
_ROWS = 64
#: Characters of a slice.
PART = 1 << 14


def slots(text: str, max_n: int) -> np.ndarray:
    """Presence of hashed n-grams (lower-cased, white space runs as one blank): a vector of SLOTS bytes."""
    flags = np.zeros(SLOTS, np.uint8)
    for part in text_slices(text):
        codes = np.frombuffer(f" {' '.join(part.lower().split())} ".encode("utf-32-le", "surrogatepass"), np.uint32)
        h = np.zeros(len(codes), np.uint32)
        for n in range(1, max_n + 1):
            if len(codes) < n:
                break
            h = (h[: len(codes) - n + 1] + codes[n - 1 :]) * np.uint32(0x9E3779B1)
            h ^= h >> np.uint32(15)
            flags[(h * np.uint32(0x85EBCA6B) + np.uint32(n)) >> np.uint32(16)] = 1
    return flags


@dataclass(frozen=True)
class LanguageModel:
    """Languages and the folded matrix; ``max_n`` must be that of training."""

    languages: list[str]
    matrix: np.ndarray  # SLOTS x languages, float32
    max_n: int

    def scores(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        """Language and score (0 to 1) of each text; ``und`` with score 0 for null and for texts without letters.

        A text longer than a slice is the mean of its slices, each weighing as much as its size: sets of slots don't fill up, however long it is."""
        usable = [t is not None and bool(self.languages) and has_letters(t) for t in texts]
        owners: list[int] = []
        weights: list[int] = []
        values = np.zeros((len(texts), max(1, len(self.languages))))
        held: list[np.ndarray] = []

        def score_held() -> None:
            if held:
                flags = np.stack(held).astype(np.float32)
                out = flags @ self.matrix / np.sqrt(np.maximum(flags.sum(axis=1), 1))[:, None]
                np.add.at(values, owners[-len(held) :], out * np.array(weights[-len(held) :])[:, None])
                held.clear()

        for i, text in enumerate(texts):
            if usable[i]:
                for part in text_slices(text, PART):
                    owners.append(i)
                    weights.append(len(part))
                    held.append(slots(part, self.max_n))
                    if len(held) == _ROWS:
                        score_held()
        score_held()
        values /= np.maximum(np.bincount(owners, weights, len(texts)), 1)[:, None]
        share = 1 / np.exp(6 * (values - values.max(axis=1, keepdims=True))).sum(axis=1)
        best = values.argmax(axis=1)
        return [self.languages[b] if u else UNKNOWN for b, u in zip(best, usable)], [float(v) if u else 0.0 for v, u in zip(share, usable)]


def has_letters(text: str) -> bool:
    return any(c.isalpha() for c in text)


def training_part(docs: DataFrame) -> Column:
    """True for documents that may be learned from; a null doc_id is hashed as the text 'null'."""
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("null")).cast("binary")) % 4 != HELD_OUT


def training_rows(docs: DataFrame, per_language: int, max_n: int) -> DataFrame:
    """``(lang, bits)`` of about ``per_language`` labelled documents of each language, taken by hash of doc_id: SLOTS / 8 bytes each.

    Of a text longer than a slice the slice is taken that a hash of the text names, so that all rows are sets of like size.
    """
    labelled = docs.where(training_part(docs) & F.col("lang").isNotNull() & F.col("text").isNotNull())
    counts = labelled.groupBy("lang").agg(F.count("*").alias("n"))
    share = F.least(F.lit(1.0), per_language / F.col("n"))
    chosen = labelled.join(F.broadcast(counts), "lang").where(unit_hash("doc_id", seed=10) < share).select("text", "lang")

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        rows = []
        for t, lang in zip(batch.column("text"), batch.column("lang").to_pylist()):
            text = t.as_py()
            parts = [p for p in text_slices(text, PART) if has_letters(p)]
            if parts:
                flags = slots(parts[zlib.crc32(text.encode("utf-8", "surrogatepass")) % len(parts)], max_n)
                rows.append((lang, np.packbits(flags).tobytes()))
        return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.string()), pa.array([r[1] for r in rows], pa.binary())], ["lang", "bits"])

    return map_batches(chosen, kernel, "lang string, bits binary")


def presence(blobs: list[bytes]) -> np.ndarray:
    """One row of SLOTS zeros and ones for each bitmap."""
    return np.unpackbits(np.frombuffer(b"".join(blobs), np.uint8).reshape(len(blobs), -1), axis=1).astype(np.float32)


def fit(docs: DataFrame, per_language: int = 192, landmarks: int = 160, ridge: float = 0.5, max_n: int = 4, parts: int = 8) -> LanguageModel:
    """Fit on a bounded sample of labelled rows (``training_rows``); every label is learned.

    Landmarks are taken language by language in turn, at least two of each. The sums of the normal equations are made in ``parts`` tasks; the
    driver receives the landmarks' bitmaps (8 KB each), never a text, and ``parts`` matrices of landmarks x (landmarks + languages): what it holds depends on the number
    of languages alone, as does the folded matrix (256 KB a language).
    """
    sample = materialize(training_rows(docs.select("doc_id", "text", "lang"), per_language, max_n).withColumn("tie", F.crc32("bits")), "languages")
    found = {r["lang"]: r["n"] for r in sample.groupBy("lang").agg(F.count("*").alias("n")).collect()}  # one row for each language
    languages = sorted(found)
    if not languages:
        discard(sample)
        return LanguageModel([], np.zeros((SLOTS, 0), np.float32), max_n)
    wanted = max(landmarks, 2 * len(languages))
    turn = Window.partitionBy("lang").orderBy("tie", "bits")
    first = sample.withColumn("turn", F.row_number().over(turn)).where(F.col("turn") <= wanted).orderBy("turn", "lang").limit(wanted).collect()
    marks = [bytes(r["bits"]) for r in first]
    x = presence(marks)
    gram = (x @ x.T).astype(np.float64)
    size = np.sqrt(np.maximum(np.diag(gram), 1))
    value, vector = np.linalg.eigh(gram / size[:, None] / size[None, :])
    keep = value > 1e-6 * value.max()
    root = vector[:, keep] / np.sqrt(value[keep])
    total = sum(found.values())
    # Each language weighs the same, whatever its share of the sample.
    weight = {lang: total / len(languages) / n for lang, n in found.items()}
    shared = sample.sparkSession.sparkContext.broadcast((marks, size, root))

    def sums(batches):
        give_back()
        stones, sizes, lift = shared.value
        stones = presence(stones)
        left = np.zeros((lift.shape[1], lift.shape[1]))
        right = np.zeros((len(languages), lift.shape[1]))
        place = {lang: i for i, lang in enumerate(languages)}
        for batch in batches:
            for at in range(0, batch.num_rows, _ROWS):
                rows = batch.slice(at, _ROWS)
                own = presence(rows.column("bits").to_pylist())
                both = (own @ stones.T).astype(np.float64)
                features = both / np.sqrt(np.maximum(own.sum(axis=1), 1))[:, None] / sizes[None, :] @ lift
                langs = rows.column("lang").to_pylist()
                weighted = features * np.array([weight[lang] for lang in langs])[:, None]
                left += features.T @ weighted
                np.add.at(right, [place[lang] for lang in langs], weighted)
        yield pa.RecordBatch.from_arrays([pa.array([left.tobytes()], pa.binary()), pa.array([right.tobytes()], pa.binary())], ["left", "right"])
        del stones
        give_back()

    dealt = sample.select("lang", "bits").repartition(parts, "bits").mapInArrow(sums, "left binary, right binary").collect()
    n = root.shape[1]
    left = sum((np.frombuffer(r["left"]).reshape(n, n) for r in dealt), ridge * np.eye(n))
    right = sum((np.frombuffer(r["right"]).reshape(len(languages), n) for r in dealt), np.zeros((len(languages), n)))
    # Targets are 1 for a row's own language and -1 for the others.
    beta = np.linalg.solve(left, (2 * right - right.sum(axis=0)).T)
    matrix = (x.T.astype(np.float64) @ ((root @ beta) / size[:, None])).astype(np.float32)
    discard(sample)
    give_back()
    return LanguageModel(languages, matrix, max_n)


def predict(docs: DataFrame, model: LanguageModel, language: str = "lang_pred", score: str = "score") -> DataFrame:
    """All columns of ``docs`` but those named ``language`` and ``score``, which are added."""
    names = [c for c in docs.columns if c not in (language, score)]
    shared = docs.sparkSession.sparkContext.broadcast(model)  # SLOTS floats for each language

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        langs, values = shared.value.scores(batch.column("text").to_pylist())
        return pa.RecordBatch.from_arrays([*(batch.column(n) for n in names), pa.array(langs, pa.string()), pa.array(values, pa.float64())], [*names, language, score])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*names).schema)
    return map_batches(docs.select(*names), kernel, f"{fields}, `{language}` string, `{score}` double")


def identify(docs: DataFrame, **options) -> DataFrame:
    """Fit on the labelled part of ``docs(doc_id, text, lang)`` and predict every row.

    Returns doc_id, held_out, lang_pred, score. Only the text is an input of a prediction. Null text and texts without
    letters give ``und`` and 0; without any labelled document all rows do. Repeated rows give repeated rows, an empty
    table an empty result; other columns are ignored; texts of any length are read whole.
    """
    model = fit(docs.select("doc_id", "text", "lang"), **options)
    out = predict(docs.select("doc_id", "text"), model)
    return out.select("doc_id", (~training_part(out)).alias("held_out"), "lang_pred", "score")


def known_language(docs: DataFrame, **options) -> DataFrame:
    """The rows of ``docs`` whose language can be told: those without text or letters go, all others stay as they are.

    Without any labelled document to learn from, letters alone decide. All columns keep their values, whatever their names;
    a null doc_id or lang keeps no row from staying, repeated rows stay repeated, an empty table gives an empty one; long texts are read whole.
    """
    model = fit(docs.select("doc_id", "text", "lang"), **options)
    if model.languages:
        told, score = fresh(docs.columns, "lang_pred"), fresh(docs.columns, "score")
        return predict(docs, model, told, score).where(F.col(told) != UNKNOWN).select(*docs.columns)

    def kernel(batch: pa.RecordBatch) -> pa.RecordBatch:
        return batch.filter(pa.array([t is not None and has_letters(t) for t in batch.column("text").to_pylist()], pa.bool_()))

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema)
    return map_batches(docs, kernel, fields)
