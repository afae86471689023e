import math
import random
import zlib

import numpy as np
from pyspark.sql import functions as F

from subsetsum.llm.langid import LanguageModel, fit, identify, known_language, slots, training_rows


def docs_of(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def test_held_out_accuracy(spark, sf_dir):
    docs = docs_of(spark, sf_dir.replace("0.001", "0.01"))
    rows = identify(docs).join(docs.select("doc_id", "lang"), "doc_id").collect()
    assert len(rows) == docs.count()
    held = [r for r in rows if r.held_out]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in rows)
    assert sum(r.lang == r.lang_pred for r in held) / len(held) > 0.97
    assert all(0 <= r.score <= 1 for r in rows)


def test_folded_matrix_equals_kernel_ridge_regression(spark, sf_dir):
    """With every sampled row a landmark, scores are those of weighted kernel ridge regression solved from the kernel itself."""
    docs = docs_of(spark, sf_dir)
    options = {"per_language": 20, "max_n": 3}
    model = fit(docs, landmarks=100_000, ridge=0.5, **options)
    sample = training_rows(docs, **options).collect()
    sets = [set(np.flatnonzero(np.unpackbits(np.frombuffer(bytes(r.bits), np.uint8)))) for r in sample]
    langs = [r.lang for r in sample]
    assert sorted(set(langs)) == model.languages and len(sets) > 20
    kernel = lambda a, b: len(a & b) / math.sqrt(len(a) * len(b))
    gram = np.array([[kernel(a, b) for b in sets] for a in sets])
    weight = np.array([len(langs) / len(model.languages) / langs.count(x) for x in langs])
    y = np.array([[1.0 if x == own else -1.0 for x in model.languages] for own in langs])
    alpha = np.linalg.solve(gram + 0.5 * np.diag(1 / weight), y)
    for text in ("The kernel of two texts is the size of the intersection.", docs.where("text is not null").first().text[:3000], "a"):
        own = set(np.flatnonzero(slots(text, model.max_n)))
        want = np.array([kernel(own, s) for s in sets]) @ alpha
        lang, score = model.scores([text])
        assert lang == [model.languages[int(want.argmax())]]
        assert abs(score[0] - 1 / np.exp(6 * (want - want.max())).sum()) < 1e-3


def test_long_texts_keep_their_language(spark, sf_dir):
    """Texts of 5 MB, with rare words that would fill all slots of one set."""
    docs = docs_of(spark, sf_dir.replace("0.001", "0.01"))
    model = fit(docs)
    rng = random.Random(3)
    for lang in model.languages:
        text = " ".join(r.text for r in docs.where(F.col("lang") == lang).where("text is not null").orderBy("doc_id").limit(60).collect())
        text = (text * (5_000_000 // len(text) + 1))[:5_000_000]
        noise = " ".join(f"{rng.getrandbits(48):x}" for _ in range(20_000))
        assert model.scores([text, text[:2_500_000] + " " + noise + " " + text[2_500_000:]])[0] == [lang, lang]


def test_slots_do_not_depend_on_slices():
    text = "alpha beta gamma " * 100_000
    short = "alpha beta gamma alpha beta gamma alpha"
    assert set(np.flatnonzero(slots(short, 4))) <= set(np.flatnonzero(slots(text, 4)))


def test_edges(spark):
    rows = [(1, None, "en"), (2, "", "en"), (3, "12 34 !!", "en"), (4, "the cat and the hat", "en"), (4, "the cat and the hat", "en"), (5, "der und die das", "de"), (None, "le la les des", "fr"), (6, "x" * 2_000_000, None)]
    docs = spark.createDataFrame([(*r, 7) for r in rows], "doc_id long, text string, lang string, score int")
    out = identify(docs).collect()
    assert len(out) == len(rows)
    assert {r.doc_id: r.lang_pred for r in out if r.doc_id in (1, 2, 3)} == {1: "und", 2: "und", 3: "und"}
    assert known_language(docs).count() == 5 and known_language(docs).columns == docs.columns
    assert identify(docs.limit(0)).count() == 0
    none = identify(docs.withColumn("lang", docs.lang.substr(9, 0)).where("false").unionByName(docs.selectExpr("doc_id", "text", "cast(null as string) lang", "score")))
    assert {r.lang_pred for r in none.collect()} == {"und"}
    assert LanguageModel([], np.zeros((1 << 16, 0), np.float32), 3).scores(["abc"]) == (["und"], [0.0])


def test_known_language_without_labels(spark):
    """Letters decide where nothing can be learned; no text with letters goes."""
    docs = spark.createDataFrame([(1, "the cat", None, 7), (2, "12 34 !!", None, 7), (3, None, None, 7), (None, "le la", None, 7)], "doc_id long, text string, lang string, score int")
    kept = known_language(docs)
    assert kept.columns == docs.columns
    assert sorted((r.text, r.score) for r in kept.collect()) == [("le la", 7), ("the cat", 7)]
    assert known_language(docs.limit(0)).count() == 0


def test_known_language_keeps_columns_of_its_own_names(spark):
    rows = [(i, "the cat and the hat " * 5, "en", i / 10, f"own {i}") for i in range(8)] + [(20, "der und die das " * 5, "de", 0.5, None), (21, None, "de", 0.7, "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, score double, lang_pred string")
    got = sorted((tuple(r) for r in known_language(docs).collect()), key=str)
    assert got == sorted((r for r in rows if r[1]), key=str)
