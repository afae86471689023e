import corpus_pipeline
from subsetsum.llm.bpe import default_vocabulary
from subsetsum.llm.langid import has_letters
from subsetsum.llm.pii import all_spans
from tests.llm.test_editjoin import brute as brute_lines
from tests.llm.test_jaccard import brute as brute_sets


def test_stages_equal_brute_force(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    stages = dict(corpus_pipeline.STAGES)
    assert list(stages) == ["language_id", "line_dedup", "ngram_jaccard", "personal_data", "packing"]
    before = {r.doc_id: r.text for r in docs.collect()}

    def apply(name, frame):
        out = stages[name](spark, frame, sf_dir)
        assert [(f.name, f.dataType) for f in out.schema] == [(f.name, f.dataType) for f in docs.schema]
        out = spark.createDataFrame(out.collect(), docs.schema)
        return out, {r.doc_id: r.text for r in out.collect()}

    frame, after = apply("language_id", docs)
    assert after == {d: t for d, t in before.items() if t and has_letters(t)}
    want = {d: text for d, (_, _, text) in brute_lines(list(after.items())).items()}
    frame, after = apply("line_dedup", frame)
    assert after == {d: t for d, t in want.items() if t.strip()}
    _, comp = brute_sets(list(after.items()))
    kept = {d: t for d, t in after.items() if comp[d] == d}
    frame, after = apply("ngram_jaccard", frame)
    assert after == kept
    frame, after = apply("personal_data", frame)
    assert set(after) == set(kept)
    assert not any(all_spans(t)[0] for t in after.values() if "@" in t)
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(default_vocabulary())
    rows = stages["packing"](spark, frame, sf_dir).collect()
    assert sum(r.length for r in rows) == sum(len(e.ids) + 1 for e in lib.encode_batch(list(after.values()), add_special_tokens=False))


def test_run_has_rows(spark, sf_dir):
    assert corpus_pipeline.run(spark, sf_dir).count() > 0
