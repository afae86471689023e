import random
import re
from itertools import combinations

import numpy as np
import pytest

from subsetsum.llm import jaccard
from subsetsum.llm.jaccard import drop_near_duplicates, join_sets, large_prefix, links, parity_bits, prefix_length, publishes_singles, shingle_set, small_keys


def plain_set(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def brute(docs):
    sets = {d: plain_set(t) for d, t in docs}
    comp = {d: d for d in sets}
    for a, b in combinations(sorted(sets), 2):
        x, y = sets[a], sets[b]
        both = len(x & y)
        if both and 100 * both >= 75 * (len(x) + len(y) - both):
            ca, cb = comp[a], comp[b]
            if ca != cb:
                for d in comp:
                    if comp[d] == max(ca, cb):
                        comp[d] = min(ca, cb)
    return {d: len(s) for d, s in sets.items()}, comp


def corpus(seed, groups=60):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 6)))
    passage = [word() for _ in range(40)]
    docs = []
    for _ in range(groups):
        base = [word() for _ in range(rng.choice([1, 3, 5, 7, 12, 30, 80, 200]))]
        if rng.random() < 0.4:
            at = rng.randint(0, len(base))
            base[at:at] = passage
        for _ in range(rng.choice([1, 1, 2, 3, 12])):
            copy = list(base)
            for _ in range(rng.choice([0, 1, 1, 2, 4])):
                copy[rng.randrange(len(copy))] = word()
            docs.append(" ".join(copy) if rng.random() < 0.8 else "\n ".join(copy).upper())
    rng.shuffle(docs)
    return list(enumerate(docs, 10))


@pytest.mark.parametrize(("heavy_from", "borders"), [(8, jaccard.BORDERS), (3, (24,)), (1000, (0,))])
def test_equals_brute_force(spark, monkeypatch, heavy_from, borders):
    monkeypatch.setattr(jaccard, "BORDERS", borders)
    docs = [*corpus(heavy_from), (1, None), (2, ""), (3, " \n"), (4, "A b"), (5, "a\tB")]
    sizes, comp = brute(docs)
    table = spark.createDataFrame([(d, t, 1, "k") for d, t in docs], "doc_id long, text string, id int, n string")
    rows = join_sets(table, heavy_from=heavy_from).collect()
    assert len(rows) == len(docs)
    assert {r.doc_id: r.n_shingles for r in rows} == sizes
    assert {r.doc_id: r.component_id for r in rows} == comp


def test_given_documents(spark, sf_dir):
    table = spark.read.parquet(f"{sf_dir.replace('0.001', '0.01')}/documents.parquet")
    docs = [(r.doc_id, r.text) for r in table.select("doc_id", "text").collect()]
    sizes, comp = brute(docs)
    rows = join_sets(table).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in rows} == {d: (sizes[d], comp[d]) for d in comp}
    kept = drop_near_duplicates(table)
    assert kept.columns == table.columns
    assert sorted(r.doc_id for r in kept.select("doc_id").collect()) == sorted(d for d in comp if comp[d] == d)


def test_published_keys_meet():
    """Any two sets that link share a key, whatever the border and the heavy shingles."""
    rng = np.random.default_rng(0)
    for _ in range(3000):
        n = int(rng.integers(1, 40))
        a = np.unique(rng.integers(0, 60, n))
        b = np.unique(np.concatenate([a[rng.random(len(a)) > 0.15], rng.integers(0, 60, int(rng.integers(0, 4)))]))
        if not len(b) or not links(a, b):
            continue
        heavy = np.unique(rng.integers(0, 60, 20) & ~1)
        border = int(rng.choice([0, 4, 8, 16, 32]))
        keys = [set(small_keys(s, len(s), border)) | (set(large_prefix(s, len(s), heavy)) if publishes_singles(len(s), border) else set()) for s in (a, b)]
        assert keys[0] & keys[1]
        x, y = sorted((parity_bits(a), parity_bits(b)), key=len)
        apart = sum(int(v).bit_count() for v in (x ^ y).view(np.uint64))
        assert apart <= len(np.setxor1d(a, b))
    assert prefix_length(1) == 1 and len(shingle_set("one two")) == 1


def test_bitmaps_fold(spark):
    rng = np.random.default_rng(1)
    sets = [np.unique(rng.integers(-(2**63), 2**63, n)) for n in (250, 260, 500, 520)]
    rows = spark.createDataFrame([([*map(int, parity_bits(a))], [*map(int, parity_bits(b))]) for a, b in zip(sets, sets[1:])], "a array<long>, b array<long>")
    for r, a, b in zip(rows.select(jaccard.bits_apart("a", "b").alias("n")).collect(), sets, sets[1:]):
        bits = 64 * min(len(parity_bits(a)), len(parity_bits(b)))
        odd = np.bincount(np.concatenate([a, b]).view(np.uint64) >> np.uint64(20) & np.uint64(bits - 1), minlength=bits) & 1
        assert r.n == odd.sum() <= len(a) + len(b)


def test_edges(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert join_sets(empty).count() == 0
    rows = join_sets(spark.createDataFrame([(1, "a b c d e f"), (1, "a b c d e f"), (None, "a b c d e f"), (2, "a b c d e f")], "doc_id long, text string")).collect()
    assert sorted((str(r.doc_id), r.component_id) for r in rows) == [("1", 1), ("1", 1), ("2", 1), ("None", None)]


@pytest.mark.parametrize("borders", [(0,), jaccard.BORDERS])
def test_short_near_copies(spark, monkeypatch, borders):
    """Sets held whole in their zone, whose shared shingles are all heavy."""
    monkeypatch.setattr(jaccard, "BORDERS", borders)
    docs = []
    for words in range(11, 18):
        base = [f"w{words}x{k}" for k in range(words - 1)]
        docs += [(100 * words + k, " ".join([*base, f"end{k}"])) for k in range(12)]
    sizes, comp = brute(docs)
    assert len(set(comp.values())) == 7
    rows = join_sets(spark.createDataFrame(docs, "doc_id long, text string"), heavy_from=8).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in rows} == {d: (sizes[d], comp[d]) for d in comp}


def test_many_near_copies_that_share_keys(spark):
    """A group that falls into many components at first, whose sets share several keys: the comparison across components loses no link."""
    rng = random.Random(8)
    base = [f"w{i}" for i in range(40)]
    docs = []
    for i in range(240):
        words = list(base)
        for _ in range(rng.choice([1, 1, 2, 3])):
            words[rng.randrange(40)] = f"x{rng.randrange(6)}"
        docs.append((i, " ".join(words[: rng.choice([14, 20, 40])])))
    _, want = brute(docs)
    got = {r.doc_id: r.component_id for r in join_sets(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert got == want
