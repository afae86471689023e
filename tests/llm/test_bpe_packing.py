import hashlib
import random
import zlib
from array import array
from collections import Counter, defaultdict

import pytest
from tokenizers import Tokenizer

from subsetsum.llm.bpe import TrieEncoder, default_vocabulary, encode_documents
from subsetsum.llm.packing import pack_documents, place_pieces, plan_bins

TEXTS = ["", None, "The end.", "it's 3½ o'clock  now", "a<|endoftext|>b", "\x1c\x85é é İ Σ日本\n\tx", "the the the", "x" * 3000, "word " * 5000]


@pytest.fixture(scope="module")
def lib():
    return Tokenizer.from_file(default_vocabulary())


def test_encoder_equals_library(lib):
    enc = TrieEncoder(default_vocabulary(), cache_words=50)
    rng = random.Random(3)
    pool = ["'s", "'T", "İ", "Σ", "ﬁ", "<|endoftext|>", " ", "\n", "\x1c", "½", "日本", "The", "--", "ing", "͸", "\U00018f25"]
    for _ in range(3000):
        s = "".join(rng.choice(pool) if rng.random() < 0.7 else chr(rng.randrange(32, 0x3000)) for _ in range(rng.randrange(14)))
        ids = lib.encode(s, add_special_tokens=False).ids
        got = enc.encode(s)
        assert list(memoryview(got).cast("I")) == ids, ascii(s)
        assert enc.decode(got) == lib.decode(ids, skip_special_tokens=False)


def test_long_text_is_cut_between_words(lib):
    text = "alpha beta, gamma's delta\n" * 60_000
    assert list(memoryview(TrieEncoder(default_vocabulary()).encode(text)).cast("I")) == lib.encode(text, add_special_tokens=False).ids


def test_encode_documents(spark, lib):
    docs = spark.createDataFrame([(i, t, "x", 1) for i, t in enumerate([*TEXTS, TEXTS[2]])], "doc_id long, text string, n_tokens string, ids int")
    rows = encode_documents(docs, keep_ids=True).collect()
    assert len(rows) == len(TEXTS) + 1
    for r in rows:
        ids = lib.encode(([*TEXTS, TEXTS[2]])[r.doc_id] or "", add_special_tokens=False).ids
        text = lib.decode(ids, skip_special_tokens=False)
        assert (r.ids, r.decoded, r.n_tokens) == (ids, text, len(ids))
        assert r.ids_sha256 == hashlib.sha256(array("I", ids).tobytes()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(text.encode()).hexdigest()
    assert encode_documents(docs.limit(0)).count() == 0


def check_packing(rows, capacity):
    bins = defaultdict(list)
    for r in rows:
        bins[r.sequence_id].append((r.offset, r.length))
    for parts in bins.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= capacity
    return len(bins)


def first_fit_decreasing(lengths, capacity):
    gaps = []
    for n in sorted(lengths, reverse=True):
        for i, g in enumerate(gaps):
            if g >= n:
                gaps[i] -= n
                break
        else:
            gaps.append(capacity - n)
    return len(gaps)


def test_plan_is_whole_and_tight():
    rng = random.Random(5)
    for trial in range(300):
        capacity = rng.choice([7, 12, 30, 64])
        lengths = [rng.randint(1, capacity) for _ in range(rng.randrange(0, 60))]
        if trial % 3 == 0:
            lengths += [rng.choice([1, capacity // 2, capacity // 3 + 1])] * 40
        runs = plan_bins(Counter(lengths), capacity)
        got, bins = Counter(), defaultdict(list)
        for n, count, first, offset in runs:
            got[n] += count
            for b in range(first, first + count):
                bins[b].append((offset, n))
        assert got == Counter(lengths)
        for parts in bins.values():
            at = 0
            for offset, n in sorted(parts):
                assert offset == at
                at += n
            assert at <= capacity
            assert sum(3 * n > capacity for _, n in parts) <= 2
        assert len(bins) <= first_fit_decreasing(lengths, capacity) + 1 + len(lengths) // 50


def test_pack_documents(spark, lib):
    docs = spark.createDataFrame([(i, t, 5) for i, t in enumerate(TEXTS)] + [(2, TEXTS[2], 5)], "doc_id long, text string, length int")
    rows = pack_documents(docs).collect()
    check_packing(rows, 2048)
    seen = Counter()
    for i, t in enumerate(TEXTS):
        ids = [*lib.encode(t or "", add_special_tokens=False).ids, 0]
        for k, at in enumerate(range(0, len(ids), 2048)):
            part = ids[at : at + 2048]
            seen[i, k, at, len(part), zlib.crc32(array("I", part).tobytes())] += 1 + (i == 2)
    assert seen == Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in rows)
    assert pack_documents(docs.limit(0)).count() == 0


def test_one_hot_length(spark):
    pieces = spark.range(5000).selectExpr("id doc_id", "0 piece", "0L start", "if(id % 3 = 0, 700L, 100L + id % 50) length", "id ids_crc32")
    rows = place_pieces(spark, pieces, 2048, buckets=16).collect()
    assert len(rows) == 5000
    total = sum(r.length for r in rows)
    assert check_packing(rows, 2048) == max(-(-1667 // 2), -(-total // 2048))


def test_packing_encodes_without_the_tables_of_the_trie():
    from subsetsum.llm.bpe import LibraryEncoder

    texts = ["", "It's 12,5 Ünïcode… naïve élan. co-op <|endoftext|> x\x1fy 中文字 𝔘 ..., end.", "ab" * 3000 + " " + "word, " * 50, "ÀÉÎ straße ﬁn é", "​퟿ ok"]
    plain, trie = LibraryEncoder(default_vocabulary(), 10), TrieEncoder(default_vocabulary())
    for _ in range(2):
        assert [b"".join(p) for p in plain.encode_slices(texts)] == [b"".join(p) for p in trie.encode_slices(texts)]
    assert plain.decode(plain.encode(texts[1])) == trie.decode(trie.encode(texts[1]))
    assert not hasattr(plain, "goto") and not plain.names.keys() - plain.special.values()


def test_packing_leaves_no_words_in_an_idle_worker():
    from subsetsum.llm.bpe import LibraryEncoder, encoder, rest

    enc = encoder(default_vocabulary(), LibraryEncoder)
    first = enc.encode("some words, and more words")
    assert enc.ids and enc.known
    rest()
    assert not (enc.ids or enc.older or enc.known) and enc.encode("some words, and more words") == first
