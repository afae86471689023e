import random

import pytest

from subsetsum.llm.mih import hamming_top_k, masks, sign_bits, sign_code


@pytest.mark.parametrize("segments", [4, 8])
def test_equals_brute_force(spark, segments):
    rng = random.Random(segments)
    hot = rng.getrandbits(64)
    codes = [(i, rng.getrandbits(64) - 2**63) for i in range(150)]
    codes += [(1000 + i, hot - 2**63) for i in range(200)]
    codes += [(2000 + i, (hot ^ (1 << rng.randrange(64)) ^ (1 << rng.randrange(64))) - 2**63) for i in range(100)]
    codes += [codes[0], (None, 5), (3000, None)]
    queries = [(i, c) for i, c in codes if i is not None and i % 50 == 0] + [(-1, None)]
    table = spark.createDataFrame([(*c, 1) for c in codes], "id long, code long, rank int")
    got = {}
    for r in hamming_top_k(table, spark.createDataFrame(queries, "query_id long, code long"), 10, segments).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.distance, r.id))
    valid = {(i, c) for i, c in codes if i is not None and c is not None}
    for q, code in set(queries):
        if code is not None:
            want = sorted(((code ^ c) & (2**64 - 1)).bit_count() * 10**6 + i for i, c in valid)[:10]
            assert sorted(got.pop(q)) == [(n, w // 10**6, w % 10**6) for n, w in enumerate(want, 1)]
    assert not got


def test_small_and_empty(spark):
    empty = spark.createDataFrame([], "id long, code long")
    asks = spark.createDataFrame([(1, 5)], "query_id long, code long")
    assert hamming_top_k(empty, asks).count() == 0
    two = spark.createDataFrame([(7, 0), (8, -1)], "id long, code long")
    assert [(r.id, r.distance) for r in sorted(hamming_top_k(two, asks).collect())] == [(7, 2), (8, 62)]
    assert hamming_top_k(two, asks.limit(0)).count() == 0


def test_sign_code(spark):
    rows = [(1, [0.5, -1.0, 0.0, 2.0]), (2, None), (3, []), (4, [1.0, None]), (5, [float("nan"), 1.0]), (6, [1.0] * 64)]
    got = {r.i: r.c for r in spark.createDataFrame(rows, "i int, v array<float>").select("i", sign_code("v").alias("c")).collect()}
    assert got == {1: 9, 2: None, 3: None, 4: None, 5: None, 6: -1}
    assert len(masks(16, 3)) == 560


def test_codes_of_several_words(spark):
    """Vectors of over 64 components: every component counts."""
    rng = random.Random(5)
    base = [[rng.choice([-1.0, 1.0]) for _ in range(100)] for _ in range(12)]
    rows = []
    for i in range(300):
        v = list(base[i % 12])
        for _ in range(rng.randrange(6)):
            v[rng.randrange(100)] *= -1
        rows.append((i, v))
    vectors = spark.createDataFrame(rows, "id long, v array<double>")
    assert sign_bits(vectors, "v") == 100
    codes = vectors.select("id", sign_code("v", 100).alias("code"))
    got = {}
    for r in hamming_top_k(codes, codes.where("id % 50 = 0").withColumnRenamed("id", "query_id"), 7, words=2).collect():
        got.setdefault(r.query_id, []).append((r.distance, r.id))
    assert set(got) == set(range(0, 300, 50))
    for q, found in got.items():
        want = sorted((sum((x > 0) != (y > 0) for x, y in zip(rows[q][1], v)), i) for i, v in rows)[:7]
        assert sorted(found) == want
