import numpy as np

from subsetsum.llm.components import connected_components
from subsetsum.llm.pq import near_duplicates


def brute(rows, cosine=0.95):
    ids, vecs = [], []
    for i, v in rows:
        if v and None not in v and np.isfinite(v).all() and np.any(v):
            x = np.array(v, np.float32).astype(np.float64)
            ids.append(i)
            vecs.append(x / np.linalg.norm(x))
    x = np.stack(vecs)
    near = x @ x.T >= cosine
    np.fill_diagonal(near, False)
    links = dict.fromkeys((i for i, _ in rows), 0) | {i: int(n) for i, n in zip(ids, near.sum(1))}
    label = np.array(ids)
    while True:
        new = np.array([min([label[k], *label[near[k]]]) for k in range(len(ids))])
        if (new == label).all():
            break
        label = new
    comp = {i: i for i, _ in rows} | dict(zip(ids, label.tolist()))
    return links, comp


def compare(spark, rows):
    docs = spark.createDataFrame([(i, v, 3, "x") for i, v in rows], "vec_id long, embedding array<float>, weight int, key string")
    got = near_duplicates(docs).collect()
    assert len(got) == len(rows)
    links, comp = brute(rows)
    for r in got:
        assert (r.n_links, r.component_id, r.kept) == (links[r.vec_id], comp[r.vec_id], r.vec_id == comp[r.vec_id])


def test_near_duplicates_equal_brute_force(spark):
    rng = np.random.default_rng(2)
    rows = []
    for g in range(40):
        base = rng.normal(size=16)
        for _ in range(int(rng.integers(1, 9))):
            rows.append((len(rows) + 1, (base + rng.normal(size=16) * 0.12).astype(float).tolist()))
    hot = rng.normal(size=16)
    rows += [(1000 + k, (hot + rng.normal(size=16) * 0.1).tolist()) for k in range(400)]
    rows += [(2000 + k, (2 * hot).tolist()) for k in range(300)]
    rows += [(3000, None), (3001, [0.0] * 16), (3002, [1.0, None] + [0.0] * 14), (3003, [float("nan")] * 16), (3004, []), (3005, [float("inf")] + [0.0] * 15)]
    compare(spark, rows)


def test_small_and_empty(spark):
    empty = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert near_duplicates(empty).count() == 0
    compare(spark, [(5, [1.0, 0.0]), (3, [1.0, 0.0]), (9, [0.0, 1.0])])
    wide = spark.createDataFrame([(1, [1.0, 1e-9]), (2, [1.0, 0.0]), (3, [-1.0, 1e-300])], "vec_id long, embedding array<double>")
    assert {r.vec_id: (r.n_links, r.component_id) for r in near_duplicates(wide).collect()} == {1: (1, 1), 2: (1, 1), 3: (0, 3)}
    only_bad = spark.createDataFrame([(1, None)], "vec_id long, embedding array<float>")
    assert near_duplicates(only_bad).collect()[0].kept


def test_recall_on_given_vectors(spark, sf_dir):
    table = spark.read.parquet(f"{sf_dir.replace('0.001', '0.1')}/embeddings.parquet")
    rows = [(r.vec_id, list(r.embedding)) for r in table.collect()]
    links, comp = brute(rows)
    got = near_duplicates(table).collect()
    assert all(r.n_links <= links[r.vec_id] for r in got)
    assert sum(r.n_links for r in got) >= 0.99 * sum(links.values())


def test_components_of_paths_stars_and_rings(spark):
    edges = [(i, i + 1) for i in range(1, 60)] + [(100, k) for k in range(101, 200)] + [(300 + i, 300 + (i + 1) % 17) for i in range(17)] + [(7, 7), (500, 500), (None, 3)]
    got = {r.id: r.component for r in connected_components(spark.createDataFrame(edges, "u long, v long")).collect()}
    want = dict.fromkeys(range(1, 61), 1) | dict.fromkeys(range(100, 200), 100) | dict.fromkeys(range(300, 317), 300)
    assert got == want
    assert connected_components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_vectors_of_few_directions(spark):
    """Vectors that vary in three of 64 dimensions: neighbours lie far beyond borders, and are found."""
    rng = np.random.default_rng(11)
    flat = rng.normal(size=(3, 64))
    x = (rng.normal(size=(1500, 3)) @ flat).astype(np.float32)
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    got = {r.vec_id: r.n_links for r in near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), cosine=0.99).collect()}
    unit = x.astype(np.float64)
    unit /= np.sqrt((unit**2).sum(1, keepdims=True))
    want = (unit @ unit.T >= 0.99).sum(1) - 1
    assert sum(got.values()) >= 0.9 * want.sum() and all(got[i] <= n for i, n in enumerate(want))
    exact = {r.vec_id: r.n_links for r in near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), cosine=0.99, sigmas=8.0).collect()}
    assert [exact[i] for i in range(1500)] == want.tolist()


def test_each_length_has_its_own_index(spark):
    rows = [(1, [1.0, 0.0]), (2, [2.0, 0.0]), (3, [1.0, 0.0, 0.0]), (4, [3.0, 0.0, 0.0]), (5, [1.0]), (None, [1.0, 0.0]), (6, [0.0, 0.0])]
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).collect()}
    assert got == {1: (1, 1, True), 2: (1, 1, False), 3: (1, 3, True), 4: (1, 3, False), 5: (0, 5, True), 6: (0, 6, True), None: (0, None, True)}
