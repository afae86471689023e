"""Kernels and steps of the grids, which take in many runs at once."""

import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from subsetsum import exact, experiments, quality
from subsetsum.kernels.reservoir import StreamReservoir, seeded
from subsetsum.kernels.skip import Chunk, SkipReservoir, chunks
from subsetsum.operators.baselines import aggregated_baseline
from subsetsum.plans import engine
from subsetsum.plans.ordered import optimal_samples


class FromTheStart(SkipReservoir):
    """Skips as soon as it is full, as if the points before were another chunk."""

    def _points(self, chunk):
        at, plain = 0, False
        while at < chunk.n:
            if not self.small or len(self) < self.k:
                self.extend(((chunk.ids[at], chunk.weights[at]),))
                at, plain = at + 1, False
            else:
                begun, at = at, self._skip(chunk, at, plain)
                plain = at == begun


def test_skipping_has_the_exact_distribution():
    points = [("a", 1), ("b", 2), ("c", 1), ("a", 1), ("d", 3), ("b", 1), ("e", 1), ("f", 1)]
    want = {tuple(sorted((k, round(float(v), 6)) for k, v in o)): float(p) for o, p in exact.enumerate_stream(points, 3).items()}
    chunk, n, got = Chunk(np.array([ord(k) for k, _ in points]), np.array([float(w) for _, w in points])), 20_000, Counter()
    for r in range(n):
        s = FromTheStart(3, random.Random(r))
        s.take(chunk)
        got[tuple(sorted((chr(k), round(a, 6)) for k, a, _ in s.items()))] += 1 / n
    assert set(got) <= set(want) and max(abs(p - got[o]) for o, p in want.items()) < 0.015


@pytest.mark.parametrize("law", ["flat", "heavy keys", "heavy points"])
def test_skipping_agrees_with_point_by_point(law):
    rng = np.random.default_rng(3)
    ids = np.minimum(rng.zipf(1.3, 20_000), 3000) if law == "heavy keys" else rng.integers(0, 8000, 20_000)
    weights = np.round(rng.pareto(0.8, 20_000) * 10) if law == "heavy points" else np.ones(20_000)
    truth, errors = np.bincount(ids, weights), {"skip": [], "stream": []}
    for r in range(60):
        fast, slow = SkipReservoir(40, seeded("skip", r)), StreamReservoir(40, seeded("stream", r))
        for c in chunks(ids, weights, 7000):
            fast.take(c)
        slow.extend(zip(ids.tolist(), weights.tolist()))
        for name, s in (("skip", fast), ("stream", slow)):
            got = np.zeros(len(truth))
            for key, w, _ in s.items():
                got[key] += w
            assert len(s) == 40 and s.points == 20_000 and got.sum() == pytest.approx(truth.sum()) and s.total == pytest.approx(truth.sum())
            errors[name].append(((got - truth) ** 2).sum())
    a, b = np.array(errors["skip"]), np.array(errors["stream"])
    assert abs(a.mean() - b.mean()) < 5 * np.sqrt((a.var() + b.var()) / 60)


@pytest.mark.parametrize("law", ["flat", "heavy keys"])
def test_skipping_takes_secondary_weights(law):
    rng = np.random.default_rng(5)
    ids = np.minimum(rng.zipf(1.3, 20_000), 3000) if law == "heavy keys" else rng.integers(0, 8000, 20_000)
    weights, more = 1.0 + rng.integers(0, 9, 20_000), rng.integers(0, 7, 20_000).astype(float)
    most, found = 0, {"skip": [], "stream": []}
    for r in range(40):
        fast, slow = SkipReservoir(40, seeded("skip", r), 2), StreamReservoir(40, seeded("stream", r), 2)
        for lo in range(0, 20_000, 7000):
            fast.take(Chunk(ids[lo : lo + 7000], weights[lo : lo + 7000], np.stack([3 * weights, more])[:, lo : lo + 7000]))
            most = max(most, fast.events)
        for key, w, h in zip(ids.tolist(), weights.tolist(), more.tolist()):
            slow.add(key, w, [3 * w, h])
        for name, s in (("skip", fast), ("stream", slow)):
            rows = [(w, *s.secondary(key, w)) for key, w, _ in s.items()]
            assert len(s.ratios) == 40 and all(three == pytest.approx(3 * w) for w, three, _ in rows)
            found[name].append(sum(h for *_, h in rows))
    a, b = np.array(found["skip"]), np.array(found["stream"])
    for x in (a, b):
        assert abs(x.mean() - more.sum()) < 5 * x.std() / np.sqrt(40)
    assert 0.3 < a.std() / b.std() < 3 and most < 7000
    roomy = SkipReservoir(9000, seeded("roomy"), 1)
    roomy.take(Chunk(ids, weights, more[None]))
    assert {k: round(roomy.secondary(k, w)[0], 6) for k, w, _ in roomy.items()} == {k: h for k, h in enumerate(np.bincount(ids, more).tolist()) if k in set(ids.tolist())}


def test_few_points_are_looked_at():
    s = SkipReservoir(50, seeded("few"))
    ids = np.arange(200_000) % 190_001
    s.take(Chunk(ids[:100_000], np.ones(100_000)))
    s.take(Chunk(ids[100_000:], np.ones(100_000)))
    assert s.events < 1000 and s.total == 200_000


def blocks_of(spark, streams, size):
    """Rows (server, at, codes, weights) of streams of points (code, weight)."""
    rows = [
        (server, at, bytearray(np.array([c for c, _ in points[at : at + size]], np.int64).tobytes()), bytearray(np.array([w for _, w in points[at : at + size]], float).tobytes()))
        for server, points in streams.items()
        for at in range(0, len(points), size)
    ]
    return spark.createDataFrame(rows, "server string, at long, codes binary, weights binary")


def test_dealt_streams_have_the_exact_distribution(spark):
    points = [("a", 1), ("b", 2), ("c", 1), ("a", 1), ("d", 3), ("b", 1), ("e", 0), ("e", 1), ("g", 4), ("f", 1), ("a", 2), ("h", 1)]
    blocks = blocks_of(spark, {"x": [(ord(c), w) for c, w in points], "few": [(-5, 2.0), (7, 1.0), (-5, 1.5)]}, 3)
    out = engine.packed_streams(blocks, 3, 6000, deal=True)
    # None of it is Python, point by point.
    assert "MapPartitions" in out._jdf.queryExecution().toString() and "MapInArrow" not in out._jdf.queryExecution().toString()
    got, n = Counter(), 6000
    for r in out.where("node = 'x'").groupBy("run").agg(F.sort_array(F.collect_list(F.struct("code", "adjusted", "is_large", "tau"))).alias("kept")).collect():
        assert all(x.is_large == (x.adjusted > x.tau) for x in r.kept)
        got[tuple((chr(x.code), round(x.adjusted, 6)) for x in r.kept)] += 1 / n
    want = {tuple(sorted((key, round(float(v), 6)) for key, v in o)): float(p) for o, p in exact.enumerate_stream([(c, w) for c, w in points if w], 3).items()}
    assert set(got) <= set(want) and max(abs(p - got[o]) for o, p in want.items()) < 0.03
    few = {(r.code, r.adjusted) for r in out.where("node = 'few'").collect()}
    assert few == {(-5, 3.5), (7, 1.0)}


@pytest.mark.parametrize("law", ["heavy keys", "heavy points"])
def test_dealt_streams_agree_with_point_by_point(spark, law):
    rng = np.random.default_rng(3)
    ids = np.minimum(rng.zipf(1.3, 20_000), 3000) if law == "heavy keys" else rng.integers(0, 8000, 20_000)
    weights = np.round(rng.pareto(0.8, 20_000) * 10) if law == "heavy points" else np.ones(20_000)
    truth, errors = np.bincount(ids, weights), {"dealt": [], "stream": []}
    blocks = blocks_of(spark, {"x": list(zip(ids.tolist(), weights.tolist()))}, 3000)
    rows = [[tuple(r) for r in engine.packed_streams(blocks.repartition(parts), 40, 100, deal=True).select("run", "code", "adjusted").orderBy("run", "code").collect()] for parts in (1, 4)]
    assert rows[0] == rows[1] and len(rows[0]) == 4000
    summaries = {}
    for run, code, adjusted in rows[0]:
        summaries.setdefault(run, []).append((code, adjusted))
    for r in range(100):
        slow = StreamReservoir(40, seeded("stream", r))
        slow.extend(zip(ids.tolist(), weights.tolist()))
        for name, kept in (("dealt", summaries[r]), ("stream", [x[:2] for x in slow.items()])):
            own = np.zeros(len(truth))
            for code, adjusted in kept:
                own[code] += adjusted
            assert len(kept) == 40 and own.sum() == pytest.approx(truth.sum())
            errors[name].append(((own - truth) ** 2).sum())
    a, b = (np.array(x) for x in errors.values())
    assert abs(a.mean() - b.mean()) < 5 * np.sqrt((a.var() + b.var()) / 100)


def test_dealt_streams_do_without_the_jvm(spark, monkeypatch):
    monkeypatch.setattr(engine.jvm, "_compiled", lambda spark: None)
    blocks = blocks_of(spark, {"x": [(i % 90, 1.0) for i in range(3000)]}, 1000)
    rows = engine.packed_streams(blocks, 20, 30, deal=True).groupBy("run").agg(F.count("*").alias("n"), F.sum("adjusted").alias("t")).collect()
    assert len(rows) == 30 and all(r.n == 20 and r.t == pytest.approx(3000) for r in rows)


def test_grids_of_words_deal_their_runs(spark, sf_dir, monkeypatch):
    from subsetsum.queries import QUERIES

    seen = []

    def found(*args, name, **options):
        seen.append((name, options.get("deal")))
        assert "server" in args[2].columns
        raise StopIteration  # so that nothing is kept for later

    for name in ("compare", "compare_subsets"):
        monkeypatch.setattr(experiments, name, lambda *args, name=name, **options: found(*args, name=name, **options))
    monkeypatch.setattr("subsetsum.queries._DONE", {})
    for name in ("compare_tokens", "compare_token_subsets"):
        with pytest.raises(StopIteration):
            QUERIES[name](spark, sf_dir)
    assert seen == [("compare", True), ("compare_subsets", True)]


def test_optimal_samples_of_many_nodes(spark):
    rows = [(f"n{i % 3}", i, float(1 + i % 7 + 300 * (i == 3))) for i in range(90)] + [("few", i, 1.0) for i in range(4)]
    ws = spark.createDataFrame(rows, "server string, code long, weight double")
    got = []
    for parts in (2, 7):
        spark.conf.set("spark.sql.shuffle.partitions", parts)
        got.append(sorted(map(tuple, optimal_samples(ws.repartition(parts), ["code"], "server", 10, 200).collect())))
    spark.conf.set("spark.sql.shuffle.partitions", 8)
    assert got[0] == got[1]
    runs = spark.createDataFrame(got[0], "server string, run int, code long, adjusted double")
    sizes = runs.groupBy("server", "run").agg(F.count("*").alias("n"), F.sum("adjusted").alias("t")).collect()
    total = {s: sum(w for x, _, w in rows if x == s) for s in ("n0", "n1", "n2", "few")}
    assert len(sizes) == 800 and all(r.n == (4 if r.server == "few" else 10) and r.t == pytest.approx(total[r.server]) for r in sizes)
    for server in ("n0", "n1"):
        truth = ws.where(F.col("server") == server)
        from subsetsum.operators.sampling import optimal_sum_var

        best = optimal_sum_var(truth, [10]).first()["sum_var"]
        assert quality.sum_square_error(runs.where(F.col("server") == server), truth, ["code"], 200).first()["sum_var"] == pytest.approx(best, rel=0.2)


@pytest.mark.parametrize("kind", ["hold", "count"])
def test_baselines_do_not_copy_keys_for_each_run(spark, kind):
    ws = spark.range(5000).select(F.col("id").alias("k"), (1 + F.col("id") % 9).alias("weight"))
    a, b = (aggregated_baseline(ws.repartition(n), ["k"], 20, kind, runs=30) for n in (1, 6))
    assert "explode" not in a._jdf.queryExecution().toString()
    assert sorted(map(tuple, a.select("run", "k").collect())) == sorted(map(tuple, b.select("run", "k").collect())) and a.count() == 600


def test_streams_are_ordered_and_not_copied(spark):
    points = spark.range(30_000).select((29_999 - F.col("id")).alias("at"), (F.col("id") * 7 % 1009).alias("k"), F.lit(1).alias("weight"), (F.col("id") % 3).alias("s")).repartition(5)
    plain, ordered = experiments.prepared(points, ["k"], ["stream"], ["at"], "s")
    codes = [np.frombuffer(r.codes, np.int64) for r in ordered.orderBy("at").collect()]
    assert np.concatenate(codes).tolist() == [(29_999 - i) * 7 % 1009 for i in range(30_000)] and max(map(len, codes)) <= experiments.PACKED
    rows = {(r.k, r.method): r for r in experiments.compare(spark, "x", points, ["k"], [20, 2000], ["optimum", "stream", "servers", "server streams", "hold", "count"], order=["at"], server="s", runs=30).collect()}
    assert all(r.total_kept and r["keys"] == 1009 for r in rows.values()) and all(rows[2000, m].sum_var == pytest.approx(0, abs=1e-3) for m in ("optimum", "stream", "servers"))
    assert all(0.8 < rows[20, m].ratio < 1.25 for m in ("optimum", "stream", "servers", "server streams"))


def test_totals_are_packed_once_in_order(spark):
    from subsetsum.plans.ordered import packed_totals, unpacked

    rows = [(f"s{i % 3}", i % 50 if i % 50 else None, float(i % 4)) for i in range(2000)]
    points = spark.createDataFrame(rows, "server string, code long, weight double")
    for parts in (1, 5):
        blocks = packed_totals(points.repartition(parts), F.col("server"))
        got = {(b.node, int(c)): w for b in blocks.collect() for c, w in zip(np.frombuffer(b.codes, np.int64), np.frombuffer(b.weights, np.float64))}
        want = Counter()
        for server, code, weight in rows:
            want[server, code if code is not None else -(1 << 63)] += weight
        assert got == dict(want) and all((c[1:] > c[:-1]).all() for c in (np.frombuffer(b.codes, np.int64) for b in blocks.collect()))
    whole = sorted(map(tuple, unpacked(packed_totals(points, F.lit("root"))).collect()), key=str)
    assert whole == sorted(map(tuple, points.groupBy("code").agg(F.sum("weight")).collect()), key=str)


def test_subsets_write_neither_keys_nor_anything_twice(spark, monkeypatch):
    points = spark.range(3000).select(F.col("id").alias("at"), (F.col("id") % 97).cast("string").alias("a"), (F.col("id") % 5).alias("b"), (1 + F.col("id") % 3).alias("weight"), (F.col("id") % 2).alias("s"))
    written = {}

    def kept(df, tag, real=experiments.materialize):
        written.setdefault(tag, []).append(df.columns)
        return real(df, tag)

    monkeypatch.setattr(experiments, "materialize", kept)
    got = experiments.compare_subsets(spark, "x", points, ["a", "b"], 30, ["stream", "servers", "hold", "count"], {"low": F.expr("b < 2"), "one": F.expr("a = '1'")}, order=["at", "a", "b", "weight"], server="s", runs=20).collect()
    assert written["points"] == [["code", "weight", "server", "within", "_o0", "_o1", "_o2"]]
    want = {"low": sum(1 + i % 3 for i in range(3000) if i % 5 < 2), "one": sum(1 + i % 3 for i in range(3000) if i % 97 == 1)}
    assert len(got) == 8 and all(r.truth == want[r.subset] for r in got) and all(abs(r.mean_estimate / r.truth - 1) < 0.5 for r in got if r.subset == "low")


def test_datasets_of_the_same_points_share_them(spark, monkeypatch):
    points = spark.range(3000).select(F.col("id").alias("at"), (F.col("id") % 97).alias("a"), (F.col("id") % 5).alias("b"), F.lit(1).alias("weight"), (F.col("id") % 2).alias("s2"), (F.col("id") % 3).alias("s3"))
    written = Counter()

    def kept(df, tag, real=experiments.materialize):
        written[tag] += 1
        return real(df, tag)

    monkeypatch.setattr(experiments, "materialize", kept)
    sets = [("a 2", ["a"], "s2"), ("a 3", ["a"], "s3"), ("ab", ["a", "b"], "s3")]
    rows = experiments.compare_sets(spark, points, sets, [20], experiments.METHODS, order=["at"], runs=30).collect()
    assert written == {"base": 1, "ordered": 2, "runs": 11}
    assert [r.dataset for r in rows] == [n for n, _, _ in sets for _ in experiments.METHODS] and all(r.total_kept and r.total == 3000 for r in rows)
    assert [r["keys"] for r in rows] == [97] * 10 + [485] * 5 and all(0.8 < r.ratio < 1.25 for r in rows if r.method in ("optimum", "stream", "servers"))
