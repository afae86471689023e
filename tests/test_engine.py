import pytest
from pyspark.sql import functions as F

from subsetsum import exact, quality
from subsetsum.operators.algebra import check_summary, estimate, merge, merge_outer, route
from subsetsum.operators.baselines import adaptive_count, adaptive_hold, aggregated_baseline
from subsetsum.operators.sampling import drop_one, exact_threshold, fixed_rate_count, inclusion_probabilities, optimal_sum_var, pivotal_sample, poisson_sample, priority_sample
from subsetsum.plans import engine
from subsetsum.plans.engine import FlowTree
from subsetsum.points import aggregate_view, rekey, validate
from subsetsum.sources import tables


def as_dict(df, key="k", value="adjusted"):
    return {r[key]: r[value] for r in df.collect()}


@pytest.fixture(scope="module")
def toy(spark):
    rows = [(i, f"k{i * i % 37}", float(1 + i % 5 + 40 * (i % 29 == 0)), i % 6) for i in range(600)]
    return spark.createDataFrame(rows, "at int, k string, weight double, server int").repartition(5)


def test_all_topologies_keep_size_and_total(toy):
    truth = aggregate_view(toy, ["k"])
    n, k = truth.count(), 8
    tree = FlowTree.balanced([str(i) for i in range(6)], 2, [12, 10, k])
    results = {
        "stream": engine.summarize_stream(toy, ["k"], k, ["at"]),
        "servers": engine.server_summary(toy, ["k"], "server", k),
        "server streams": engine.server_summary(toy, ["k"], "server", k, local_mode="stream", order=["at"]),
        "pointwise": engine.server_summary(toy, ["k"], "server", k, merged=False),
        "tree": engine.run_tree(toy, ["k"], "server", tree, order=["at"]),
        "streams": engine.multi_stream_summary(toy, ["k"], "server", ["at"], 12, 10, k, fanin=2),
        "parallel": engine.parallel_summary(toy, ["k"], k, fanin=2),
        "optimal": engine.optimal_sample(truth, ["k"], k),
        "pivotal": pivotal_sample(truth, ["k"], k),
    }
    for name, s in results.items():
        flags = check_summary(s, ["k"], k, truth).first()
        assert flags["size"] == k < n and all(flags[c] for c in flags.asDict() if c != "size"), (name, flags)
    assert check_summary(engine.summarize_stream(toy, ["k"], 99, ["at"]), ["k"], 99, truth).first()["size"] == n
    assert as_dict(engine.server_summary(toy, ["k"], "server", 99)) == pytest.approx(as_dict(truth, value="weight"))
    kept = engine.run_tree(toy, ["k"], "server", tree, keep_all=True)
    assert {r.node for r in quality.edge_report(kept).collect()} == set(tree.parent)


def test_partitioning_does_not_matter(spark, toy):
    got = []
    for n in (1, 4, 16):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        got.append(sorted(map(tuple, engine.server_summary(toy, ["k"], "server", 8, seed=3).collect())))
    spark.conf.set("spark.sql.shuffle.partitions", 8)
    assert got[0] == got[1] == got[2]


def test_tree_rejects_cycles():
    with pytest.raises(ValueError):
        FlowTree({"a": "b", "b": "a"}, {"a": 1, "b": 1})
    with pytest.raises(ValueError):
        FlowTree({"a": None}, {})


def test_stream_runs_are_unbiased_and_near_exact_variance(spark):
    points = spark.createDataFrame([(i, k, 1.0) for i, k in enumerate("cbab")], "at int, k string, weight double")
    runs, n = engine.summarize_stream(points, ["k"], 2, ["at"], runs=4000), 4000
    truth = aggregate_view(points, ["k"])
    err = quality.sum_square_error(runs, truth, ["k"], n).first()
    assert err["sum_var"] == pytest.approx(7 / 3, rel=0.06)
    assert quality.total_variance(runs).first()["var_sum"] == pytest.approx(0, abs=1e-9)
    assert all(r["cov"] < 0.05 for r in quality.covariances(runs, truth, ["k"], n).collect())
    part = quality.subset_error(runs, truth, ["k"], F.col("k") != "c", n).first()
    assert part["truth"] == 3 and part["mean_estimate"] == pytest.approx(3, rel=0.03)
    assert quality.average_size(runs).first()["average_size"] == 2


def test_threshold_variance_and_samples(spark):
    rows = [(f"k{i}", float(1000 // (i + 1))) for i in range(60)]
    ws = spark.createDataFrame(rows, "k string, weight double")
    totals = {k: int(w) for k, w in rows}
    for k in (1, 5, 20, 60):
        assert exact_threshold(ws, k) == pytest.approx(float(exact.exact_threshold(list(totals.values()), k)))
    got = {r.k: r.sum_var for r in optimal_sum_var(ws, [1, 5, 20, 60]).collect()}
    assert got == {k: pytest.approx(float(exact.optimal_sum_var(totals, k))) for k in got}
    assert inclusion_probabilities(ws, 5).agg(F.sum("p")).first()[0] == pytest.approx(5)
    runs = engine.optimal_sample(ws, ["k"], 20, runs=600)
    assert quality.sum_square_error(runs, ws, ["k"], 600).first()["sum_var"] == pytest.approx(got[20], rel=0.15)
    assert priority_sample(ws, ["k"], 20).count() == 20 and 8 < poisson_sample(ws, ["k"], 20).count() < 32
    assert drop_one(ws.limit(6), "k", F.lit(0.5)).count() == 5
    assert fixed_rate_count(ws, ["k"], 1.0, ["k"]).count() == 60
    assert optimal_sum_var(ws.where("false"), [3]).first()["sum_var"] == 0


def test_pivotal_inclusion(spark):
    ws = spark.createDataFrame([(i, float(1 + i % 7 + 300 * (i == 3))) for i in range(80)], "k int, weight double").repartition(4)
    tau, hits, n = exact_threshold(ws, 10), {}, 25
    for seed in range(n):
        rows = pivotal_sample(ws, ["k"], 10, seed).collect()
        assert len(rows) == 10 and sum(r.adjusted for r in rows) == pytest.approx(ws.agg(F.sum("weight")).first()[0])
        for r in rows:
            hits[r.k] = hits.get(r.k, 0) + 1
    assert hits[3] == n and tau > 8


@pytest.mark.parametrize("kind", ["hold", "count"])
def test_baselines_are_unbiased_and_keep_totals(spark, kind):
    totals = {"a": 6, "b": 3, "c": 2, "d": 1, "e": 1}
    points = spark.createDataFrame([(k, i) for k, w in totals.items() for i in range(w)], "k string, unit int")
    n, mean = 40, {}
    for seed in range(n):
        if kind == "hold":
            s = as_dict(adaptive_hold(points, ["k"], 3, ["unit", "k"], ["k", "unit"], seed))
        else:
            s = as_dict(adaptive_count(points, ["k"], 3, ["k", "unit"], seed))
        assert len(s) == 3 and sum(s.values()) == pytest.approx(13)
        for k, a in s.items():
            mean[k] = mean.get(k, 0) + a / n
    ws = spark.createDataFrame(list(totals.items()), "k string, weight long")
    runs = aggregated_baseline(ws, ["k"], 3, kind, runs=300)
    means = {r.k: r.m for r in runs.groupBy("k").agg((F.sum("adjusted") / 300).alias("m")).collect()}
    for k, w in totals.items():
        assert mean.get(k, 0) == pytest.approx(w, abs=1.6) and means[k] == pytest.approx(w, abs=0.7)
    assert quality.total_variance(runs).first()["var_sum"] == pytest.approx(0, abs=1e-9)


def test_merging_and_estimates(spark, toy):
    parts = [aggregate_view(toy.where(F.col("server") == i), ["k"]).withColumnRenamed("weight", "adjusted") for i in range(6)]
    whole = as_dict(aggregate_view(toy, ["k"]), value="weight")
    assert as_dict(merge(parts, ["k"])) == pytest.approx(whole) == as_dict(merge(parts[::-1], ["k"]))
    two = merge_outer(merge(parts[:3], ["k"]), merge(parts[3:], ["k"]), ["k"])
    assert as_dict(two) == pytest.approx(whole)
    assert estimate(two, "k = 'none'").first()["estimate"] == 0
    assert route(two, F.length("k")).groupBy("recipient").count().count() == 2
    assert rekey(two, {"short": F.substring("k", 1, 2)}, ["adjusted"]).agg(F.sum("adjusted")).first()[0] == pytest.approx(sum(whole.values()))
    assert engine.merge_adaptively([engine.leaf_summaries(toy.where(F.col("server") == i), ["k"], 8, node="server") for i in range(3)], ["k"], 8).count() == 8


def test_validation(spark):
    rows = [("a", 1.0, 2.0), ("a", 0.0, 0.0), ("a", -1.0, 0.0), ("a", float("nan"), 0.0), (None, 1.0, 0.0), ("b", 0.0, 3.0), ("b", None, 0.0)]
    good, bad = validate(spark.createDataFrame(rows, "k string, weight double, h double"), ["k"], secondary=["h"])
    assert good.count() == 2 and sorted(r.reason for r in bad.collect()) == ["negative weight", "no weight", "no weight", "null key", "secondary without primary"]
    assert as_dict(engine.summarize_stream(good, ["k"], 3, ["weight"])) == {"a": 1.0}


def test_secondary_signed_and_expiring(spark, toy):
    three = toy.withColumn("h", 3 * F.col("weight"))
    s = engine.server_summary(three, ["k"], "server", 8, secondary=["h"])
    assert all(r.h == pytest.approx(3 * r.adjusted) for r in s.collect())
    signed = toy.withColumn("signed_weight", F.when(F.col("at") % 4 == 0, -F.col("weight")).otherwise(F.col("weight")))
    net = as_dict(signed.groupBy("k").agg(F.sum("signed_weight").alias("adjusted")))
    split = as_dict(engine.signed_summary(signed, ["k"], 99))
    assert split == pytest.approx(net)
    assert sum(as_dict(engine.signed_summary(signed, ["k"], 8)).values()) == pytest.approx(sum(net.values()))
    assert as_dict(engine.signed_summary(signed, ["k"], 99, mode="reset", order=["at"])) == pytest.approx({k: w for k, w in net.items() if w})
    out = engine.export_expired(toy, ["k"], 8, 5.0, "at")
    assert out.agg(F.sum("adjusted")).first()[0] == pytest.approx(toy.agg(F.sum("weight")).first()[0]) and 0 < out.where("resident").count() <= 8


def test_streams_of_whole_keys_are_not_sorted_in_one_task(spark, monkeypatch):
    points = spark.range(40_000).select((39_999 - F.col("id")).alias("at"), (F.col("id") * 7 % 1009).cast("int").alias("k"), (1 + F.col("id") % 5).alias("weight"), (F.col("id") % 3).alias("h")).repartition(5)
    truth = {r.k: (r.w, r.h) for r in points.groupBy("k").agg(F.sum("weight").alias("w"), F.sum("h").alias("h")).collect()}
    monkeypatch.setattr(engine, "reservoir_kernel", None)  # which takes in point by point
    exact = engine.summarize_stream(points, ["k"], 2000, ["at"], secondary=["h"], runs=2)
    assert exact.schema["k"].dataType == points.schema["k"].dataType and exact.columns == ["node", "run", "k", "adjusted", "h", "is_large", "tau"]
    rows = exact.collect()
    assert len(rows) == 2018 and all((r.adjusted, pytest.approx(r.h)) == truth[r.k] for r in rows)
    got = [sorted(map(tuple, engine.summarize_stream(points.repartition(n), ["k"], 50, ["at"], secondary=["h"], runs=3).collect())) for n in (2, 9)]
    assert got[0] == got[1] and len(got[0]) == 150 and sum(r[3] for r in got[0]) == pytest.approx(3 * sum(w for w, _ in truth.values()))


def test_net_weights_are_ordered_by_all_tasks(spark):
    points = spark.range(30_000).select((F.col("id") * 7919 % 30_000).alias("at"), F.when(F.col("id") % 11 != 0, F.col("id") % 900).alias("k"), (F.col("id") % 9 - 3).alias("signed_weight")).repartition(5)
    net = {r.k: r.w for r in points.groupBy("k").agg(F.sum("signed_weight").alias("w")).collect() if r.w}
    out = engine.signed_summary(points, ["k"], 2000, mode="reset", order=["at", "k"])
    assert "Coalesce 1" not in out._jdf.queryExecution().toString() and None in net
    assert as_dict(out) == net
    few = [sorted(map(str, engine.signed_summary(points.repartition(n), ["k"], 40, mode="reset", order=["at", "k"], runs=2).collect())) for n in (2, 7)]
    assert few[0] == few[1] and len(few[0]) == 80


def test_empty_inputs(spark):
    empty = spark.createDataFrame([], "at int, k string, weight double, server int")
    assert engine.summarize_stream(empty, ["k"], 3, ["at"]).count() == 0
    assert engine.server_summary(empty, ["k"], "server", 3).count() == 0
    assert pivotal_sample(empty, ["k"], 3).count() == 0


def test_pareto_totals(spark):
    for alpha, total in ((0.6, 459_918), (0.8, 31_570), (1, 8_831), (1.2, 4_609), (1.6, 2_524), (2, 1_916)):
        assert tables.pareto_weights(spark, alpha).agg(F.sum("weight")).first()[0] == total
    got = {r.k: r.normalized for r in optimal_sum_var(tables.pareto_weights(spark, 1.2), [100, 200]).collect()}
    assert got == {100: pytest.approx(0.00381314, rel=1e-4), 200: pytest.approx(0.0012289, rel=1e-4)}


@pytest.mark.parametrize("scheme", ["stream", "batch"])
def test_arrow_batches_do_not_matter(spark, scheme):
    points = spark.range(40_000).select(F.col("id").alias("at"), F.concat(F.lit("k"), F.col("id") * F.col("id") % 4999).alias("k"), (1.0 + F.col("id") % 7).alias("weight"), F.when(F.col("id") % 3 == 0, "a").otherwise("b").alias("server"))
    before, got = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch"), []
    try:
        for rows, parts in ((10_000, 8), (777, 1)):
            spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", rows)
            spark.conf.set("spark.sql.shuffle.partitions", parts)
            got.append(sorted(map(tuple, engine.leaf_summaries(points, ["k"], 50, node="server", order=["at"], scheme=scheme).collect())))
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
        spark.conf.set("spark.sql.shuffle.partitions", 8)
    assert got[0] == got[1] and len(got[0]) == 100


def kernels_planned(df):
    return df._jdf.queryExecution().executedPlan().toString().count("MapInArrow")


def test_tree_runs_one_kernel_a_level(spark, toy):
    """The number of kernels is that of the levels, in balanced trees, paths and trees whose leaves lie at several heights."""
    eight = toy.withColumn("leaf", F.col("at") % 8)
    balanced = FlowTree.balanced([str(i) for i in range(8)], 2, [20, 15, 10])
    assert kernels_planned(engine.run_tree(eight, ["k"], "leaf", balanced, order=["at"])) == len(balanced.levels()) == 4
    parent = {"0": "x", "1": "x", "2": "y", "x": "y", "3": "z", "y": "z", "4": "z", "5": "z", "z": None}
    uneven = FlowTree(parent, {n: 12 for n in parent})
    got = engine.run_tree(toy, ["k"], "server", uneven, order=["at"])
    assert kernels_planned(got) <= len(uneven.levels())
    flags = check_summary(got, ["k"], 12, aggregate_view(toy, ["k"])).first()
    assert all(flags[c] for c in flags.asDict())
    path = FlowTree({"0": "a", "1": "a", "2": "b", "3": "c", "4": "c", "5": "c", "a": "b", "b": "c", "c": None}, {n: 10 for n in "012345abc"})
    streams = engine.multi_stream_summary(toy, ["k"], "server", ["at"], 12, 10, 9, tree=path)
    flags = check_summary(streams, ["k"], 9, aggregate_view(toy, ["k"])).first()
    assert all(flags[c] for c in flags.asDict())


def test_each_node_has_its_scheme(toy):
    leaves = [str(i) for i in range(6)]
    names = dict(zip(leaves, ("stream", "simple", "batch", "stream", "simple", "batch")))
    tree = FlowTree({**dict.fromkeys(leaves, "root"), "root": None}, {**dict.fromkeys(leaves, 10), "root": 8}, {**names, "root": "stream"})
    truth = aggregate_view(toy, ["k"])
    flags = check_summary(engine.run_tree(toy, ["k"], "server", tree, order=["at"]), ["k"], 8, truth).first()
    assert all(flags[c] for c in flags.asDict())
    loose = FlowTree(tree.parent, tree.capacity, {**names, "root": "priority"})
    assert engine.run_tree(toy, ["k"], "server", loose, order=["at"]).count() == 8
    with pytest.raises(ValueError):
        FlowTree(tree.parent, tree.capacity, {"root": "guess"})


def test_unusable_points_and_names(spark, toy):
    rows = [("a", 1.0), ("a", float("nan")), (None, 1.0), ("b", -2.0), ("b", None), ("c", 0.0), ("b", 4.0)]
    points = spark.createDataFrame([(*r, i) for i, r in enumerate(rows)], "k string, weight double, at int")
    for scheme in engine.SCHEMES:
        assert as_dict(engine.leaf_summaries(points, ["k"], 5, node="k", order=["at"], scheme=scheme)) == {"a": 1.0, "b": 4.0}
    with pytest.raises(Exception, match="null key|no weight|negative weight"):
        engine.summarize_stream(points, ["k"], 5, ["at"], invalid="fail").count()
    for name in ("node", "RUN", "tau", "adjusted", "is_large"):
        with pytest.raises(ValueError):
            engine.leaf_summaries(toy.withColumnRenamed("k", name), [name], 5)
    with pytest.raises(ValueError):
        engine.leaf_summaries(toy.withColumn("h", F.lit(1)), ["k"], 5, secondary=["k"])


def test_many_runs_are_dealt_and_independent(toy):
    truth = aggregate_view(toy, ["k"])
    runs = engine.summarize_stream(toy, ["k"], 8, ["at"], runs=40).cache()
    assert [r.n for r in runs.groupBy("run").agg(F.count("*").alias("n")).orderBy("run").collect()] == [8] * 40
    assert quality.total_variance(runs).first()["var_sum"] == pytest.approx(0, abs=1e-6)
    assert runs.select("run", "k").distinct().groupBy("k").count().where("count < 40").count() > 0
    few = engine.summarize_stream(toy, ["k"], 8, ["at"], runs=13)
    assert sorted(map(tuple, few.collect())) == sorted(map(tuple, runs.where("run < 13").collect()))
    got = quality.subset_variance(runs, truth, ["k"], F.lit(True), 40).first()
    assert got["variance"] == pytest.approx(0, abs=1e-3) and got["sum_of_variances"] > 0


def test_contract_and_recipients(spark, toy, tmp_path):
    from subsetsum.operators.algebra import send
    from subsetsum.operators.summary import WeightSummary

    s = engine.server_summary(toy, ["k"], "server", 8)
    good = WeightSummary(s, ("k",), 8)
    assert good.validate().count() == 0 and good.meta().first()["size"] == 8
    assert good.estimate("k like 'k1%'").first()["estimate"] >= 0 and good.merge(good).agg(F.sum("adjusted")).first()[0] == pytest.approx(2 * s.agg(F.sum("adjusted")).first()[0])
    assert {r.reason for r in WeightSummary(s.unionByName(s), ("k",), 8).validate().collect()} == {"key repeated"}
    assert {r.reason for r in WeightSummary(s, ("k",), 7).validate().collect()} == {"too many keys"}
    low = s.withColumn("adjusted", F.when(F.col("is_large"), F.col("adjusted")).otherwise(F.col("tau") / 2))
    assert {r.reason for r in WeightSummary(low, ("k",), 8).validate().collect()} == {"weight below the threshold"}
    folders = send(s, F.when(F.length("k") > 2, "long"), str(tmp_path / "out"))
    back = [spark.read.parquet(f).count() for f in folders.values()]
    assert sum(back) == 8 and len(folders) <= 2


def test_joins(spark):
    from subsetsum.operators.joins import as_of_join, drop_replays, pivoted, range_join

    points = spark.createDataFrame([(i, i % 3, float(i * 7 % 23)) for i in range(60)], "at int, g int, x double")
    versions = spark.createDataFrame([(i, i % 3) for i in range(0, 60, 4)], "version int, g int")
    got = {r.at: r.version for r in as_of_join(points, versions, "at", "version", ["g"]).collect()}
    assert got == {i: max((v for v in range(0, 60, 4) if v % 3 == i % 3 and v <= i), default=None) for i in range(60)}
    spans = spark.createDataFrame([(j, j * 1.5, j * 1.5 + j % 4) for j in range(12)], "j int, low double, high double")
    met = sorted((r.at, r.j) for r in range_join(points, spans, "x", "low", "high", 2.0).collect())
    assert met == sorted((i, j) for i in range(60) for j in range(12) if j * 1.5 <= i * 7 % 23 < j * 1.5 + j % 4)
    assert drop_replays(points.unionByName(points), ["at"]).count() == 60
    wide = pivoted(points, ["g"], "at", ["0", "1"], F.sum("x")).collect()
    assert {r.g: (r["0"], r["1"]) for r in wide} == {0: (0.0, None), 1: (None, 7.0), 2: (None, None)}
