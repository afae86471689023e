import pytest
from pyspark.sql import functions as F

from subsetsum.streaming.store import SummaryStore, period_summary, stateful_summary, window_summaries, window_totals


@pytest.fixture
def folder(spark, tmp_path, sf_dir):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "ts", "user_id", F.round(F.col("value") * 100).cast("long").alias("weight"))
    events.repartition(4).write.parquet(str(tmp_path / "in"))
    return tmp_path, events


def test_store_keeps_totals_and_replays(spark, folder):
    path, events = folder
    store = SummaryStore(str(path / "store"), ["user_id"], 10)
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(str(path / "in"))
    store.start(stream, str(path / "ck")).awaitTermination(120)
    assert store.versions(spark) == [0, 1, 2, 3]
    last = store.latest(spark, events)
    total = events.agg(F.sum("weight")).first()[0]
    assert last.count() == 10 and last.agg(F.sum("adjusted")).first()[0] == pytest.approx(total)
    before = sorted(map(tuple, last.collect()))
    store.update(spark.read.parquet(str(path / "in")).where("false"), 2)
    again = SummaryStore(str(path / "store"), ["user_id"], 10)
    assert again.versions(spark) == [0, 1, 2, 3] and sorted(map(tuple, again.latest(spark, events).collect())) == before


def test_stateful_operator(spark, folder):
    path, events = folder
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(str(path / "in")).withColumn("shard", (F.col("user_id") % 2).cast("int"))
    q = stateful_summary(stream, "shard", "user_id", 4).writeStream.outputMode("update").format("memory").queryName("held").option("checkpointLocation", str(path / "ck2")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    rows = spark.table("held").collect()
    last = {r.shard: max(x.points for x in rows if x.shard == r.shard) for r in rows}
    got = {s: sum(r.adjusted for r in rows if r.shard == s and r.points == n) for s, n in last.items()}
    want = {r.shard: r.s for r in events.groupBy((F.col("user_id") % 2).cast("int").alias("shard")).agg(F.sum("weight").alias("s")).collect()}
    assert got == pytest.approx(want)


def test_windows_and_periods(spark, folder):
    _, events = folder
    days = window_summaries(events, ["user_id"], 1000, "ts", "1 day")
    got = period_summary(days, ["user_id"], "2024-01-05", "2024-01-15", 1000)
    want = events.where("ts >= '2024-01-05' and ts < '2024-01-15'").groupBy("user_id").agg(F.sum("weight").alias("w")).where("w > 0")
    assert {r.user_id: r.adjusted for r in got.collect()} == {r.user_id: r.w for r in want.collect()}
    assert window_totals(events, ["user_id"], "ts", "1 day", "1 hour").agg(F.sum("weight")).first()[0] == events.agg(F.sum("weight")).first()[0]


def test_store_keeps_the_last_versions(spark, tmp_path):
    store = SummaryStore(str(tmp_path / "pruned"), ["k"], 5, keep=2)
    for n in range(5):
        store.update(spark.createDataFrame([(f"k{i % 9}", float(i + n)) for i in range(20)], "k string, weight double"), n)
    assert store.versions(spark) == [3, 4]
    again = spark.createDataFrame([(f"k{i % 9}", float(i + 4)) for i in range(20)], "k string, weight double")
    before = sorted(map(tuple, store.latest(spark, again).collect()))
    store.update(again, 4)
    assert sorted(map(tuple, store.latest(spark, again).collect())) == before


def test_expired_keys_are_exported_as_they_expire(spark, tmp_path):
    """Everything expires once the clock has moved on: what was sent adds up to all weight of the shards that ended."""
    import datetime

    from subsetsum.streaming.store import export_expired_stream

    start = datetime.datetime(2024, 1, 1)
    schema = "s int, k string, ts timestamp, weight double"
    for n in range(4):
        rows = [(i % 2, f"k{(i * i + n) % 13}", start + datetime.timedelta(seconds=n * 100 + i), float(1 + i % 4)) for i in range(60)]
        if n == 3:
            rows = [(9, "tick", start + datetime.timedelta(days=2), 1.0)]
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    out = export_expired_stream(stream, "s", "k", "ts", 6, 30.0, "10 seconds")
    query = out.writeStream.format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "ck")).outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    got = spark.read.parquet(str(tmp_path / "out")).toPandas()
    for shard in (0, 1):
        want = 3 * sum(1 + i % 4 for i in range(60) if i % 2 == shard)
        assert abs(got[got["s"] == shard]["adjusted"].sum() - want) < 1e-6
    assert (got["s"] == 9).sum() == 0
