import pytest

from subsetsum.functions.sqlapi import register


def test_table_function(spark):
    register(spark)
    spark.range(500).selectExpr("cast(id % 40 as string) key", "cast(1 + id % 7 as double) weight", "id % 2 shard", "id").createOrReplaceTempView("sqlapi_points")
    rows = spark.sql("select * from weight_summary(table(select * from sqlapi_points) partition by shard order by (id), 10, 1)").collect()
    assert len(rows) == 20
    assert sum(r.adjusted for r in rows) == pytest.approx(sum(1 + i % 7 for i in range(500)))
