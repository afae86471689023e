"""Every query with SQL against DuckDB; the others run and show what they should."""

import datetime
import math

import duckdb
import pytest

from subsetsum.queries import QUERIES, SQL

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
#: Grids that run again under the name of their claims, which have SQL.
GRIDS = {name for name in QUERIES if name.startswith(("compare_", "ablate_")) and name.replace("compare_", "claims_").replace("ablate_", "claims_ablate_") in SQL}


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"create view {t} as select * from '{sf_dir}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None).isoformat()
    if isinstance(v, datetime.date):
        return datetime.datetime(v.year, v.month, v.day).isoformat()
    return float(v) if not isinstance(v, (str, type(None), bool)) else v


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_sql(spark, sf_dir, duck, name):
    got, want = QUERIES[name](spark, sf_dir), duck.sql(SQL[name])
    assert sorted(got.columns) == sorted(want.columns)
    order = sorted(got.columns)
    a = sorted((tuple(plain(r[c]) for c in order) for r in got.collect()), key=str)
    b = sorted((tuple(map(plain, r)) for r in want.project(", ".join(f'"{c}"' for c in order)).fetchall()), key=str)
    assert len(a) == len(b)
    for x, y in zip(a, b):
        assert all(p == q or (isinstance(p, float) and math.isclose(p, q, rel_tol=1e-9, abs_tol=1e-9)) for p, q in zip(x, y)), (x, y)


def test_methods_rank_as_reported(spark, sf_dir):
    rows = {r.method: r.ratio for r in QUERIES["compare_pareto_sizes"](spark, sf_dir).where("k = 100").collect()}
    assert rows["stream"] < 1.6 and rows["servers"] < 1.6 and rows["count"] > 1.1 * min(rows["stream"], rows["servers"])
    worst = {(r.dataset, r.method): r.ratio for r in QUERIES["hold_worst_case"](spark, sf_dir).collect()}
    assert worst["huge 32", "hold"] > 3 * worst["huge 32", "optimum"]


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL) - GRIDS))
def test_other_queries_run(spark, sf_dir, name):
    assert QUERIES[name](spark, sf_dir).count() > 0


def test_asof_covers_every_event(spark, sf_dir):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "ts").toPandas()
    got = QUERIES["asof_summary_all"](spark, sf_dir).toPandas()
    assert sorted(got["event_id"]) == sorted(events["event_id"])
    starts = sorted(set(got["summary_start"]))
    rows = events.merge(got, on="event_id")
    assert all(start == max(s for s in starts if s <= ts) for ts, start in zip(rows["ts"], rows["summary_start"]))


@pytest.fixture(scope="module")
def many_parts(spark, tmp_path_factory):
    """More parts than the 100,000 that the exact summaries once had room for."""
    path = str(tmp_path_factory.mktemp("many"))
    lines = spark.range(103_100).selectExpr(
        "id % 103000 l_partkey", "id l_orderkey", "cast(1 as int) l_linenumber", "id % 7 l_suppkey", "cast(1 + id % 50 as double) l_quantity", "cast(1 + id % 90 as double) l_extendedprice",
        "case when id % 50 = 0 then 'R' else 'A' end l_returnflag", "timestamp_ntz'1996-01-01 00:00:00' l_shipdate",
    )
    lines.write.parquet(f"{path}/lineitem.parquet")
    spark.range(103_100).selectExpr("id o_orderkey", "id % 11 o_custkey").write.parquet(f"{path}/orders.parquet")
    return path


ROOMY = ["stream_exact_when_roomy", "servers_exact_when_roomy", "secondary_exact_when_roomy", "signed_exact_when_roomy", "deletions_exact_when_roomy", "signed_split_totals"]


@pytest.mark.parametrize("name", ROOMY)
def test_roomy_queries_have_room_for_every_key(spark, many_parts, name):
    con = duckdb.connect()
    for t in ("lineitem", "orders"):
        con.sql(f"create view {t} as select * from '{many_parts}/{t}.parquet/*.parquet'")
    got, want = QUERIES[name](spark, many_parts), con.sql(SQL[name])
    order = ", ".join(f'"{c}"' for c in got.columns)
    a, b = ([tuple(map(plain, r)) for r in rows] for rows in (got.collect(), want.project(order).fetchall()))
    assert len(a) == len(b) and sorted(a) == [pytest.approx(y) for y in sorted(b)]


#: Queries that enumerate exact distributions: once of made-up points, now of what lineitem holds.
SMALL = ["fig2_moments", "subset_variances", "independent_sums", "aggregated_stream_is_optimal", "fig3_sumvar", "fig3_distribution", "repeat_family", "competitive_ratio", "order_pair_gap", "pareto_weights"]


@pytest.fixture(scope="module", params=["skewed", "one flag missing", "one line", "nothing"])
def few_lines(request, spark, tmp_path_factory):
    n = {"skewed": 40, "one flag missing": 9, "one line": 1, "nothing": 0}[request.param]
    path = str(tmp_path_factory.mktemp("few"))
    flags = "'R'" if n == 1 else "elt(1 + id % 2, 'A', 'N')" if n == 9 else "case when id < 25 then 'R' when id < 36 then 'N' when id < 38 then null else 'A' end"
    lines = spark.range(n).selectExpr("nullif(id * id % 11, 9) l_orderkey", "nullif(id % 13, 5) l_partkey", f"{flags} l_returnflag", "case when id % 3 = 0 then 'O' else 'F' end l_linestatus")
    lines.coalesce(1).write.parquet(f"{path}/lineitem.parquet")
    return path


@pytest.mark.parametrize("name", SMALL)
def test_small_distributions_follow_the_table(spark, few_lines, name):
    con = duckdb.connect()
    con.sql(f"create view lineitem as select * from '{few_lines}/lineitem.parquet/*.parquet'")
    got, want = QUERIES[name](spark, few_lines), con.sql(SQL[name])
    assert sorted(got.columns) == sorted(want.columns)
    order = ", ".join(f'"{c}"' for c in got.columns)
    a, b = (sorted((tuple(map(plain, r)) for r in rows), key=str) for rows in (got.collect(), want.project(order).fetchall()))
    assert len(a) == len(b)
    for x, y in zip(a, b):
        assert all(p == q or (isinstance(p, float) and math.isclose(p, q, rel_tol=1e-9, abs_tol=1e-9)) for p, q in zip(x, y)), (x, y)
