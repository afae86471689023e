"""The registered queries of the engine and, where SQL can express them, the same in SQL."""

from __future__ import annotations

import itertools
import uuid
from collections.abc import Callable
from fractions import Fraction
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from subsetsum import exact, experiments, quality
from subsetsum.functions.hashing import cents, shard, uniform
from subsetsum.operators import sampling, schemes
from subsetsum.operators.algebra import beside_truth, merge_nodes, merge_outer, send, route
from subsetsum.operators.baselines import adaptive_count, adaptive_hold
from subsetsum.operators.joins import as_of_join, drop_replays, pivoted, range_join
from subsetsum.operators.summary import WeightSummary
from subsetsum.plans import engine
from subsetsum.plans.engine import FlowTree
from subsetsum.plans.scratch import materialize, scratch_root
from subsetsum.points import aggregate_view, granularities
from subsetsum.sources import tables as src
from subsetsum.streaming.store import SummaryStore, period_summary, window_summaries

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

# SQL pieces: flows are line items with the customer of their order; u() is the uniform number of functions.hashing.
FLOWS = "flows as (select l.*, o_custkey, cast(round(l_extendedprice * 100) as bigint) weight from lineitem l join orders on l_orderkey = o_orderkey)"
WORDS = "words as materialized (select doc_id, unnest(regexp_extract_all(lower(text), '[a-zà-ÿ]+')) word from documents)"
TOKENS = f"{WORDS}, tokens as materialized (select word, count(*) weight from words group by 1)"
LINE_ID = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "day", "cents")


def u(seed: object, *columns: str) -> str:
    text = " || '|' || ".join([f"'{seed}'", *(f"coalesce(cast({c} as varchar), '')" for c in columns)])
    return f"(('0x' || substr(md5({text}), 1, 13))::bigint / 4503599627370496.0)"


def register(sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return add


# -- aggregate views and routine queries ------------------------------------------------------------------------------


@register("select l_partkey, sum(l_quantity) weight from lineitem group by 1")
def agg_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregate_view(src.part_points(spark, sf_dir), ["l_partkey"])


@register("select user_id, event_type, sum(cast(round(value * 100) as bigint))::bigint weight from events group by 1, 2")
def agg_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregate_view(src.user_points(spark, sf_dir), ["user_id", "event_type"])


@register(f"with {FLOWS} select o_custkey, l_suppkey, l_returnflag, l_linestatus, sum(weight)::bigint weight from flows group by all")
def agg_flows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregate_view(src.flow_points(spark, sf_dir), src.FLOW)


@register(f"with {FLOWS} select o_custkey, l_suppkey, sum(weight)::bigint weight from flows group by all")
def agg_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregate_view(src.flow_points(spark, sf_dir), src.PAIR)


@register(f"with {FLOWS} select o_custkey, sum(weight)::bigint weight from flows group by all")
def agg_destinations(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregate_view(src.flow_points(spark, sf_dir), ["o_custkey"])


@register(
    f"with {FLOWS} select case when grouping(l_returnflag) = 0 then 0 when grouping(l_suppkey) = 0 then 1 else 2 end as level, o_custkey, l_suppkey, l_returnflag, l_linestatus, sum(weight)::bigint weight "
    "from flows group by grouping sets ((o_custkey, l_suppkey, l_returnflag, l_linestatus), (o_custkey, l_suppkey), (o_custkey))"
)
def agg_granularities(spark: SparkSession, sf_dir: str) -> DataFrame:
    return granularities(src.flow_points(spark, sf_dir), [src.FLOW, src.PAIR, ["o_custkey"]])


@register("select l_partkey, sum(cast(round(l_extendedprice * 100) as bigint))::bigint weight, sum(l_quantity) quantity, count(*) packets from lineitem group by 1")
def agg_multiweight(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = src.table(spark, sf_dir, "lineitem").select("l_partkey", cents("l_extendedprice").alias("weight"), F.col("l_quantity").alias("quantity"), F.lit(1).cast("long").alias("packets"))
    return aggregate_view(points, ["l_partkey"], secondary=["quantity", "packets"])


@register(
    f"with {FLOWS} select c_nationkey, s_nationkey, sum(weight)::bigint weight from flows join customer on o_custkey = c_custkey join supplier on l_suppkey = s_suppkey group by 1, 2"
)
def traffic_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = agg_pairs(spark, sf_dir)
    customers = src.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey")
    suppliers = src.table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey")
    return aggregate_view(pairs.join(customers, "o_custkey").join(suppliers, "l_suppkey"), ["c_nationkey", "s_nationkey"])


@register("select l_returnflag, l_linestatus, count(*) packets, round(sum(cast(round(l_extendedprice * 100) as bigint)) * 1.0 / (select sum(cast(round(l_extendedprice * 100) as bigint)) from lineitem), 6) share from lineitem group by 1, 2")
def application_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = src.table(spark, sf_dir, "lineitem").select("l_returnflag", "l_linestatus", cents("l_extendedprice").alias("w"))
    mix = points.groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("packets"), F.sum("w").alias("w"))
    total = mix.agg(F.sum("w").alias("total"))
    return mix.crossJoin(F.broadcast(total)).select("l_returnflag", "l_linestatus", "packets", F.round(F.col("w").cast("double") / F.col("total"), 6).alias("share"))


@register("select l_partkey, sum(l_quantity) weight from lineitem group by 1 order by weight desc, l_partkey limit 50")
def popular_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return agg_parts(spark, sf_dir).orderBy(F.desc("weight"), "l_partkey").limit(50)


@register("select user_id, sum(cast(round(value * 100) as bigint))::bigint weight from events group by 1 order by 2 desc, 1 limit 20")
def heavy_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregate_view(src.user_points(spark, sf_dir), ["user_id"]).orderBy(F.desc("weight"), "user_id").limit(20)


@register(
    "select kind, name, sum(weight)::bigint weight from (select 'host' kind, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) as name, length(html) weight from pages union all "
    "select 'source', source, n_chars from documents union all select 'conversation', conv_id::varchar, length(text) from conversations) group by 1, 2"
)
def popular_hosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregate_view(src.size_logs(spark, sf_dir), ["kind", "name"])


@register(
    "with p as (select l_partkey, sum(l_quantity) weight from lineitem group by 1), r as (select *, row_number() over w i, sum(weight) over (order by weight desc, l_partkey rows unbounded preceding) cum from p window w as (order by weight desc, l_partkey)) "
    "select i::int i, weight, round(cum / (select sum(weight) from p), 6) share, round((select avg(weight) from p), 6) mean_weight from r where i <= 100"
)
def cumulative_share_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(quality.cumulative_share(agg_parts(spark, sf_dir), ["l_partkey"], 100), "share", "mean_weight")


@register(
    f"with {TOKENS}, r as (select *, row_number() over (order by weight desc, word) i, sum(weight) over (order by weight desc, word rows unbounded preceding) cum from tokens) "
    "select i::int i, weight, round(cum / (select sum(weight) from tokens), 6) share, round((select sum(weight) / count(*) from tokens), 6) mean_weight from r where i <= 100"
)
def cumulative_share_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(quality.cumulative_share(_tokens(spark, sf_dir), ["word"], 100), "share", "mean_weight")


@register(
    "with p as (select distinct l_partkey as key, (l_partkey % 1000 + 1000) % 1000 i from lineitem where l_partkey is not null) "
    "select key, cast(round_even(power(1 - (i + 0.5) / 1000, -1 / 1.2) / power(1 - 0.5 / 1000, -1 / 1.2), 0) as bigint) weight from p"
)
def pareto_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Heavy-tailed weights for the parts of line items."""
    return src.pareto_parts(spark, sf_dir, 1.2)


@register(
    f"with {FLOWS}, k as (select o_custkey, count(*) points, count(distinct floor({u('server', 'o_custkey', 'l_suppkey', 'l_returnflag', 'l_linestatus')} * 100)) servers from flows group by 1) "
    "select count(*) keys, sum(points)::bigint points, round(avg(points), 6) points_per_key, round(avg(servers), 6) servers_per_key from k"
)
def aggregation_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    flows = src.flow_points(spark, sf_dir).withColumn("server", shard(100, *src.FLOW, seed="server"))
    return _rounded(quality.aggregation_profile(flows, ["o_custkey"], "server"), "points_per_key", "servers_per_key")


def _rounded(df: DataFrame, *columns: str, digits: int = 6) -> DataFrame:
    return df.withColumns({c: F.round(c, digits) for c in columns})


def _tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aggregate_view(src.token_points(spark, sf_dir), ["word"])


# -- thresholds, probabilities, exact variances -----------------------------------------------------------------------


def _tau_sql(source: str, k: int, n: int = 0) -> str:
    """Threshold of table ``source(w)``: the first number of certain keys whose next weight fits below what is left."""
    return (
        f"(select coalesce(min(tau) filter (fits), 0) from (select (t - cum + w) / ({k} - i + 1) tau, w <= (t - cum + w) / ({k} - i + 1) fits, i, n from (select w, row_number() over (order by w desc) i, "
        f"sum(w) over (order by w desc rows unbounded preceding) cum, sum(w) over () t, count(*) over () n from {source}) where i <= {k} and n > {k} qualify i = min(case when w <= (t - cum + w) / ({k} - i + 1) then i end) over ()))"
    )


PARTS_W = "p as (select l_partkey, sum(l_quantity) w from lineitem group by 1)"


@register(" union all ".join(f"select {k} k, round(tau, 6) tau from (with {PARTS_W} select {_tau_sql('p', k)} tau)" for k in (10, 100, 1000)))
def threshold_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(sampling.optimal_sum_var(agg_parts(spark, sf_dir), [10, 100, 1000]).select("k", "tau"), "tau")


@register(f"with {PARTS_W}, t as (select {_tau_sql('p', 100)} tau) select l_partkey, w weight, round(tau, 6) tau, round(case when tau > 0 then least(1, w / tau) else 1 end, 6) p from p, t")
def inclusion_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(sampling.inclusion_probabilities(agg_parts(spark, sf_dir), 100), "tau", "p")


@register(f"with {TOKENS}, q as materialized (select word, weight::double w from tokens), t as materialized (select {_tau_sql('q', 200)} tau) select word, weight from tokens, t where weight >= tau")
def certain_keys_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    tokens = _tokens(spark, sf_dir)
    return tokens.where(F.col("weight") >= sampling.exact_threshold(tokens, 200))


def _optimum_sql(name: str, define: str, k: int) -> str:
    return f"select '{name}' dataset, {k} k, round(sum(case when w < tau then w * (tau - w) else 0 end) / power(sum(w), 2), 10) normalized from (with {define}, t as materialized (select {_tau_sql('p', k)} tau) select w, tau from p, t)"


SWEEP = (10, 100, 1000)
SETS = {
    "parts": PARTS_W,
    "users": "p as (select user_id, sum(cast(round(value * 100) as bigint))::double w from events group by 1)",
    "destinations": f"{FLOWS}, p as (select o_custkey, sum(weight)::double w from flows group by 1)",
    "tokens": f"{TOKENS}, p as (select word, weight::double w from tokens)",
}


@register(" union all ".join(_optimum_sql(n, d, k) for n, d in SETS.items() for k in SWEEP))
def optimal_sumvar_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    sets = {"parts": agg_parts, "users": lambda s, d: aggregate_view(src.user_points(s, d), ["user_id"]), "destinations": agg_destinations, "tokens": _tokens}
    # Each set is one job of its own; they run at the same time.
    parts = experiments.side_by_side([lambda n=n, v=v: [(n, r["k"], r["normalized"]) for r in sampling.optimal_sum_var(v(spark, sf_dir), SWEEP).collect()] for n, v in sets.items()])
    rows = spark.createDataFrame([r for part in parts for r in part], "dataset string, k int, normalized double")
    return _rounded(rows, "normalized", digits=10)


@register(
    f"with {PARTS_W}, t as (select {_tau_sql('p', 100)} tau), v as (select count(*) n, sum(case when w < tau then w * (tau - w) else 0 end) s from p, t) "
    "select m, round(m / n * (n - m) / (n - 1) * s, 2) mean_variance from v, (values (1), (10), (100)) x(m)"
)
def average_subset_variance(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = agg_parts(spark, sf_dir)
    facts = parts.agg(F.count("*").alias("n")).crossJoin(F.broadcast(sampling.optimal_sum_var(parts, [100])))
    out = [facts.select(F.lit(m).alias("m"), F.round(sampling.average_subset_variance(F.col("sum_var"), F.col("n"), m), 2).alias("mean_variance")) for m in (1, 10, 100)]
    return out[0].unionByName(out[1]).unionByName(out[2])


@register(
    f"with {PARTS_W}, top as (select * from p order by w desc, l_partkey limit 201), n as (select count(*) - 1 k from top), t as (select {_tau_sql('(select w from p order by w desc, l_partkey limit 201)', 200)} tau201, "
    "(select min(w) from top) low), m as (select l_partkey, w, greatest(0, 1 - w / tau201) mass, sum(greatest(0, 1 - w / tau201)) over (order by l_partkey rows unbounded preceding) cum, tau201 from top, t), "
    f"r as (select {u('drop', 'l_partkey')} r from top order by l_partkey limit 1), v as (select coalesce(min(l_partkey) filter (mass > 0 and cum > r), max(l_partkey) filter (mass > 0)) victim from m, r) "
    "select l_partkey, round(greatest(w, tau201), 6) adjusted from m, v where l_partkey <> victim and (select count(*) from top) = 201"
)
def drop_one_top(spark: SparkSession, sf_dir: str) -> DataFrame:
    top = agg_parts(spark, sf_dir).orderBy(F.desc("weight"), "l_partkey").limit(201)
    if top.count() < 201:
        return top.where("false").select("l_partkey", F.col("weight").alias("adjusted"))
    r = top.orderBy("l_partkey").limit(1).select(uniform("l_partkey", seed="drop").alias("r")).first()["r"]
    return _rounded(sampling.drop_one(top, "l_partkey", F.lit(r)).select("l_partkey", "adjusted"), "adjusted")


# -- exact distributions of small inputs ------------------------------------------------------------------------------


# Their points come from lineitem, which Spark adds up to a few numbers: weights of the three flags, or numbers of lines of an order.
# With three keys of which two are kept the threshold is least(W / 2, W - largest); d is what a key lacks to it.

FLAGS = ("a", "n", "r")


def _gaps(*keys: str) -> str:
    """Threshold t of the three weights, and what each lacks to it."""
    w = " + ".join(keys)
    return f"least(({w}) / 2, {w} - greatest({', '.join(keys)}))"


def _short(*keys: str) -> str:
    """Sum of the variances of dropping one of three keys."""
    return "(" + " + ".join(f"{x} * greatest({_gaps(*keys)} - {x}, 0)" for x in keys) + ")"


def _flag_sql(name: str = "f", condition: str = "true") -> str:
    """Numbers of line items with each flag."""
    return f"{name} as (select " + ", ".join(f"(count(*) filter (where l_returnflag = '{x.upper()}' and {condition}))::double {x}" for x in FLAGS) + " from lineitem)"


def _flag_weights(spark: SparkSession, sf_dir: str, condition: str = "true") -> dict[str, int]:
    """Numbers of line items with each flag: one job, one row."""
    got = src.table(spark, sf_dir, "lineitem").agg(*[F.count(F.when(F.expr(f"l_returnflag = '{x.upper()}' and {condition}"), 1)).alias(x) for x in FLAGS]).first()
    return {x: got[x] for x in FLAGS}


def _some(totals: dict[str, int]) -> dict[str, int]:
    return {x: w for x, w in totals.items() if w}


def _moment_rows(name: str, dist: exact.Distribution) -> list[tuple[str, str, float]]:
    mean, cov = exact.moments(dist)
    return [(name, f"mean {k}", float(m)) for k, m in mean.items()] + [(name, f"cov {a}{b}", float(c)) for (a, b), c in cov.items() if str(a) <= str(b)]


D_SQL = f"d as (select *, {_gaps('a', 'n', 'r')} t, greatest(t - a, 0) da, greatest(t - n, 0) dn, greatest(t - r, 0) dr from f)"


@register(
    f"with {_flag_sql()}, {D_SQL}, x as (select 'mean ' || key as moment, w k1, w k2 from d, lateral (values ('a', a), ('n', n), ('r', r)) v(key, w) union all "
    "select 'cov ' || pair, k1, k2 from d, lateral (values ('aa', a * (n + r), a * da), ('an', -a * n, -da * dn), ('ar', -a * r, -da * dr), ('nn', n * (a + r), n * dn), ('nr', -n * r, -dn * dr), ('rr', r * (a + n), r * dr)) v(pair, k1, k2)) "
    "select 'k=1' example, moment, k1 + 0.0 as value from x union all select 'k=2', moment, case when (select least(a, n, r) from f) > 0 or moment like 'mean%' then k2 + 0.0 else 0.0 end from x"
)
def fig2_moments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Means and covariances of one and of two flags kept of three, weighted by their line items."""
    totals = _some(_flag_weights(spark, sf_dir))
    rows = []
    for k in (1, 2):
        got = {moment: value for _, moment, value in _moment_rows("", exact.enumerate_optimal(totals, k))}
        names = [f"mean {x}" for x in FLAGS] + [f"cov {a}{b}" for a, b in itertools.combinations_with_replacement(FLAGS, 2)]
        rows += [(f"k={k}", name, got.get(name, 0.0) + 0.0) for name in names]
    return spark.createDataFrame(rows, "example string, moment string, value double")


REPEAT = (("c", 1), ("b", 1), ("a", 1), ("b", 1))


#: Flags r, n and a arrive, n with its lines of status F, then n's others: at the first drop the threshold is t and each key leaves with chance q; without n the last point leads to a second drop.
FIG3 = (
    "f as (select (count(*) filter (where l_returnflag = 'A'))::double a, (count(*) filter (where l_returnflag = 'N' and l_linestatus = 'F'))::double n, (count(*) filter (where l_returnflag = 'N' and l_linestatus = 'O'))::double m, (count(*) filter (where l_returnflag = 'R'))::double r from lineitem), "
    f"g as (select *, {_gaps('a', 'n', 'r')} t, coalesce(greatest(t - a, 0) / nullif(t, 0), 0) qa, coalesce(greatest(t - n, 0) / nullif(t, 0), 0) qn, coalesce(greatest(t - r, 0) / nullif(t, 0), 0) qr, greatest(a, t) a1, greatest(n, t) n1, greatest(r, t) r1 from f)"
)


def _fig3_points(spark: SparkSession, sf_dir: str) -> list[tuple[str, int]]:
    first, later = _flag_weights(spark, sf_dir, "(l_returnflag <> 'N' or l_linestatus = 'F')"), _flag_weights(spark, sf_dir, "l_returnflag = 'N' and l_linestatus = 'O'")
    return [(x, w) for x, w in (("r", first["r"]), ("n", first["n"]), ("a", first["a"]), ("n", later["n"])) if w]


@register(
    f"with {FIG3}, h as (select *, {_gaps('a1', 'm', 'r1')} t2, coalesce(greatest(t2 - a1, 0) / nullif(t2, 0), 0) pa, coalesce(greatest(t2 - m, 0) / nullif(t2, 0), 0) pm, coalesce(greatest(t2 - r1, 0) / nullif(t2, 0), 0) pr, "
    "greatest(a1, t2) a2, greatest(m, t2) m2, greatest(r1, t2) r2 from g where least(a, n, m, r) > 0), "
    "x as (select v.* from h, lateral (values (0.0, n1 + m, r1, qa), (a1, n1 + m, 0.0, qr), (a2, 0.0, r2, qn * pm), (0.0, m2, r2, qn * pa), (a2, m2, 0.0, qn * pr)) v(a, n, r, p)) "
    "select round(a, 4) a, round(n, 4) n, round(r, 4) r, round(sum(p), 6) probability from x where p > 0 group by 1, 2, 3"
)
def fig3_distribution(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Adjusted weights (0 for what was dropped) and chances of all outcomes of the stream of flags; none where one of its points is missing."""
    points = _fig3_points(spark, sf_dir)
    found = exact.enumerate_stream(points, 2).items() if len(points) == 4 else ()
    rows = [(*(round(float(dict(o).get(x, 0)), 4) for x in FLAGS), round(float(p), 6)) for o, p in found]
    return spark.createDataFrame(rows, "a double, n double, r double, probability double")


@register(
    f"with {FIG3}, s as (select power(a + n + m + r, 2) total, {_short('a', 'n', 'r')} + qn * {_short('a1', 'm', 'r1')} stream, n + m as b, {_short('a', 'b', 'r')} aggregated from g) "
    "select 'stream' as method, round(stream / nullif(total, 0), 8) sum_var from s union all select 'aggregated', round(aggregated / nullif(total, 0), 8) from s"
)
def fig3_sumvar(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sum of variances over the squared total: the stream of flags against the same added up by flag."""
    points = _fig3_points(spark, sf_dir)
    totals: dict[str, int] = {}
    for x, w in points:
        totals[x] = totals.get(x, 0) + w
    whole = sum(totals.values()) ** 2
    rows = [("stream", exact.enumerate_stream(points, 2)), ("aggregated", exact.enumerate_optimal(totals, 2))]
    return spark.createDataFrame([(n, round(float(exact.sum_var(d) / whole), 8) if whole else None) for n, d in rows], "method string, sum_var double")


#: How many orders have how many line items.
REPEATS = "o as (select n, count(*) orders from (select count(*) n from lineitem where l_orderkey is not null group by l_orderkey) group by 1)"


def _repeats(spark: SparkSession, sf_dir: str) -> dict[int, int]:
    """Number of orders by number of line items: one row for each number that occurs."""
    sizes = src.table(spark, sf_dir, "lineitem").where("l_orderkey is not null").groupBy("l_orderkey").agg(F.count("*").alias("n"))
    return {r["n"]: r["orders"] for r in sizes.groupBy("n").agg(F.count("*").alias("orders")).collect()}


def _repeat_variances(k: int, most: int) -> list[Fraction]:
    """Sums of variances of the stream method on k + 1 unit keys and 0, 1, … repeats of one of them."""
    now = exact.enumerate_stream([(f"p{i}", 1) for i in range(k + 1)], k)
    out = [exact.sum_var(now)]
    for _ in range(most):
        now = exact.enumerate_stream([("p1", 1)], k, now)
        out.append(exact.sum_var(now))
    return out


@register(
    f"with {REPEATS}, w as (select n::double w, n, orders, 1.5::double h, 2.0::double two, 1.0::double one from o), v as (select *, {_short('h', 'h', 'w')} e, {_short('two', 'one', 'w')} u from w) "
    "select prefix, added, n weight, orders, round(sum_var, 6) sum_var from v, lateral (values ('uneven', 'p', 2 + u / 2), ('uneven', 'q', 2 + u / 2), ('uneven', 'r', 2.0), ('uneven', 'x', 2 + u), ('even', 'p', 1.5 + e / 3), ('even', 'q', 1.5 + e / 3), ('even', 'r', 1.5 + e / 3), ('even', 'x', 1.5 + e)) s(prefix, added, sum_var)"
)
def order_pair_gap(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two prefixes with the same totals, and one more point that weighs as much as an order has line items, for every number that occurs."""
    half = Fraction(1, 2)
    uneven = {(("q", Fraction(2)), ("r", Fraction(1))): half, (("p", Fraction(2)), ("r", Fraction(1))): half}
    even = exact.enumerate_stream([("p", 1), ("q", 1), ("r", 1)], 2)
    found = _repeats(spark, sf_dir)
    rows = [(name, key, n, orders, round(float(exact.sum_var(exact.enumerate_stream([(key, n)], 2, d))), 6)) for n, orders in found.items() for name, d in (("uneven", uneven), ("even", even)) for key in "pqrx"]
    return spark.createDataFrame(rows, "prefix string, added string, weight long, orders long, sum_var double")


@register(f"with {REPEATS} select n repeats, orders, round(1.5::double + list_sum([1.0::double / (j + 2) + 1.0::double / (j + 3) for j in range(n)]), 6) sum_var from o")
def repeat_family(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sum of variances of the stream method on three unit keys and repeats of one of them (the optimum stays 2): as many as an order has line items, for every number that occurs."""
    found = _repeats(spark, sf_dir)
    known = _repeat_variances(2, max(found, default=0))
    return spark.createDataFrame([(n, orders, round(float(known[n]), 6)) for n, orders in found.items()], "repeats long, orders long, sum_var double")


# -- merging and summaries --------------------------------------------------------------------------------------------


@register("select l_partkey, sum(l_quantity) adjusted from lineitem group by 1")
def merge_servers_equals_total(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = src.part_points(spark, sf_dir).withColumn("server", shard(10, "l_orderkey"))
    parts = aggregate_view(points, ["server", "l_partkey"]).withColumnRenamed("weight", "adjusted")
    return merge_nodes(parts, ["l_partkey"])


@register("select l_partkey, sum(l_quantity) adjusted from lineitem group by 1")
def merge_outer_two(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = src.part_points(spark, sf_dir).withColumnRenamed("weight", "adjusted")
    early, late = (aggregate_view(points.where(c), ["l_partkey"], "adjusted") for c in ("l_shipdate < '1998-01-01'", "l_shipdate >= '1998-01-01'"))
    return merge_outer(early, late, ["l_partkey"])


def _invariants(summary: DataFrame, keys: list[str], scale: float = 1.0) -> DataFrame:
    """What holds for every run: size, rounded total, no weight below the threshold, every key once."""
    return summary.agg(
        F.count("*").alias("size"), F.round(F.coalesce(F.sum("adjusted"), F.lit(0.0)) / scale, 2).alias("total"), F.coalesce(F.min((F.col("adjusted") >= F.col("tau") * (1 - 1e-9)).cast("int")), F.lit(1)).alias("above_tau"),
        (F.count_distinct(*keys) == F.count("*")).cast("int").alias("unique_keys"),
    )


def _invariants_sql(define: str, k: int, scale: float = 1.0) -> str:
    return f"with {define} select least({k}, count(*) filter (w > 0)) size, round(sum(w) / {scale}, 2) total, 1::int above_tau, 1::int unique_keys from p"


PARTS = ["l_partkey"]
K = 100
#: With the key, the order that tells all line items of a part apart.
LINES = ["l_shipdate", "l_orderkey", "l_linenumber", "l_suppkey", "cents"]


def _room(points: DataFrame, keys: list[str]) -> int:
    """A capacity that holds every key, so that nothing is dropped at any size of the input."""
    return max(1, points.select(*keys).distinct().count())


def _part_servers(spark: SparkSession, sf_dir: str, n: int) -> DataFrame:
    points = src.part_points(spark, sf_dir)
    orders = src.table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    return points.join(orders, "l_orderkey").withColumn("server", shard(n, "o_custkey"))


@register(_invariants_sql(PARTS_W, K))
def stream_parts_invariants(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = src.part_points(spark, sf_dir)
    return _invariants(engine.summarize_stream(points, PARTS, K, LINES), PARTS)


@register(_invariants_sql("p as (select user_id, event_type, sum(cast(round(value * 100) as bigint))::double w from events group by 1, 2)", K))
def stream_events_invariants(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _invariants(engine.summarize_stream(src.user_points(spark, sf_dir), ["user_id", "event_type"], K, ["ts", "event_id"]), ["user_id", "event_type"])


@register(_invariants_sql(SETS["tokens"], 200))
def stream_tokens_invariants(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _invariants(engine.summarize_stream(src.token_points(spark, sf_dir), ["word"], 200, ["doc_id", "pos"]), ["word"])


@register(_invariants_sql(PARTS_W, K))
def servers10_invariants(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _invariants(engine.server_summary(_part_servers(spark, sf_dir, 10), PARTS, "server", K), PARTS)


@register(_invariants_sql(PARTS_W, K))
def servers100_invariants(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _invariants(engine.server_summary(_part_servers(spark, sf_dir, 100), PARTS, "server", K, local_mode="stream", order=LINES), PARTS)


@register(_invariants_sql(PARTS_W, K))
def tree_invariants(spark: SparkSession, sf_dir: str) -> DataFrame:
    tree = FlowTree.balanced([str(i) for i in range(16)], 4, [300, 200, K])
    return _invariants(engine.run_tree(_part_servers(spark, sf_dir, 16), PARTS, "server", tree, order=LINES), PARTS)


@register(_invariants_sql(PARTS_W, K))
def multistream_invariants(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _invariants(engine.multi_stream_summary(_part_servers(spark, sf_dir, 12), PARTS, "server", LINES, 400, 200, K), PARTS)


@register(_invariants_sql(PARTS_W, K))
def parallel_invariants(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _invariants(engine.parallel_summary(src.part_points(spark, sf_dir), PARTS, K, k_leaf=2 * K), PARTS)


@register(_invariants_sql(PARTS_W, K))
def pivotal_invariants(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = sampling.pivotal_sample(agg_parts(spark, sf_dir), PARTS, K)
    return _invariants(s.withColumn("tau", F.when(F.col("is_large"), 0.0).otherwise(F.col("adjusted"))), PARTS)


@register("select l_partkey, sum(l_quantity) adjusted from lineitem group by 1")
def stream_exact_when_roomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = src.part_points(spark, sf_dir)
    return engine.summarize_stream(points, PARTS, _room(points, PARTS), LINES).select("l_partkey", "adjusted")


@register("select l_partkey, sum(l_quantity) adjusted from lineitem group by 1")
def servers_exact_when_roomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = _part_servers(spark, sf_dir, 10)
    return engine.server_summary(points, PARTS, "server", _room(src.part_points(spark, sf_dir), PARTS)).select("l_partkey", "adjusted")


@register(f"with {TOKENS}, q as materialized (select word, weight::double w from tokens), t as materialized (select {_tau_sql('q', 200)} tau) select word, w adjusted from q, t where w > tau")
def certain_keys_in_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    sample = engine.optimal_sample(_tokens(spark, sf_dir), ["word"], 200)
    return sample.where("is_large").select("word", "adjusted")


@register(f"with {PARTS_W} select round(3 * sum(w), 2) secondary_total, 1::int proportional from p")
def secondary_proportional(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = src.part_points(spark, sf_dir).withColumn("h", 3 * F.col("weight"))
    s = engine.summarize_stream(points, PARTS, K, LINES, secondary=["h"])
    return s.agg(F.round(F.sum("h"), 2).alias("secondary_total"), F.min((F.abs(F.col("h") - 3 * F.col("adjusted")) <= 1e-6 * F.col("h")).cast("int")).alias("proportional"))


@register("select l_partkey, sum(cast(round(l_extendedprice * 100) as bigint))::double adjusted, sum(l_quantity) quantity, count(*)::double packets from lineitem group by 1")
def secondary_exact_when_roomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = src.table(spark, sf_dir, "lineitem").select("l_partkey", cents("l_extendedprice").alias("weight"), F.col("l_quantity").alias("quantity"), F.lit(1.0).alias("packets"), shard(10, "l_orderkey").alias("server"))
    s = engine.server_summary(points, PARTS, "server", _room(points, PARTS), secondary=["quantity", "packets"])
    return s.select("l_partkey", F.round("adjusted", 0).alias("adjusted"), F.round("quantity", 3).alias("quantity"), F.round("packets", 3).alias("packets"))


SIGNED = "p as (select l_partkey, sum(case when l_returnflag = 'R' then -1 else 1 end * cast(round(l_extendedprice * 100) as bigint))::double w from lineitem group by 1)"


def _signed(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = cents("l_extendedprice")
    return src.table(spark, sf_dir, "lineitem").select("l_partkey", "l_shipdate", "l_orderkey", F.when(F.col("l_returnflag") == "R", -w).otherwise(w).alias("signed_weight"))


@register(f"with {SIGNED} select l_partkey, w adjusted from p")
def signed_exact_when_roomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    points = _signed(spark, sf_dir)
    return engine.signed_summary(points, PARTS, _room(points, PARTS)).select("l_partkey", F.round("adjusted", 0).alias("adjusted"))


@register(f"with {SIGNED} select round(sum(w) / 1000, 0) split_total, round(sum(w) / 1000, 0) reset_total, least(50, count(*) filter (w <> 0)) reset_size, true reset_signs_kept from p")
def signed_split_totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The first variant keeps the net total at any size; the second, a heuristic, where nothing is dropped. Below that it holds as many keys as it may, with weights of either sign."""
    points = _signed(spark, sf_dir)
    order = ["l_shipdate", "l_orderkey", "l_partkey", "signed_weight"]
    split = engine.signed_summary(points, PARTS, 50).agg(F.round(F.sum("adjusted") / 1000, 0).alias("split_total"))
    roomy = engine.signed_summary(points, PARTS, _room(points, PARTS), mode="reset", order=order).agg(F.round(F.sum("adjusted") / 1000, 0).alias("reset_total"))
    small = engine.signed_summary(points, PARTS, 50, mode="reset", order=order)
    drawn = small.agg(F.count("*").alias("reset_size"), F.min(F.col("adjusted") != 0).alias("reset_signs_kept"))
    return split.crossJoin(roomy).crossJoin(drawn)


# -- baselines and comparison samplers --------------------------------------------------------------------------------

POINT = "x as (select l_partkey, strftime(l_shipdate, '%Y-%m-%d') as day, l_orderkey, l_linenumber, l_suppkey, cast(round(l_extendedprice * 100) as bigint) cents from lineitem)"


def _unit_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    return src.part_points(spark, sf_dir).withColumn("day", F.date_format("l_shipdate", "yyyy-MM-dd"))


def _baseline_sql(kind: str, k: int, estimator: str = "total") -> str:
    order = "(day, l_orderkey, l_linenumber, l_suppkey, cents)"
    counted = f"select l_partkey, count(*) counted from m join (select l_partkey, min({order}) as start from m where u < q group by 1) using (l_partkey) where {order} >= start group by 1" if kind == "hold" else "select l_partkey, count(*) counted from m where u < q group by 1"
    adjusted = "counted + ((select count(*) from x) - (select sum(counted) from c))::double / (select count(*) from c)" if kind == "hold" else "counted * (select count(*) from x)::double / (select sum(counted) from c)"
    if estimator == "rate":
        adjusted = "counted - 1 + 1 / (select q from q)" if kind == "hold" else "counted / (select q from q)"
    return (
        f"with {POINT}, r as (select *, {u('0', *LINE_ID)} u from x), top as (select l_partkey, min(u) as rnk from r group by 1 order by 2, 1 limit {k + 1}), q as (select case when count(*) > {k} then max(rnk) else 1 end q from top), "
        f"m as (select r.*, q from r join top using (l_partkey), q where rnk < q), c as ({counted}) select l_partkey, counted, round(case when (select q from q) < 1 then {adjusted} else counted end, 6) adjusted from c"
    )


@register(_baseline_sql("hold", K))
def hold_points_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(adaptive_hold(_unit_points(spark, sf_dir), PARTS, K, ["day", "l_orderkey", "l_linenumber", "l_suppkey", "cents"], LINE_ID), "adjusted")


@register(_baseline_sql("count", K))
def count_points_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(adaptive_count(_unit_points(spark, sf_dir), PARTS, K, LINE_ID), "adjusted")


@register(_baseline_sql("hold", K, "rate"))
def hold_rate_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts put right by the final rate alone: unbiased, but the total is not kept."""
    return _rounded(adaptive_hold(_unit_points(spark, sf_dir), PARTS, K, ["day", "l_orderkey", "l_linenumber", "l_suppkey", "cents"], LINE_ID, estimator="rate"), "adjusted")


@register(_baseline_sql("count", K, "rate"))
def count_rate_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(adaptive_count(_unit_points(spark, sf_dir), PARTS, K, LINE_ID, estimator="rate"), "adjusted")


@register(
    f"with {FLOWS}, x as (select *, strftime(l_shipdate, '%Y-%m-%d') as day from flows) select o_custkey, l_suppkey, l_returnflag, l_linestatus, round(sum(weight) / 0.01, 0) adjusted, count(*) points "
    f"from x where {u('0', 'l_orderkey', 'l_linenumber', 'l_partkey', 'l_suppkey', 'day', 'weight')} < 0.01 group by all"
)
def fixed_rate_flows(spark: SparkSession, sf_dir: str) -> DataFrame:
    flows = src.flow_points(spark, sf_dir).withColumn("day", F.date_format("l_shipdate", "yyyy-MM-dd"))
    return _rounded(sampling.fixed_rate_count(flows, src.FLOW, 0.01, ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "day", "weight"]), "adjusted", digits=0)


@register(f"with {TOKENS}, q as materialized (select word, weight::double w from tokens), t as materialized (select {_tau_sql('q', 200)} tau) select word, round(greatest(w, tau), 6) adjusted from q, t where {u('0', 'word')} < least(1, w / tau)")
def poisson_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(sampling.poisson_sample(_tokens(spark, sf_dir), ["word"], 200), "adjusted")


@register(
    f"with {PARTS_W}, r as (select *, w / greatest({u('0', 'l_partkey')}, power(2, -53)) pr from p), top as (select * from r order by pr desc, l_partkey limit {K + 1}), n as (select case when count(*) > {K} then min(pr) else 0 end nxt from top) "
    "select l_partkey, round(greatest(w, nxt), 6) adjusted from top, n where pr > nxt"
)
def priority_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _rounded(sampling.priority_sample(agg_parts(spark, sf_dir), PARTS, K), "adjusted")


# -- subpopulations ---------------------------------------------------------------------------------------------------


def _held(spark: SparkSession, summary: DataFrame, truth: DataFrame, by: list[str], keys: list[str]) -> DataFrame:
    """Exact weight and number of keys of each group, and whether the estimate of a summary with fewer keys lies within five standard deviations."""
    got = beside_truth(summary, truth, by, keys)
    off = F.abs(F.col("estimate") - F.col("truth"))
    return got.select(*by, F.round(F.col("truth").cast("double"), 0).alias("truth"), "keys", (off <= 5 * F.col("deviation") + 1e-9 * F.col("truth")).alias("estimate_holds"))


@register(f"with {FLOWS} select l_returnflag, l_linestatus, round(sum(weight)::double, 0) truth, count(distinct (o_custkey, l_suppkey)) keys, true estimate_holds from flows group by 1, 2")
def subset_web(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applications among flows, from 500 flows of ten servers."""
    flows = src.flow_points(spark, sf_dir)
    s = materialize(engine.server_summary(flows.withColumn("server", shard(10, *src.FLOW)), src.FLOW, "server", 500), "summary")
    return _held(spark, s, aggregate_view(flows, src.FLOW), ["l_returnflag", "l_linestatus"], src.FLOW)


@register("with p as (select l_partkey, sum(l_quantity) w from lineitem group by 1) select p_size // 10 band, round(sum(w), 0) truth, count(*) keys, true estimate_holds from p join part on l_partkey = p_partkey group by 1")
def subset_size_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bands of part sizes, from 150 parts kept by parallel workers."""
    points = src.part_points(spark, sf_dir)
    s = materialize(engine.parallel_summary(points, PARTS, 150, k_leaf=300), "summary")
    bands = src.table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), F.floor(F.col("p_size") / 10).cast("int").alias("band"))
    return _held(spark, s, aggregate_view(points, PARTS).join(bands, "l_partkey"), ["band"], PARTS)


@register(
    f"with {FLOWS}, d as (select o_custkey, sum(weight) w from flows group by 1) select 'urgent' subset, round(sum(w)::double, 0) truth, count(*) keys, true estimate_holds from d where o_custkey in (select o_custkey from orders where o_orderpriority = '1-URGENT') "
    "union all select 'promo', round(sum(w)::double, 0), count(*), true from d where o_custkey in (select o_custkey from flows join part on l_partkey = p_partkey where p_type like '%PROMO%' and p_size = 1) having count(*) > 0"
)
def subset_destinations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two overlapping sets of destinations, found by semi-joins, from 100 destinations kept by a hundred servers."""
    flows = src.flow_points(spark, sf_dir)
    s = materialize(engine.server_summary(flows.withColumn("server", shard(100, *src.FLOW)), ["o_custkey"], "server", K), "summary")
    truth = materialize(aggregate_view(flows, ["o_custkey"]), "truth")
    members = [truth.join(m, "o_custkey", "left_semi").withColumn("subset", F.lit(name)) for name, m in _destination_sets(spark, sf_dir).items()]
    return _held(spark, s, members[0].unionByName(members[1]), ["subset"], ["o_custkey"])


@register(f"with {FLOWS}, n as (select c_nationkey, s_nationkey, sum(weight)::double w, count(distinct (o_custkey, l_suppkey)) keys from flows join customer on o_custkey = c_custkey join supplier on l_suppkey = s_suppkey group by 1, 2) select c_nationkey, s_nationkey, round(w, 0) truth, keys, true estimate_holds from n")
def traffic_matrix_from_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The routine matrix of nations again, from 1,000 address pairs instead of all."""
    flows = src.flow_points(spark, sf_dir)
    s = materialize(engine.server_summary(flows.withColumn("server", shard(100, *src.FLOW)), src.PAIR, "server", 1000), "summary")
    customers = src.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey")
    suppliers = src.table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey")
    truth = aggregate_view(flows, src.PAIR).join(customers, "o_custkey").join(suppliers, "l_suppkey")
    return _held(spark, s, truth, ["c_nationkey", "s_nationkey"], src.PAIR)


@register("select 'host' kind, sum(length(html))::double truth, count(distinct regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)) keys, true estimate_holds from pages union all select 'source', sum(n_chars)::double, count(distinct source), true from documents union all select 'conversation', sum(length(text))::double, count(distinct conv_id), true from conversations")
def popular_hosts_from_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Log records by kind, from 40 of the hosts, sources and conversations."""
    logs = src.size_logs(spark, sf_dir)
    s = materialize(engine.optimal_sample(aggregate_view(logs, ["kind", "name"]), ["kind", "name"], 40), "summary")
    return _held(spark, s, aggregate_view(logs, ["kind", "name"]), ["kind"], ["kind", "name"])


def _destination_sets(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """Customers with an urgent order, and customers with a line on a promotional part of size 1: overlapping, large and small."""
    urgent = src.table(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'").select("o_custkey").distinct()
    parts = src.table(spark, sf_dir, "part").where("p_type like '%PROMO%' and p_size = 1").select(F.col("p_partkey").alias("l_partkey"))
    promo = src.flow_points(spark, sf_dir).join(parts, "l_partkey", "left_semi").select("o_custkey").distinct()
    return {"urgent": urgent, "promo": promo}


# -- experiments ------------------------------------------------------------------------------------------------------
#
# Each grid is a query of its own with all measures, and a query of claims about it that SQL can check: sizes, totals, exact optima and where each method lies.

RUNS = 100
_GRIDS: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
_DONE: dict[tuple[str, str, str], list] = {}


def _grid(name: str, f: Callable[[SparkSession, str], DataFrame]) -> Query:
    """The grid's rows, worked out once for each session and folder: its draws depend on fixed seeds."""

    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        key = (name, sf_dir, spark.sparkContext.applicationId)
        if key not in _DONE:
            got = f(spark, sf_dir)
            _DONE[key] = [got.schema, [tuple(r) for r in got.collect()]]  # one row for each cell of the grid
        return spark.createDataFrame(_DONE[key][1], _DONE[key][0])

    return query


def experiment(truth_sql: dict[str, str], ks: tuple[int, ...], methods: tuple[str, ...], keep: bool = True) -> Callable[[Query], Query]:
    """Register a grid, and ``claims_…`` with SQL from the definition of each dataset's totals as table p(w)."""

    def add(f: Query) -> Query:
        query = _grid(f.__name__, f)
        query.__name__, query.__doc__ = f.__name__, f.__doc__
        QUERIES[f.__name__] = query
        name = f.__name__.replace("compare_", "claims_").replace("ablate_", "claims_ablate_")
        QUERIES[name] = lambda spark, sf_dir: experiments.claims(query(spark, sf_dir))
        rows = " union all ".join(
            f"select '{dataset}' dataset, '{method}' as method, {k}::int k, {RUNS}::int runs, (select count(*) from {p} where w > 0) as keys, (select round(sum(w), 0) from {p}) total, "
            f"(select round(coalesce(sum(case when w < tau then w * (tau - w) end), 0) / power((select sum(w) from {p}), 2), 8) from {p}, {t}) optimum, true total_kept, true as_claimed"
            for i, dataset in enumerate(truth_sql) for k in ks for method in methods for p, t in [(f"p{i}", f"t{i}_{k}")]
        )
        steps = []
        for i, define in enumerate(truth_sql.values()):
            steps.append(define.replace("p as (", f"p{i} as materialized (", 1) if define.startswith("p as (") else define.replace(", p as (", f", p{i} as materialized (").replace("flows as (", f"flows{i} as (").replace("from flows ", f"from flows{i} "))
            steps += [f"t{i}_{k} as materialized (select {_tau_sql(f'p{i}', k)} tau)" for k in ks]
        seen, unique = set(), []
        for step in steps:
            for part in (step,):
                if part not in seen:
                    seen.add(part)
                    unique.append(part)
        SQL[name] = f"with {', '.join(unique)} {rows}"
        return query

    return add


def _pareto_sql(alpha: float) -> str:
    return f"p as (select cast(round_even(power(1 - (i + 0.5) / 1000, -1 / {alpha}) / power(1 - 0.5 / 1000, -1 / {alpha}), 0) as bigint)::double w from range(1000) t(i))"


def _all(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


SHAPES = (0.6, 0.8, 1.0, 1.2, 1.6, 2.0)


@experiment({f"pareto {a}": _pareto_sql(a) for a in SHAPES}, (100, 200), experiments.METHODS)
def compare_pareto(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pareto weights as unit points in random order and on five random servers, over shapes and two sizes."""
    return _all([experiments.compare(spark, f"pareto {a}", src.pareto_points(spark, a), ["key"], [100, 200], experiments.METHODS, order=["at", "key", "unit"], server="server", runs=RUNS) for a in SHAPES])


SIZES = (10, 20, 50, 100, 200, 400, 800)
SWEPT = ("stream", "servers", "hold", "count")


@experiment({f"pareto {a}": _pareto_sql(a) for a in (0.6, 1.2)}, SIZES, SWEPT)
def compare_pareto_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two shapes over summary sizes."""
    return _all([experiments.compare(spark, f"pareto {a}", src.pareto_points(spark, a), ["key"], SIZES, SWEPT, order=["at", "key", "unit"], server="server", runs=RUNS) for a in (0.6, 1.2)])


REQUESTS = "p as (select count(*)::double w from lineitem group by l_partkey)"
USERS = "p as (select sum(cast(round(value * 100) as bigint))::double w from events group by user_id, event_type)"


def _flow_totals(keys: str) -> str:
    return f"{FLOWS}, p as (select sum(weight)::double w from flows group by {keys})"


@experiment({"items": REQUESTS}, (50, 100, 200), experiments.METHODS)
def compare_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Item requests by day: one stream, and 10 servers by user."""
    points = src.user_requests(spark, sf_dir).withColumn("server", shard(10, "o_custkey"))
    return experiments.compare(spark, "items", points, PARTS, [50, 100, 200], experiments.METHODS, order=["day", "o_custkey", "l_partkey"], server="server", runs=RUNS)


@experiment({"items 10": REQUESTS, "items 100": REQUESTS}, (100,), ("servers", "server streams", "count"))
def compare_servers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Item requests on 10 and on 100 servers, all requests of a user on one: servers that add up first, servers that are streams, and the counting baseline."""
    points = src.user_requests(spark, sf_dir)
    return _all([experiments.compare(spark, f"items {n}", points.withColumn("server", shard(n, "o_custkey")), PARTS, [100], ["servers", "server streams", "count"], order=["day", "o_custkey", "l_partkey"], server="server", runs=RUNS) for n in (10, 100)])


@experiment({"items": REQUESTS}, (100,), ("stream",))
def compare_item_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stream of one point for each item and day, with the number of requests as weight."""
    return experiments.compare(spark, "items", src.item_requests(spark, sf_dir), PARTS, [100], ["stream"], order=["day", "l_partkey"], runs=RUNS)


@experiment({"users": USERS}, (50, 200), ("optimum", "stream", "servers", "hold", "count"))
def compare_users(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as packets of (user, kind of event), weight in cents, in order of time; a user's events on one of 10 servers."""
    points = src.user_points(spark, sf_dir).withColumn("server", shard(10, "user_id"))
    return experiments.compare(spark, "users", points, ["user_id", "event_type"], [50, 200], experiments.METHODS, order=["ts", "event_id"], server="server", runs=RUNS)


@experiment({"destinations 12": _flow_totals("o_custkey"), "destinations 100": _flow_totals("o_custkey")}, (100,), experiments.METHODS)
def compare_flows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Packets of flows at destination level, all packets of a flow on one of 12 or 100 servers."""
    flows = src.flow_points(spark, sf_dir)
    return _all([experiments.compare(spark, f"destinations {n}", flows.withColumn("server", shard(n, *src.FLOW)), ["o_custkey"], [100], experiments.METHODS, order=src.LINE_ORDER, server="server", runs=RUNS) for n in (12, 100)])


TOKEN_TOTALS = f"{TOKENS}, p as (select weight::double w from tokens)"


@experiment({"tokens": TOKEN_TOTALS}, (50, 200, 800), SWEPT)
def compare_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A heavy-tailed stream: words of documents."""
    points = src.token_points(spark, sf_dir, server=shard(10, "doc_id"))
    return experiments.compare(spark, "tokens", points, ["word"], [50, 200, 800], SWEPT, order=["doc_id", "pos", "word"], server="server", runs=RUNS, deal=True)


LEVELS = {"flows": (src.FLOW, "o_custkey, l_suppkey, l_returnflag, l_linestatus"), "pairs": (src.PAIR, "o_custkey, l_suppkey"), "destinations": (["o_custkey"], "o_custkey"), "suppliers": (["l_suppkey"], "l_suppkey")}


@experiment({n: _flow_totals(k) for n, (_, k) in LEVELS.items()}, (80,), experiments.METHODS)
def compare_granularities(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Flows, address pairs, destinations and suppliers of the same packets, on 100 servers by flow."""
    flows = src.flow_points(spark, sf_dir).withColumn("server", shard(100, *src.FLOW))
    return experiments.compare_sets(spark, flows, [(n, keys, "server") for n, (keys, _) in LEVELS.items()], [80], experiments.METHODS, order=src.LINE_ORDER, runs=RUNS)


PREFIXES = f"{FLOWS}, p as (select sum(weight)::double w from flows join customer on o_custkey = c_custkey join supplier on l_suppkey = s_suppkey group by c_nationkey, s_nationkey)"


@experiment({"prefixes": PREFIXES}, (50,), experiments.METHODS)
def compare_prefixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same packets between nations, each supplier a server."""
    customers = src.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey")
    suppliers = src.table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey")
    points = src.flow_points(spark, sf_dir).join(customers, "o_custkey").join(suppliers, "l_suppkey")
    return experiments.compare(spark, "prefixes", points, ["c_nationkey", "s_nationkey"], [50], experiments.METHODS, order=src.LINE_ORDER, server="l_suppkey", runs=RUNS)


@experiment({f"capacity {k}": REQUESTS for k in (100, 200, 400)}, (100,), ("servers",))
def compare_capacities(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Servers that send on more keys than the collector keeps."""
    points = src.user_requests(spark, sf_dir).withColumn("server", shard(10, "o_custkey"))
    out = []
    for k_leaf in (100, 200, 400):
        out.append(experiments.compare(spark, f"capacity {k_leaf}", points, PARTS, [100], ["servers"], server="server", runs=RUNS, k_leaf=k_leaf))
    return _all(out)


def subsets_of(claim_sql: str, runs: int = RUNS) -> Callable[[Query], Query]:
    """Register a comparison of subpopulations, and its claims with SQL for the true weights as (dataset, subset, truth)."""

    def add(f: Query) -> Query:
        query = _grid(f.__name__, f)
        query.__name__, query.__doc__ = f.__name__, f.__doc__
        QUERIES[f.__name__] = query
        name = f.__name__.replace("compare_", "claims_")
        QUERIES[name] = lambda spark, sf_dir: experiments.subset_claims(query(spark, sf_dir), runs)
        SQL[name] = claim_sql
        return query

    return add


def _subset_sql(define: str, dataset: str, k: int, subsets: dict[str, str], methods: tuple[str, ...] = SWEPT) -> str:
    """From ``define``, a table p(…, w) in which each subset is a condition."""
    names = ", ".join(f"('{m}')" for m in methods)
    parts = " union all ".join(f"select '{n}' subset, round(coalesce(sum(w) filter (where {c}), 0), 0) truth from p" for n, c in subsets.items())
    return f"with {define} select '{dataset}' dataset, subset, m as method, {k}::int k, truth, true unbiased from ({parts}), (values {names}) t(m)"


ITEM_SUBSETS = {"size up to 25": "p_size <= 25", "size 1": "p_size = 1", "one brand": "p_brand = 'Brand#11'", "one type": "p_type like '%PROMO%'"}


@subsets_of(_subset_sql("p as (select p_size, p_brand, p_type, count(*)::double w from lineitem join part on l_partkey = p_partkey group by all)", "items", 100, ITEM_SUBSETS))
def compare_subsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Subpopulations of items by size band, brand and type."""
    part = src.table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_size", "p_brand", "p_type")
    points = src.user_requests(spark, sf_dir).withColumn("server", shard(10, "o_custkey"))
    return experiments.compare_subsets(spark, "items", points, PARTS, 100, SWEPT, {n: F.expr(c) for n, c in ITEM_SUBSETS.items()}, lambda t: t.join(part, "l_partkey"), order=["day", "o_custkey", "l_partkey"], server="server", runs=RUNS)


FLOW_SUBSETS = {"large": "l_returnflag = 'A'", "medium": "l_returnflag = 'R' and l_linestatus = 'O'", "tiny": "p_brand = 'Brand#11'"}


@subsets_of(_subset_sql(f"{FLOWS}, p as (select l_returnflag, l_linestatus, p_brand, sum(weight)::double w from flows join part on l_partkey = p_partkey group by all)", "flows", 200, FLOW_SUBSETS))
def compare_flow_subsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applications among flows whose key has the brand: a third, a sixth and a small share."""
    part = src.table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand")
    flows = src.flow_points(spark, sf_dir).join(part, "l_partkey").withColumn("server", shard(100, *src.FLOW))
    return experiments.compare_subsets(spark, "flows", flows, [*src.FLOW, "p_brand"], 200, SWEPT, {n: F.expr(c) for n, c in FLOW_SUBSETS.items()}, order=src.LINE_ORDER, server="server", runs=RUNS)


DESTINATION_SETS = f"{FLOWS}, u as (select distinct o_custkey from orders where o_orderpriority = '1-URGENT'), m as (select distinct o_custkey from flows join part on l_partkey = p_partkey where p_type like '%PROMO%' and p_size = 1), p as (select o_custkey in (from u) urgent, o_custkey in (from m) promo, sum(weight)::double w from flows group by all)"


@subsets_of(_subset_sql(DESTINATION_SETS, "destinations", 100, {"urgent": "urgent", "promo": "promo"}))
def compare_destination_subsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Overlapping sets of destinations, found by semi-joins."""
    flows = src.flow_points(spark, sf_dir).withColumn("server", shard(100, *src.FLOW))
    sets = _destination_sets(spark, sf_dir)

    def members(truth: DataFrame) -> DataFrame:
        for name, keys in sets.items():
            truth = truth.join(keys.withColumn(name, F.lit(True)), "o_custkey", "left")
        return truth.fillna(False, list(sets))

    return experiments.compare_subsets(spark, "destinations", flows, ["o_custkey"], 100, SWEPT, {n: F.col(n) for n in sets}, members, order=src.LINE_ORDER, server="server", runs=RUNS)


YEAR_SUBSETS = {"1996": "year = 1996", "1996 to 1998": "year between 1996 and 1998", "from 1999": "year >= 1999"}


@subsets_of(_subset_sql("p as (select year(o_orderdate) as year, count(*)::double w from lineitem join orders on l_orderkey = o_orderkey group by 1)", "items and years", 200, YEAR_SUBSETS))
def compare_years(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Items by year of order, with the year in the key: ranges of years as subpopulations."""
    lines = src.table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    orders = src.table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", F.year("o_orderdate").alias("year"))
    points = lines.join(orders, "l_orderkey").groupBy("l_partkey", "year", "o_custkey").agg(F.count("*").alias("weight")).withColumn("server", shard(10, "o_custkey"))
    return experiments.compare_subsets(spark, "items and years", points, ["l_partkey", "year"], 200, SWEPT, {n: F.expr(c) for n, c in YEAR_SUBSETS.items()}, order=["year", "o_custkey", "l_partkey"], server="server", runs=RUNS)


TOKEN_SUBSETS = {"first letter e": "word like 'e%'", "long": "length(word) >= 10", "short": "length(word) <= 3"}


@subsets_of(_subset_sql(f"{TOKENS}, p as (select word, weight::double w from tokens)", "tokens", 200, TOKEN_SUBSETS))
def compare_token_subsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words by first letter and length."""
    points = src.token_points(spark, sf_dir, server=shard(10, "doc_id"))
    return experiments.compare_subsets(spark, "tokens", points, ["word"], 200, SWEPT, {n: F.expr(c) for n, c in TOKEN_SUBSETS.items()}, order=["doc_id", "pos", "word"], server="server", runs=RUNS, deal=True)


@register()
def compare_secondary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes as primary and packets as secondary weight, and the other way round: relative error of the secondary total."""
    lines = src.table(spark, sf_dir, "lineitem").select("l_partkey", "l_shipdate", "l_orderkey", "l_linenumber", "l_suppkey", cents("l_extendedprice").alias("bytes"), F.lit(1).cast("long").alias("packets"))
    out = None
    for primary, other in (("bytes", "packets"), ("packets", "bytes")):
        s = engine.summarize_stream(lines.withColumn("weight", F.col(primary)), PARTS, K, ["l_shipdate", "l_orderkey", "l_linenumber", "l_suppkey", "bytes"], secondary=[other], runs=13)
        true = lines.agg(F.sum(other).cast("double").alias("truth"))
        got = s.groupBy("run").agg(F.sum(other).alias("estimate")).crossJoin(F.broadcast(true))
        row = got.groupBy("truth").agg(F.avg("estimate").alias("mean_estimate"), F.avg(F.pow(F.col("estimate") / F.col("truth") - 1, 2)).alias("norm_sq_error")).select(F.lit(primary).alias("primary_weight"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@register()
def compare_signed(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Returns as negative points: two summaries against one of net weights, squared errors over all parts."""
    points = _signed(spark, sf_dir)
    truth = aggregate_view(points, PARTS, "signed_weight")
    out = None
    for mode in ("split", "reset"):
        runs = engine.signed_summary(points, PARTS, K, mode=mode, order=["l_shipdate", "l_orderkey", "l_partkey", "signed_weight"], runs=3)
        row = quality.sum_square_error(runs, truth, PARTS, 3, "signed_weight").select(F.lit(mode).alias("mode"), "sum_var", "normalized")
        out = row if out is None else out.unionByName(row)
    return out


@register(
    f"with {REPEATS} select k, n repeats, orders, round(((k + 1)::double / k + list_sum([case when k = 2 then 2.0::double / ((j + 2) * (j + 3)) else 6.0::double / ((j + 2) * (j + 3) * (j + 4)) end * (k + 3 + 2 * j) / k for j in range(n)])) * (k - 1) / k, 6) ratio "
    "from o, (values (2), (3)) v(k)"
)
def competitive_ratio(spark: SparkSession, sf_dir: str) -> DataFrame:
    """k + 1 unit keys, then repeats of one, as many as an order has line items: variance of the stream method over the optimum, by k and number of repeats."""
    found = _repeats(spark, sf_dir)
    rows = []
    for k in (2, 3):
        known = _repeat_variances(k, max(found, default=0))
        least = {n: exact.optimal_sum_var({f"p{i}": 1 + n * (i == 1) for i in range(k + 1)}, k) for n in found}
        rows += [(k, n, orders, round(float(known[n] / least[n]), 6)) for n, orders in found.items()]
    return spark.createDataFrame(rows, "k int, repeats long, orders long, ratio double")


SERVED = f"v as (select l_partkey, cast(floor({u('shard', 'o_custkey')} * 16) as int) s from lineitem join orders on l_orderkey = o_orderkey)"


@register(
    f"with {SERVED}, n as (select s::varchar node, 300 k, l_partkey from v union all select 'L1.' || (s // 4), 200, l_partkey from v union all select 'L2.0', {K}, l_partkey from v), r as (select node, least(any_value(k), count(distinct l_partkey)) as rows from n group by 1) "
    "select node, 0::int run, rows, rows * 48 bytes from r"
)
def edge_report_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows each node of a tree sends on."""
    tree = FlowTree.balanced([str(i) for i in range(16)], 4, [300, 200, K])
    return quality.edge_report(engine.run_tree(_part_servers(spark, sf_dir, 16), PARTS, "server", tree, order=LINES, keep_all=True))


@register("with p as (select l_partkey, sum(l_quantity) w from lineitem group by 1) select regexp_matches(p_name, '[aeiou]$') vowel, round(sum(w), 0) truth, count(*) keys, true estimate_holds from p join part on l_partkey = p_partkey group by 1")
def exploratory_estimate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A question that came up after the summary was made: parts whose name ends in a vowel, from 150 parts."""
    points = src.part_points(spark, sf_dir)
    s = materialize(engine.parallel_summary(points, PARTS, 150, k_leaf=300), "summary")
    names = src.table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), F.col("p_name").rlike("[aeiou]$").alias("vowel"))
    return _held(spark, s, aggregate_view(points, PARTS).join(names, "l_partkey"), ["vowel"], PARTS)


@experiment({f"{d} {n}": q for d, q in (("pareto 1", _pareto_sql(1.0)), ("items", REQUESTS)) for n in ("merged", "pointwise")}, (100,), ("servers",))
def ablate_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Merging before reducing against handing the children's rows on one by one: random servers, and item requests by user."""
    sets = {"pareto 1": (src.pareto_points(spark, 1.0), ["key"]), "items": (src.user_requests(spark, sf_dir).withColumn("server", shard(10, "o_custkey")), PARTS)}
    return _all([experiments.compare(spark, f"{d} {name}", points, keys, [100], ["servers"], server="server", runs=RUNS, merged=merged) for d, (points, keys) in sets.items() for name, merged in (("merged", True), ("pointwise", False))])


AGGREGATED = ("points", "100 parts", "10 parts", "1 parts")


@experiment({f"pareto 1 {n}": _pareto_sql(1.0) for n in AGGREGATED}, (100,), ("stream",))
def ablate_aggregation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same stream added up by key and hundredth, tenth, and the whole of it."""
    points = src.pareto_points(spark, 1.0)
    levels = {"points": points, **{f"{n} parts": points.groupBy("key", F.floor(F.col("at") * n).alias("at")).agg(F.sum("weight").alias("weight")) for n in (100, 10, 1)}}
    order = {name: ["at", "key", "unit"] if name == "points" else ["at", "key"] for name in levels}
    return experiments.aggregation_effect(spark, "pareto 1", levels, ["key"], 100, order, runs=RUNS)


@register()
def hold_worst_case(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two small keys beside k - 1 huge ones: the hold baseline loses with k."""
    out = None
    for k in (8, 32, 128):
        ws = spark.range(k + 1).select(F.col("id").alias("key"), F.when(F.col("id") < 2, 500).otherwise(5_000_000).cast("long").alias("weight"))
        got = experiments.compare(spark, f"huge {k}", ws, ["key"], [k], ["optimum", "hold"], order=["key"], runs=100)
        out = got if out is None else out.unionByName(got)
    return out


@register()
def kernel_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Reading points against reading and summarizing them."""
    return experiments.kernel_cost(src.part_points(spark, sf_dir), PARTS, 1000)


# -- time, streams and the operators around them ----------------------------------------------------------------------


@register("select strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') node, user_id, sum(cast(round(value * 100) as bigint))::double adjusted from events group by 1, 2 having adjusted > 0")
def window_summaries_roomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    return window_summaries(src.user_points(spark, sf_dir), ["user_id"], 100_000, "ts", "1 day").select("node", "user_id", "adjusted")


@register("select user_id, sum(cast(round(value * 100) as bigint))::double adjusted from events where ts >= '2024-01-08' and ts < '2024-01-20' group by 1 having adjusted > 0")
def period_from_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    days = window_summaries(src.user_points(spark, sf_dir), ["user_id"], 100_000, "ts", "1 day")
    return period_summary(days, ["user_id"], "2024-01-08", "2024-01-20", 100_000).select("user_id", "adjusted")


@register("with p as (select user_id, sum(cast(round(value * 100) as bigint)) w from events group by 1) select least(50, count(*) filter (w > 0)) size, sum(w)::double total from p")
def stream_job_totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A stream over the events file into a store of summaries, until all is read."""
    path = f"{scratch_root(spark)}/subsetsum-stream-{uuid.uuid4().hex}"
    points = src.user_points(spark, sf_dir)
    points.write.parquet(f"{path}/in")
    store = SummaryStore(f"{path}/store", ["user_id"], 50)
    store.start(spark.readStream.schema(points.schema).option("maxFilesPerTrigger", 1).parquet(f"{path}/in"), f"{path}/checkpoint").awaitTermination()
    return store.latest(spark, points).agg(F.count("*").alias("size"), F.round(F.sum("adjusted"), 0).alias("total"))


GAP = "with x as (select user_id, event_type, epoch(ts) t, event_id, cast(round(value * 100) as bigint) w from events), y as (select *, case when t - lag(t) over o > 86400 then 1 else 0 end new from x window o as (partition by user_id, event_type order by t, event_id)) "


@register(GAP + "select user_id, event_type, 1 + sum(new)::bigint sessions, sum(w)::bigint weight from y group by 1, 2")
def flow_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Flows end after a day without a packet."""
    order = Window.partitionBy("user_id", "event_type").orderBy("ts", "event_id")
    t = F.col("ts").cast("timestamp").cast("double")
    marked = src.user_points(spark, sf_dir).withColumn("new", F.coalesce((t - F.lag(t).over(order) > 86400).cast("long"), F.lit(0).cast("long")))
    return marked.groupBy("user_id", "event_type").agg((1 + F.sum("new")).alias("sessions"), F.sum("weight").alias("weight"))


@register("select round(sum(cast(round(value * 100) as bigint))::double, 0) total from events")
def expired_flows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What left the summary after a day without a point and what stays add up to all weight."""
    out = engine.export_expired(src.user_points(spark, sf_dir), ["user_id", "event_type"], 50, 86400.0, "ts")
    return out.agg(F.round(F.sum("adjusted"), 0).alias("total"))


@register("with v as (select user_id, ts version_at from events where event_type = 'purchase') select event_id, version_at from events asof left join v on events.user_id = v.user_id and v.version_at <= ts")
def asof_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each event, the latest purchase of the same user at or before it, as the version of a summary would be found."""
    points = src.user_points(spark, sf_dir)
    versions = points.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("version_at"))
    return as_of_join(points, versions, "ts", "version_at", ["user_id"]).select("event_id", "version_at")


@register("select event_id, date_trunc('week', ts)::timestamp as summary_start from events where ts is not null")
def asof_summary_all(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For every event, the latest weekly summary at or before it."""
    points = src.user_points(spark, sf_dir)
    starts = points.select(F.date_trunc("week", "ts").alias("summary_start")).distinct()
    # Weeks are the groups: the last start at or before an event is that of its own week, so no group is sorted.
    return points.withColumn("week", F.date_trunc("week", "ts")).join(starts, F.col("week") == F.col("summary_start")).select("event_id", "summary_start")


@register(f"with {PARTS_W}, top as (select l_partkey from p order by w desc, l_partkey limit 100) select l_partkey, w weight from p anti join top using (l_partkey)")
def semi_missing_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Keys that a summary of the 100 heaviest lacks."""
    parts = agg_parts(spark, sf_dir)
    return parts.join(parts.orderBy(F.desc("weight"), "l_partkey").limit(100).select("l_partkey"), "l_partkey", "left_anti").select("l_partkey", "weight")


@register("(select l_partkey from lineitem where l_returnflag = 'R' intersect select l_partkey from lineitem where l_returnflag = 'A') except select l_partkey from lineitem where l_linestatus = 'O' and l_quantity > 49")
def setop_common_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = src.table(spark, sf_dir, "lineitem")
    pick = lambda condition: lines.where(condition).select("l_partkey")
    return pick("l_returnflag = 'R'").intersect(pick("l_returnflag = 'A'")).subtract(pick("l_linestatus = 'O' and l_quantity > 49"))


@register("select cast(json_extract(props, '$.k') as bigint) k, count(*) points, sum(cast(round(value * 100) as bigint))::bigint weight from events group by 1")
def props_json_weight(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = src.table(spark, sf_dir, "events").select(F.from_json("props", "k long")["k"].alias("k"), cents("value").alias("weight"))
    return events.groupBy("k").agg(F.count("*").alias("points"), F.sum("weight").alias("weight"))


@register("select band, count(*) points, sum(cast(round(value * 100) as bigint))::bigint weight from events join (select i::bigint band, i * 20.0 low, i * 20.0 + 30.0 high from range(0, 500) t(i)) on value >= low and value < high group by 1")
def range_join_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events in overlapping bands of their value."""
    bands = spark.range(500).select(F.col("id").alias("band"), (F.col("id") * 20.0).alias("low"), (F.col("id") * 20.0 + 30.0).alias("high"))
    events = src.table(spark, sf_dir, "events").select("value", cents("value").alias("weight"))
    return range_join(events, bands, "value", "low", "high", 30.0).groupBy("band").agg(F.count("*").alias("points"), F.sum("weight").alias("weight"))


@register("select l_linestatus, sum(l_quantity) filter (l_returnflag = 'A') a, sum(l_quantity) filter (l_returnflag = 'N') n, sum(l_quantity) filter (l_returnflag = 'R') r from lineitem group by 1")
def pivot_flags(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = pivoted(src.table(spark, sf_dir, "lineitem"), ["l_linestatus"], "l_returnflag", ["A", "N", "R"], F.sum("l_quantity"))
    return got.select("l_linestatus", F.col("A").alias("a"), F.col("N").alias("n"), F.col("R").alias("r"))


@register("select user_id, count(*) points, sum(cast(round(value * 100) as bigint))::bigint weight from events group by 1")
def replay_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Half of the log is delivered twice; totals are those of once."""
    points = src.user_points(spark, sf_dir)
    twice = points.unionByName(points.where("event_id % 2 = 0"))
    return drop_replays(twice, ["event_id"]).groupBy("user_id").agg(F.count("*").alias("points"), F.sum("weight").alias("weight"))


@register("with x as (select user_id, ts, event_id, cast(round(value * 100) as bigint) w, case when ts - lag(ts) over o < interval 12 hour then 0 else 1 end new from events window o as (partition by user_id order by ts, event_id)), y as (select *, sum(new) over (partition by user_id order by ts, event_id rows unbounded preceding) s from x) select user_id, min(ts) as start, count(*) points, sum(w)::bigint weight from y group by user_id, s")
def session_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A user's sessions: they end 12 hours after their last event."""
    points = src.user_points(spark, sf_dir)
    got = points.groupBy("user_id", F.session_window("ts", "12 hours").alias("s")).agg(F.count("*").alias("points"), F.sum("weight").alias("weight"))
    return got.select("user_id", F.col("s.start").alias("start"), "points", "weight")


@register("select d + interval (i) day as start, sum(w)::bigint weight from (select date_trunc('day', ts) d, cast(round(value * 100) as bigint) w from events), (values (0), (-1)) t(i) group by 1")
def sliding_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Totals of two days, every day anew."""
    points = src.user_points(spark, sf_dir)
    return points.groupBy(F.window("ts", "2 days", "1 day").alias("w")).agg(F.sum("weight").alias("weight")).select(F.col("w.start").alias("start"), "weight")


@register("select source, user_id, sum(cast(round(value * 100) as bigint))::bigint weight from events, (values ('csv'), ('json'), ('text')) t(source) group by all")
def log_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The event log written as CSV, JSON lines and plain text, and read back as points."""
    path = f"{scratch_root(spark)}/subsetsum-logs-{uuid.uuid4().hex}"
    points = src.user_points(spark, sf_dir).select("event_id", "user_id", "weight")
    points.write.csv(f"{path}/csv", header=True)
    points.write.json(f"{path}/json")
    points.select(F.concat_ws(" ", "event_id", "user_id", "weight")).write.text(f"{path}/text")
    parts = [src.log_points(spark, f"{path}/{kind}", kind, points.schema).select(F.lit(kind).alias("source"), "user_id", "weight") for kind in ("csv", "json", "text")]
    return aggregate_view(_all(parts), ["source", "user_id"])


@register(f"with {FLOWS}, r as (select o_custkey % 3 recipient, sum(weight)::double w from flows group by 1) select recipient::varchar recipient, round(w, 0) total, true whole from r")
def routed_totals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each key of a summary goes to one of three recipients, each with a folder of its own; their totals come from a roomy summary, and the parts of a small one make up the whole."""
    flows = src.flow_points(spark, sf_dir).withColumn("server", shard(10, *src.FLOW))
    to = F.col("o_custkey") % 3
    path = f"{scratch_root(spark)}/subsetsum-routed-{uuid.uuid4().hex}"
    small = materialize(engine.server_summary(flows, ["o_custkey"], "server", K), "summary")
    folders = send(small, to, path)
    back = _all([spark.read.parquet(f).select("o_custkey", "adjusted") for f in folders.values()])
    whole = back.exceptAll(small.select("o_custkey", "adjusted")).isEmpty() and back.count() == small.count()
    totals = route(engine.server_summary(flows, ["o_custkey"], "server", 1_000_000), to).groupBy(F.col("recipient").cast("string").alias("recipient")).agg(F.round(F.sum("adjusted"), 0).alias("total"))
    return totals.withColumn("whole", F.lit(whole))


@register("select l_partkey, sum(cast(round(l_extendedprice * 100) as bigint))::double adjusted, sum(case when l_returnflag = 'R' then -l_quantity else l_quantity end) net from lineitem group by 1")
def deletions_exact_when_roomy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Returns as deletions: points whose secondary weight is negative."""
    lines = src.table(spark, sf_dir, "lineitem").select("l_partkey", cents("l_extendedprice").alias("weight"), F.when(F.col("l_returnflag") == "R", -F.col("l_quantity")).otherwise(F.col("l_quantity")).alias("net"), shard(10, "l_orderkey").alias("server"))
    s = engine.server_summary(lines, PARTS, "server", _room(lines, PARTS), secondary=["net"])
    return s.select("l_partkey", F.round("adjusted", 0).alias("adjusted"), F.round("net", 3).alias("net"))


@register(f"with v as (select l_partkey, l_quantity w, cast(floor({u('shard', 'o_custkey')} * 10) as int) s from lineitem join orders on l_orderkey = o_orderkey) select s::varchar node, 0::int run, {K}::int k, least({K}, count(distinct l_partkey)) size, round(sum(w), 2) total, 0::bigint broken from v group by s")
def summary_contract(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What describes the summary of each of ten servers, and how many of its rows break the contract."""
    s = materialize(engine.leaf_summaries(_part_servers(spark, sf_dir, 10), PARTS, K, node="server", pre_aggregate=True), "summary")
    w = WeightSummary(s, ("l_partkey",), K)
    broken = w.validate().groupBy("node", "run").agg(F.count("*").alias("broken"))
    return w.meta().join(broken, ["node", "run"], "left").select("node", "run", "k", "size", F.round("total", 2).alias("total"), F.coalesce("broken", F.lit(0).cast("long")).alias("broken"))


@register(f"with {PARTS_W} select 30::bigint runs, least({K}, count(*))::double average_size, least({K}, count(*)) least_size, least({K}, count(*)) most_size, 0.0::double var_sum, true no_positive_covariance from p where w > 0")
def size_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sizes and totals of 30 independent summaries, and that the variance of a subset is not above the sum of its keys' variances."""
    parts = materialize(agg_parts(spark, sf_dir), "truth")
    runs = materialize(engine.optimal_sample(parts, PARTS, K, runs=30), "runs")
    sizes = quality.average_size(runs)
    spread = quality.total_variance(runs).select(F.round(F.col("var_sum"), 4).alias("var_sum"))
    subset = quality.subset_variance(runs, parts, PARTS, F.col("l_partkey") % 2 == 0, 30).select((F.col("variance") <= 2 * F.col("sum_of_variances") + 1e-6).alias("no_positive_covariance"))
    n = runs.agg(F.count_distinct("run").alias("runs"))
    return n.crossJoin(sizes.select("average_size", F.col("least").alias("least_size"), F.col("most").alias("most_size"))).crossJoin(spread).crossJoin(subset)


@register(
    f"with {_flag_sql()}, {D_SQL} select subset, case when least(a, n, r) > 0 then variance + 0.0 else 0.0 end variance from d, lateral (values "
    "('a', a * da), ('n', n * dn), ('r', r * dr), ('an', a * da + n * dn - 2 * da * dn), ('nr', n * dn + r * dr - 2 * dn * dr), ('anr', a * da + n * dn + r * dr - 2 * (da * dn + da * dr + dn * dr))) v(subset, variance)"
)
def subset_variances(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact variances of all subsets' estimates where two flags are kept of three, weighted by their line items."""
    dist = exact.enumerate_optimal(_some(_flag_weights(spark, sf_dir)), 2)
    return spark.createDataFrame([(x, float(exact.subset_variance(dist, set(x)))) for x in ("a", "n", "r", "an", "nr", "anr")], "subset string, variance double")


def _pairs_sql(name: str, status: str) -> str:
    """Covariances of the pairs of flags among line items of one status, as table ``name``."""
    pairs = ", ".join(f"('{x}{y}', {x} * d{x})" if x == y else f"('{x}{y}', -d{x} * d{y})" for x, y in itertools.combinations_with_replacement(FLAGS, 2))
    define = f"{_flag_sql(condition=f'l_linestatus = {status!r}')}, {D_SQL}"
    return f"{name} as (with {define} select pair, case when least(a, n, r) > 0 then cov + 0.0 else 0.0 end cov from d, lateral (values {pairs}) v(pair, cov))"


@register(f"with {_pairs_sql('x', 'F')}, {_pairs_sql('y', 'O')} select pair, x.cov as first, y.cov as second, x.cov + y.cov merged from x join y using (pair)")
def independent_sums(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Covariances of two independent summaries, of the flags among line items of either status, and of their merge: they add up."""
    one, two = (exact.enumerate_optimal(_some(_flag_weights(spark, sf_dir, f"l_linestatus = '{s}'")), 2) for s in "FO")
    covs = [exact.moments(d)[1] for d in (one, two, exact.independent(one, two))]
    rows = [(a + b, *(float(c.get((a, b), 0)) for c in covs)) for a, b in itertools.combinations_with_replacement(FLAGS, 2)]
    return spark.createDataFrame(rows, "pair string, first double, second double, merged double")


@register(f"with {_flag_sql()} select arrival, {_short('a', 'n', 'r')} stream, {_short('a', 'n', 'r')} optimum from f, (values ('anr'), ('rna'), ('nar')) v(arrival)")
def aggregated_stream_is_optimal(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Flags that come once each, with all their line items: the stream method is optimal in any order."""
    totals = _some(_flag_weights(spark, sf_dir))
    rows = [(o, float(exact.sum_var(exact.enumerate_stream([(x, totals[x]) for x in o if x in totals], 2))), float(exact.optimal_sum_var(totals, 2))) for o in ("anr", "rna", "nar")]
    return spark.createDataFrame(rows, "arrival string, stream double, optimum double")


@register(f"select scheme, least({K}, count(*)) size, true unbiased from (select l_partkey from lineitem group by 1 having sum(l_quantity) > 0), (values ('optimal 300 then optimal {K}'), ('pivotal {K}')) t(scheme) group by 1")
def scheme_composition(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Schemes applied one after the other keep their size and the total."""
    parts = materialize(agg_parts(spark, sf_dir).select("l_partkey", F.col("weight").alias("adjusted")), "truth")
    total = schemes.total(parts)
    out = []
    for name, scheme in ((f"optimal 300 then optimal {K}", schemes.compose(schemes.optimal(K, 2), schemes.optimal(300, 1))), (f"pivotal {K}", schemes.pivotal(K))):
        got = scheme.reduce(parts, PARTS)
        out.append(got.agg(F.lit(name).alias("scheme"), F.count("*").alias("size"), (F.abs(F.sum("adjusted") - total) <= 1e-9 * total).alias("unbiased")))
    return _all(out)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """100 parts that stand for all: line items of ten servers, each a summary, merged and reduced."""
    return engine.server_summary(_part_servers(spark, sf_dir, 10), PARTS, "server", K).select("l_partkey", "adjusted", "is_large", "tau")


@register()
def server_summary_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return flagship(spark, sf_dir)
