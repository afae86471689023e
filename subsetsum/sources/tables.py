"""Weighted points from the given tables, and generated heavy-tailed ones.

Every view has ``key columns…, weight`` and what its order and placement need; only the columns used are read.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from subsetsum.functions.hashing import cents, shard, uniform

FLOW = ["o_custkey", "l_suppkey", "l_returnflag", "l_linestatus"]
PAIR = ["o_custkey", "l_suppkey"]
#: Order of line items: with the cents these columns tell every point apart.
LINE_ORDER = ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "weight"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def part_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").select("l_partkey", F.col("l_quantity").alias("weight"), "l_shipdate", "l_orderkey", "l_linenumber", "l_suppkey", cents("l_extendedprice").alias("cents"))


def flow_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items as packets of flows (customer, supplier, flag, status), weight in cents."""
    lines = table(spark, sf_dir, "lineitem").select(
        "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_returnflag", "l_linestatus", "l_shipdate", "l_quantity", cents("l_extendedprice").alias("weight")
    )
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    return lines.join(orders, "l_orderkey")


def user_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", cents("value").alias("weight"))


def item_requests(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(item, day) points, weight the number of requests that day."""
    return table(spark, sf_dir, "lineitem").groupBy("l_partkey", F.to_date("l_shipdate").alias("day")).agg(F.count("*").alias("weight"))


def user_requests(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Requests with the user they come from; a user's requests share a server."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", F.to_date("l_shipdate").alias("day"))
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    return lines.join(orders, "l_orderkey").groupBy("l_partkey", "day", "o_custkey").agg(F.count("*").alias("weight"))


def token_points(spark: SparkSession, sf_dir: str, **more: Column) -> DataFrame:
    """Words of documents, one point each; ``more`` columns are worked out once a document."""
    words = F.regexp_extract_all(F.lower("text"), F.lit("([a-zà-ÿ]+)"))
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", *(c.alias(name) for name, c in more.items()))
    return docs.select("doc_id", *more, F.posexplode(words).alias("pos", "word")).withColumn("weight", F.lit(1).cast("long"))


def size_logs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Log records weighted by size: page hosts, document sources, conversations."""
    pages = table(spark, sf_dir, "pages").select(F.lit("host").alias("kind"), F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("name"), F.length("html").alias("weight"))
    docs = table(spark, sf_dir, "documents").select(F.lit("source"), "source", "n_chars")
    chats = table(spark, sf_dir, "conversations").select(F.lit("conversation"), F.col("conv_id").cast("string"), F.length("text"))
    return pages.union(docs).union(chats).withColumn("weight", F.col("weight").cast("long"))


def pareto_weights(spark: SparkSession, alpha: float, keys: int = 1000) -> DataFrame:
    """Whole-number weights of a Pareto law at its mid quantiles, scaled to a smallest weight of 1."""
    return spark.range(keys).select(F.col("id").alias("key"), pareto_weight(F.col("id"), alpha, keys).alias("weight"))


def pareto_weight(at: Column, alpha: float, quantiles: int = 1000) -> Column:
    """The weight at a mid quantile, counted from 0."""
    low = (1 - 0.5 / quantiles) ** (-1 / alpha)
    return F.rint(F.pow(1 - (at + 0.5) / quantiles, F.lit(-1 / alpha)) / F.lit(low)).cast("long")


def pareto_parts(spark: SparkSession, sf_dir: str, alpha: float) -> DataFrame:
    """The parts of line items, each at one of 1,000 quantiles of a Pareto law by the end of its number."""
    parts = table(spark, sf_dir, "lineitem").where("l_partkey is not null").select(F.col("l_partkey").alias("key")).distinct()
    return parts.select("key", pareto_weight(F.pmod("key", F.lit(1000)), alpha).alias("weight"))


def pareto_points(spark: SparkSession, alpha: float, keys: int = 1000, seed: int = 1, servers: int = 5) -> DataFrame:
    """Unit points of ``pareto_weights`` with a random place in the stream (``at``) and a random server each."""
    units = pareto_weights(spark, alpha, keys).select("key", F.explode(F.sequence(F.lit(1).cast("long"), "weight")).alias("unit"))
    return units.select("key", "unit", F.lit(1.0).alias("weight"), uniform("key", "unit", seed=f"order{seed}").alias("at"), shard(servers, "key", "unit", seed=f"server{seed}").alias("server"))


def log_points(spark: SparkSession, path: str, kind: str, schema: StructType) -> DataFrame:
    """Points from a log as CSV with a header, JSON lines, or text with the fields parted by blanks; the schema is given, so no scan guesses it."""
    if kind == "text":
        fields = F.split("value", " ")
        return spark.read.text(path).select(*[F.get(fields, F.lit(i)).cast(f.dataType).alias(f.name) for i, f in enumerate(schema)])
    if kind not in ("csv", "json"):
        raise ValueError(f"no log of kind {kind}")
    reader = spark.read.schema(schema)
    return reader.csv(path, header=True) if kind == "csv" else reader.json(path)
