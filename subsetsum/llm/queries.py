"""Queries of the training-data operators, each over its whole table, and the SQL of those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subsetsum.llm.bpe import encode_documents
from subsetsum.llm.chat import format_chats
from subsetsum.llm.common import read_table
from subsetsum.llm.editjoin import line_report
from subsetsum.llm.jaccard import join_sets
from subsetsum.llm.langid import identify
from subsetsum.llm.licenses import document_licenses
from subsetsum.llm.licenses import sql as license_sql
from subsetsum.llm.mih import hamming_top_k, sign_bits, sign_code
from subsetsum.llm.packing import pack_documents
from subsetsum.llm.pii import find_personal_data
from subsetsum.llm.pq import near_duplicates

Query = Callable[[SparkSession, str], DataFrame]


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return document_licenses(read_table(spark, sf_dir, "documents"))


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(read_table(spark, sf_dir, "documents"))


def op5_trie_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode_documents(read_table(spark, sf_dir, "documents"))


def op3_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join_sets(read_table(spark, sf_dir, "documents"))


def op4_offset_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_personal_data(read_table(spark, sf_dir, "documents"))


def op6_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return format_chats(read_table(spark, sf_dir, "conversations")).select("conv_id", "turn", "role_pred", F.sha2("rendered", 256).alias("rendered_sha256"))


def op7_pq_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(read_table(spark, sf_dir, "embeddings"))


def op8_multi_index_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ten nearest sign codes for every vector whose id is divisible by 50, against all vectors."""
    vectors = read_table(spark, sf_dir, "embeddings")
    bits = sign_bits(vectors, "embedding")
    codes = vectors.select(F.col("vec_id").alias("id"), sign_code("embedding", bits).alias("code"))
    queries = codes.where("id % 50 = 0").withColumnRenamed("id", "query_id")
    return hamming_top_k(codes, queries, words=-(-bits // 64))


def op9_segment_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_report(read_table(spark, sf_dir, "documents"), every_length=True)


def op10_string_kernel_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify(read_table(spark, sf_dir, "documents"))


def queries() -> dict[str, Query]:
    return {f.__name__: f for f in (op1_license_scan, op2_best_fit_packing, op3_ngram_jaccard_join, op4_offset_pii, op5_trie_bpe, op6_chat_format, op7_pq_near_duplicates, op8_multi_index_top_k, op9_segment_line_dedup, op10_string_kernel_language)}


#: Ten nearest by Hamming distance of sign codes, then id.
TOP_K_SQL = """
with bits as (
    select vec_id, list_aggregate([case when x > 0 then '1' else '0' end for x in embedding], 'string_agg', '')::bit code
    from embeddings where len(embedding) > 0 and not list_contains([x is null or isnan(x) for x in embedding], true)
), pairs as (
    select q.vec_id query_id, d.vec_id id, bit_count(xor(q.code, d.code))::int distance from bits q, bits d where q.vec_id % 50 = 0
), ranked as (
    select *, row_number() over (partition by query_id order by distance, id)::int rank from pairs
)
select query_id, rank, id, distance from ranked where rank <= 10
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_license_scan": license_sql(), "op8_multi_index_top_k": TOP_K_SQL}
