"""From raw documents to packed training sequences, in five stages.

Each stage gets all that the one before kept, and its decisions hold for the next: documents whose language cannot be
told go, repeated lines go, one document of each group of near copies stays, personal data is masked, and what
is left is packed. All but the last return the columns of ``documents``.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from subsetsum.llm.common import materialize, read_table
from subsetsum.llm.editjoin import drop_repeated_lines
from subsetsum.llm.jaccard import drop_near_duplicates
from subsetsum.llm.langid import known_language
from subsetsum.llm.packing import pack_documents
from subsetsum.llm.pii import redact

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return known_language(docs)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_repeated_lines(docs)


def ngram_jaccard(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_near_duplicates(docs)


def personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return redact(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack_documents(docs)


STAGES: list[tuple[str, Stage]] = [
    ("language_id", language_id),
    ("line_dedup", line_dedup),
    ("ngram_jaccard", ngram_jaccard),
    ("personal_data", personal_data),
    ("packing", packing),
]

#: SQL can express neither the fitted classifier nor the tokenizer; tests hold the stages against brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return docs
