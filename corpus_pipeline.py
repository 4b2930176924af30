"""The corpus pipeline: five stages from raw documents to token ids, each written as Parquet and read again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rankviews.llm.common import stored, table
from rankviews.llm.decontaminate import keep_clean
from rankviews.llm.exact_dedup import keep_exact
from rankviews.llm.jaccard_join import keep_one_of_each
from rankviews.llm.language_id import keep_identified
from rankviews.llm.piece_codec import encode


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 4: documents without an identifiable language go."""
    return keep_identified(docs)


def exact(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 7: of equal texts the row with the largest doc_id stays."""
    return keep_exact(docs)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 10: of each component of near copies (five words, 0.8) the smallest doc_id stays."""
    return keep_one_of_each(docs)


def benchmarks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 5: documents that hold a benchmark item go."""
    return keep_clean(docs, table(spark, sf_dir, "benchmark"))


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 6: token ids of every document that is left, decoded again as a check."""
    return encode(docs)


STAGES = [("language_id", language), ("exact_dedup", exact), ("near_dedup", near), ("decontaminate", benchmarks), ("piece_codec", pieces)]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents."""
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = stored(docs)
    return docs
