"""A training-data pipeline: quality rules, line dedup, one document of each near-duplicate group, decontamination, packing.

Each stage takes (spark, docs, sf_dir) and works on all that the stage before it kept. The first four return the
columns of `documents`; the last returns the pieces of packed sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subtoken.llm import decontaminate, line_dedup, ngram_join, packing, quality
from subtoken.llm.registry import table


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that a base rule or a certified cutoff rejects go."""
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Content-defined chunks of lines, then what else there is of passages of several lines and lines of 50 words, that another document has already are cut from the texts; n_chars follows. All documents stay."""
    cut = line_dedup.remove_repeats(docs, passages=True)
    return cut.withColumn("n_chars", F.length("text").cast("long")).select(docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of linked documents, the one of the smallest id stays. Empty documents are in no group."""
    return ngram_join.keep_one(docs).select(docs.columns)


def benchmark_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the contamination rule finds go."""
    return decontaminate.keep_clean(docs, table(spark, sf_dir, "benchmark"))


def packed_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of at most 4096 tokens."""
    return packing.pack(docs)


STAGES = [("quality rules", quality_rules), ("line dedup", repeated_lines), ("n-gram Jaccard join", near_duplicates), ("benchmark decontamination", benchmark_passages), ("best-fit packing", packed_sequences)]

#: Cutoffs, chunk boundaries and token ids aren't SQL: tests hold the stages against brute-force versions.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over `documents`; each stage's result is a table that the next one reads."""
    from subtoken.llm.common import materialise

    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name.replace(" ", "_"))
    return STAGES[-1][1](spark, docs, sf_dir)
