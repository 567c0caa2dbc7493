"""A corpus pipeline of five stages, each an operator of ``treesample.llm``.

``STAGES`` lists (name, function); a function takes (spark, docs, sf_dir) and returns a DataFrame, which is
written as Parquet and read again as the next one's docs. All but the last keep the columns of documents, whatever
their names. Very long texts are handled whole; empty tables pass through all stages.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from treesample.llm import common, decontamination, mixing, near_dedup, quality, training_order


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejects documents by the base rules and by their likelihood ratio to trusted documents.

    Null or empty texts fail the base rules; without labels the base rules alone decide; repeated rows are judged
    one by one."""
    return quality.keep_good(docs, quality.trusted(common.table(spark, sf_dir, "labels")))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near copies (five-word shingles, similarity 0.8).

    The smallest id of a group stays, so there are no ties; rows without an id or without words are kept; of rows
    that share an id one stays."""
    return near_dedup.drop_near_duplicates(docs)


def benchmark_decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents of which a twentieth or more is benchmark text.

    An empty benchmark drops nothing; null and empty texts stay; repeated rows are judged one by one."""
    return decontamination.drop_contaminated(docs, common.table(spark, sf_dir, "benchmark"))


def mixing_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeats and leaves out documents so that sources meet their targets.

    A null source is a source, last in order; a null text has no words; equal rows share one decision."""
    return mixing.mix(docs)


def token_output(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Writes token ids in training order; one row for each sequence.

    A null or empty text is one sequence with the end id; null ids come back as null."""
    return training_order.report(docs)


STAGES = [
    ("quality rules", quality_rules),
    ("near-duplicate removal", near_duplicates),
    ("benchmark decontamination", benchmark_decontamination),
    ("mixing to target weights", mixing_sources),
    ("token ids in training order", token_output),
]

#: The cube method and the trained vocabulary can't be written in SQL; tests compare with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = common.stored(stage(spark, docs, sf_dir), "stage")
    return STAGES[-1][1](spark, docs, sf_dir)
