"""A corpus pipeline: five stages, each an operator on whatever its predecessor kept.

Quality classifier, line dedup, near-duplicate removal, benchmark decontamination and piece encoding. All stages but the
last return the columns of ``documents``; the last returns ``doc_id, n_tokens, ids, decoded_sha256``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from arbordex.llm import leaks, lines, pieces, quality, simhash
from arbordex.llm.common import cut_lineage, table


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return quality.kept(docs, table(spark, sf_dir, "labels"))


def drop_shared_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return lines.without_repeated_lines(docs)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.one_of_each(docs)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return leaks.without_leaks(docs, table(spark, sf_dir, "benchmark"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pieces.encoded_and_checked(docs)


STAGES = [
    ("quality classifier", keep_good),
    ("line dedup", drop_shared_lines),
    ("near-duplicate removal", one_of_each_group),
    ("benchmark decontamination", drop_leaks),
    ("piece encoding", encode),
]

#: The classifier, the sketches and the encoding have no SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = cut_lineage(docs)
    return docs
