"""A training-data pipeline of five corpus operators, each stage written before the next reads it.

Every stage reads whole texts of all rows and passes on whole rows. Defined
cases, for each: empty tables give empty results; extra columns, clashing names
among them, are left behind at the first stage; rows of one id, or without
one, are told apart by their texts (see each stage); very long texts are
handled whole, in memory that grows with the longest.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from progression.llm import mixing, phrases, quality, similar, tokens
from progression.llm.shared import materialise, table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the newest quality policy keeps.

    Row by row: null and empty texts fail the length rule and go; repeated rows share their fate.
    """
    return quality.judge(quality.ledger(docs)).where("kept").select(*COLUMNS)


def near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group linked at a Jaccard similarity of 0.8 over five-word shingles.

    That of the smallest id stays, one without an id only if all are; among ties
    of id the least hash of the text, and one of equal rows. Null and empty
    texts are in no group and stay.
    """
    return similar.drop_similar(docs, size=5, percent=80).select(*COLUMNS)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without any ten-word passage of the benchmark.

    Null and empty texts have no words and stay; rows that share a document id, or have none, go together.
    """
    return phrases.drop_contaminated(docs, table(spark, sf_dir, "benchmark")).select(*COLUMNS)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents repeated as the source weights ask for.

    Null and empty texts have no words and are never taken; a null source is one
    of its own; rows that agree in id, source and text are repeated together.
    """
    return mixing.apply_mix(docs).select(*COLUMNS)


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Wavelet-matrix shards of all documents, described from the files read back.

    A null text is an empty one, which has the end id alone; rows come in order
    of their id, nulls first, ties by a hash of the text; repeated rows are kept.
    """
    return tokens.encode_corpus(docs)


STAGES = [
    ("quality_rules", rules),
    ("ngram_jaccard_join", near_copies),
    ("benchmark_decontamination", decontaminated),
    ("budget_mix", mixed),
    ("wavelet_shards", encoded),
]

#: SQL cannot express the seeded budget fit or the shards.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
