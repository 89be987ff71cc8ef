"""A corpus pipeline of five stages over `documents`, each written as Parquet and read again by the next.

language           documents whose language is not recognised go
near_duplicates    one document of each group of linked SimHash fingerprints stays
repeats            passages that a smaller document holds too are cut out of texts
decontaminate      documents with a window of a benchmark item go
pieces             what is left, encoded; decoding gives the text back

Each stage works on all rows its predecessor kept and judges them on its own input. Cases: a document without text or
letters has no language and goes in the first stage; rows that agree in all columns are near-duplicates, one stays; a
null doc_id counts as larger than any; ties between texts of one doc_id fall by a hash; an empty table gives an empty
result; columns beyond those of documents travel along until the last stage, which returns doc_id and what it derives.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from walkpush.llm import decontaminate, langid, piece_fst, simhash, suffix_dedup
from walkpush.llm.common import settled, table


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return langid.identified_only(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.one_of_each(docs)


def repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return suffix_dedup.without_repeats(docs)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.clean_only(docs, table(spark, sf_dir, "benchmark"))


def pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return piece_fst.encoded(docs, ["doc_id"])


STAGES = [
    ("language", language),
    ("near_duplicates", near_duplicates),
    ("repeats", repeats),
    ("decontaminate", decontaminated),
    ("pieces", pieces),
]

#: No stage but the fourth can be said in SQL. tests/llm/test_pipeline.py holds run() against plain code for every stage; for
#: the first that takes the model's probabilities, which test_operators.py holds against sums over all segmentations.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = settled(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
