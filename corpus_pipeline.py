"""Corpus cleaning in five stages; each reads what the one before it wrote.

All but the last keep every column as it is, whatever its name, and null doc_ids. An empty table passes through
as an empty one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from icebergcube.llm import decontamination, jaccard, packing, pii, toxicity
from icebergcube.llm.common import materialise, table


def without_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the network scores under its threshold; it is fitted on labelled rows of this stage's input.

    A null or empty text scores as an empty window and stays; repeated rows get one score, so they stay or go together."""
    return toxicity.drop_toxic(docs, table(spark, sf_dir, "labels"))


def without_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class linked by five-word shingles at 0.8 or more: that of the smallest doc_id.

    Texts without words, null ones among them, are linked with nothing; of rows equal in id and text one stays."""
    return jaccard.keep_one(docs, 5, 80)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item. Null texts and texts of under five words hold none; repeated rows stay or go together."""
    return decontamination.drop_leaks(docs, table(spark, sf_dir, "benchmark"))


def without_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data replaced by its kind in brackets, n_chars counted anew. Null texts stay null; repeated rows stay repeated."""
    return pii.redacted(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of at most 1024 tokens. A null text is empty: one piece, its end token; repeated
    rows are packed each on their own."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", without_toxic),
    ("ngram_jaccard_join", without_copies),
    ("benchmark_decontamination", without_benchmark),
    ("pii", without_personal_data),
    ("packing", packed),
]

#: SQL cannot express the trained filter or the tokenizer; tests/llm holds the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return docs


__all__ = ["ORACLE_SQL", "STAGES", "run"]
