"""A training corpus from raw documents in five stages: known languages, first lines, no near-duplicates, mixed sources, packed sequences."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from seqmap.llm import language, line_dedup, mixing, packing, simhash
from seqmap.llm.base import settle, table


def known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a text or a letter go; all others have a language."""
    return language.keep_known(docs)


def first_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each line stays in its first holder; documents that lose all lines go."""
    return line_dedup.keep_first_lines(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates (five-word shingles, 0.8) stays."""
    return simhash.keep_one(docs, size=5, similarity=0.8)


def mixed_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sources weigh 5, 2, 1 in turn, three epochs at most."""
    return mixing.take(docs, cycle=(5, 2, 1), max_epochs=3.0)


def packed_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all rows in sequences of 1,024 ids."""
    return packing.pack(docs.select("doc_id", "text"), seq_len=1024, end_id=2)


STAGES = [
    ("language_id", known_languages),
    ("line_dedup", first_lines),
    ("simhash_near_dedup", near_duplicates),
    ("mixing", mixed_sources),
    ("best_fit_packing", packed_sequences),
]

#: Language models, SimHash and tokenizers have no form in SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each on what the one before has written."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = settle(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
