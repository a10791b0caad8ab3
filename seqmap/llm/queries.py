"""Registered queries of this subpackage and, where SQL can express them, their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import fingerprints, language, line_dedup, mixing, packing, secrets, simhash, substrings, topk, warc
from .base import table


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Taken words of every document; sources by code point, null last, weigh 5, 2, 1 in turn, 3 epochs at most."""
    return mixing.mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken", "copies", "part")


def op2_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every document: three-word shingles, three bits."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = simhash.link_documents(docs, size=3, budget=3)
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def op3_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines that stand in ten documents or more go everywhere."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    out = line_dedup.common_lines(docs, min_docs=10, min_chars=1)
    return out.select(F.col("row.doc_id").alias("doc_id"), "n_lines", "n_dropped", F.sha2("kept", 256).alias("kept_sha256"))


def op4_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprints of all documents and of their edits."""
    return fingerprints.fingerprint_edits(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op5_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document less the words of fifty-word windows that a smaller doc_id has."""
    return substrings.remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"), window=50)


def op6_secret_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Secrets of all documents."""
    return secrets.scan(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op7_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five best inner products of every fiftieth vector among all others."""
    vectors = table(spark, sf_dir, "embeddings").select("vec_id", topk.whole_numbers("embedding").alias("v"))
    return topk.top_k(vectors, vectors.filter("vec_id % 50 = 0"), k=5)


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Languages of all documents, learned from those that are not held out."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang").withColumn("held_out", language.held_out(F.col("doc_id")))
    model = language.fit(docs.filter("NOT held_out"))
    return language.predict(docs.select("doc_id", "held_out", "text"), model).select("doc_id", "held_out", "lang_pred", "score")


def op9_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Archive all pages and read the archives back."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    return warc.round_trip(pages, min_payload=0).filter("gap IS NULL").select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in sequences of 1,024 ids."""
    return packing.pack(table(spark, sf_dir, "documents").select("doc_id", "text"), seq_len=1024, end_id=2)


QUERIES = {
    "op1_mix_sources": op1_mix_sources,
    "op2_simhash_near_dedup": op2_simhash_near_dedup,
    "op3_line_dedup": op3_line_dedup,
    "op4_fingerprints": op4_fingerprints,
    "op5_substring_dedup": op5_substring_dedup,
    "op6_secret_scans": op6_secret_scans,
    "op7_exact_top_k": op7_exact_top_k,
    "op8_language_id": op8_language_id,
    "op9_warc": op9_warc,
    "op10_best_fit_packing": op10_best_fit_packing,
}
