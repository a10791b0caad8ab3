"""Candidate positions from the hits (read_id, sig_no, ref_id, npos) of signatures."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def union(hits: DataFrame) -> DataFrame:
    """Any hit is a candidate: complete for k + 1 signatures."""
    return hits.select("read_id", "ref_id", F.col("npos").alias("cpos")).distinct()


def _supported(hits: DataFrame, low: int, high: int) -> DataFrame:
    # Two different signatures lie in the frame exactly if its least and its greatest number differ.
    frame = Window.partitionBy("read_id", "ref_id").orderBy(F.col("npos").cast("long")).rangeBetween(low, high)
    seen = hits.withColumn("two_", F.min("sig_no").over(frame) < F.max("sig_no").over(frame))
    return seen.filter("two_").select("read_id", "ref_id", F.col("npos").alias("cpos")).distinct()


def keep_one(hits: DataFrame, k: int) -> DataFrame:
    """Positions that another signature's position supports at or up to k behind: of a supporting pair the smaller stays.

    Lossless, as the window that is verified around the smaller one covers what the larger one stands for.
    """
    return _supported(hits, 0, k)


def keep_both(hits: DataFrame, k: int) -> DataFrame:
    """Both positions of a supporting pair."""
    return _supported(hits, -k, k)


def coincide(hits: DataFrame, least: int = 2) -> DataFrame:
    """Positions that ``least`` signatures imply exactly: for mismatches only."""
    found = hits.groupBy("read_id", "ref_id", "npos").agg(F.countDistinct("sig_no").alias("n_sig")).filter(F.col("n_sig") >= least)
    return found.select("read_id", "ref_id", F.col("npos").alias("cpos"), F.col("n_sig").cast("int").alias("n_sig"))


def in_bounds(cands: DataFrame, reads: DataFrame, ref: DataFrame, k: int) -> DataFrame:
    """Candidates whose widened window can hold the read in its contig."""
    sized = cands.join(reads.select("read_id", F.char_length("seq").alias("n_")), "read_id").join(ref.select("ref_id", F.char_length("seq").alias("m_")), "ref_id")
    return sized.filter((F.col("cpos") >= -k) & (F.col("cpos") + F.col("n_") - k <= F.col("m_"))).select(*cands.columns)


def merge_lists(lists: Iterable[list[int]], k: int) -> set[int]:
    """Reference for tests: positions with a partner of another list at or up to k behind, found pair by pair."""
    lists = [sorted(set(x)) for x in lists]
    return {p for i, own in enumerate(lists) for p in own if any(p <= o <= p + k for j, other in enumerate(lists) if j != i for o in other)}


def is_matched(seq, read, npos, b, e):
    """Whether the contig holds r[b..e] where a read starting at ``npos`` would have it."""
    return F.substring(seq, npos + b + 1, e - b + 1) == F.substring(read, b + 1, e - b + 1)
