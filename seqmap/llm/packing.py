"""Best-fit packing of tokenised documents into sequences of a fixed length.

Bulk-synchronous best-fit, longest documents first.  Documents are range-sorted by length over the
cluster and get their rank in their length's class.  Lengths are whole numbers up to the
sequence length, so the range-sorted documents, and the gaps that are open, are runs of equal
entries; a sweep sends each class of documents to its successor run of gaps (the smallest that holds
it), the k-th document by rank to the k-th place of the run, the gaps shrink, and the next sweep follows.
The runs number a few thousand at most whatever the input (they grow with the sequence length, not with the
documents), so the sweeps run on the run tables and each document finds its seat by rank in one
distributed join.  The outcome equals sequential best-fit decreasing.

A document is its ids and one end id.  One longer than a sequence is cut into full sequences from its
end; its first piece may be shorter and is packed.

Edge cases: null and empty texts are just the end id; repeated rows are packed as often as they
stand there; ties take the order of the table's rows; an empty table gives an empty result; columns besides
doc_id and text are not read.
"""

from __future__ import annotations

import json
import re
import zlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .base import settle, small_batches

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"
#: A stretch without white space from here on is left to the library whose cost stays n log n on it.
LONG_STRETCH = 4000


def public_paths(name: str = "byte_bpe_50k") -> tuple[str, str]:
    """Places of a byte-level vocabulary in its two forms: tokenizers' file and tiktoken's ranks."""
    from seqmap import _tokenizer_assets

    return _tokenizer_assets.path(f"{name}.json"), _tokenizer_assets.path(f"{name}.tiktoken")


@lru_cache(4)
def encoder(paths: tuple[str, str]):
    """text -> ids as an array, those of tokenizers.

    tiktoken with the same vocabulary's ranks gives the same ids several times quicker; texts that hold an added token (such as
    the end of a text, which tokenizers gives its own id) or a very long stretch go to tokenizers itself, whose tables take memory
    in every worker and are loaded for the first such text only.
    """
    import base64

    from seqmap import _tokenizer_assets
    import tiktoken
    from tokenizers import Tokenizer

    with open(paths[0], encoding="utf-8") as f:
        added = [t["content"] for t in json.load(f).get("added_tokens", [])]
    whole = lru_cache(1)(lambda: Tokenizer.from_file(paths[0]))
    with open(paths[1], "rb") as f:
        ranks = {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in f if line.strip())}
    quick = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    stretch = re.compile(rf"\S{{{LONG_STRETCH}}}|\s{{{LONG_STRETCH}}}")

    def encode(text: str) -> np.ndarray:
        if any(t in text for t in added) or len(text) >= LONG_STRETCH and stretch.search(text):
            return np.array(whole().encode(text, add_special_tokens=False).ids, np.uint32)
        return np.array(quick.encode_ordinary(text), np.uint32)

    return encode


def cut(n: int, most: int) -> list[tuple[int, int]]:
    """(start, length) of a document's pieces: full ones from its end, what is left over first."""
    first = n % most or most
    return [(0, first)] + [(s, most) for s in range(first, n, most)]


def pieces(docs: DataFrame, seq_len: int = 1024, end_id: int = 2, paths: tuple[str, str] | None = None, with_ids: bool = False) -> DataFrame:
    """Tokenise and cut: doc_id, piece, start, length, ids_crc32 and, if asked for, ids (little-endian 32-bit)."""
    paths = paths or public_paths()

    def run(batches):
        encode = encoder(paths)
        for batch in batches:
            out: list[list] = [[], [], [], [], [], []]
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                ids = np.append(encode(text.as_py() or ""), np.uint32(end_id)).astype("<u4")
                for k, (start, n) in enumerate(cut(len(ids), seq_len)):
                    raw = ids[start : start + n].tobytes()
                    for column, value in zip(out, (doc_id, k, start, n, zlib.crc32(raw), raw if with_ids else None)):
                        column.append(value)
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
            names = ["doc_id", "piece", "start", "length", "ids_crc32", "ids"]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, kinds)][: 5 + with_ids], names[: 5 + with_ids])

    return docs.select(F.col("doc_id").cast("long"), F.col("text")).mapInArrow(run, PIECES + ", ids binary" * with_ids)


def sweeps(counts: dict[int, int], seq_len: int) -> list[tuple[int, int, int, int, int, int]]:
    """Seats of all documents by class: (length, first rank, documents, documents a sequence, first sequence, first offset).

    Document number k of a seat row goes to sequence first + k div (documents a sequence).
    """
    gaps: dict[int, list[tuple[int, int]]] = {}  # open places: size -> runs of (first sequence, sequences)
    seats, opened = [], 0
    for length in sorted(counts, reverse=True):
        rank, left = 0, counts[length]
        while left:
            fitting = [g for g in gaps if g >= length and gaps[g]]
            gap = min(fitting, default=seq_len)
            each = gap // length
            if fitting:
                first, n = gaps[gap].pop()
            else:
                first, n = opened, -(-left // each)
                opened += n
            used = min(n, -(-left // each))
            placed = min(left, used * each)
            seats.append((length, rank, placed, each, first, seq_len - gap))
            if used < n:
                gaps[gap].append((first + used, n - used))
            odd = placed % each  # the last sequence may get fewer
            if (rest := gap - each * length) and used - bool(odd):
                gaps.setdefault(rest, []).append((first, used - bool(odd)))
            if odd:
                gaps.setdefault(gap - odd * length, []).append((first + used - 1, 1))
            rank, left = rank + placed, left - placed
    return seats


def ranked(items: DataFrame) -> DataFrame:
    """``items`` with ``rank``, from 0 in each length: the rank within a range partition and what stands before it."""
    numbered = items.withColumn("uid_", F.monotonically_increasing_id())
    ranged = numbered.repartitionByRange(F.col("length").desc(), "uid_").withColumn("part_", F.spark_partition_id())
    inner = F.row_number().over(Window.partitionBy("part_", "length").orderBy("uid_")) - 1
    placed = settle(ranged.withColumn("inner_", inner), "ranged_pieces")
    sums = placed.groupBy("part_", "length").agg(F.count("*").alias("n_"))  # at most one row a partition and one a length
    before = F.coalesce(F.sum("n_").over(Window.partitionBy("length").orderBy("part_").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    return placed.join(F.broadcast(sums.select("part_", "length", before.alias("before_"))), ["part_", "length"]).withColumn("rank", F.col("before_") + F.col("inner_"))


def pack(docs: DataFrame, seq_len: int = 1024, end_id: int = 2, paths: tuple[str, str] | None = None, with_ids: bool = False) -> DataFrame:
    """Pieces with their sequence_id and offset, packed best-fit; gapless from 0 in each sequence."""
    spark = docs.sparkSession
    small_batches(spark)
    cutted = settle(pieces(docs, seq_len, end_id, paths, with_ids), "pieces")
    counts = {r["length"]: r["n"] for r in cutted.groupBy("length").agg(F.count("*").alias("n")).collect()}  # seq_len rows at most
    seats = spark.createDataFrame(sweeps(counts, seq_len), "length long, first_rank long, n long, each long, first_seq long, first_offset long")
    items = ranked(cutted)
    s = F.broadcast(seats.withColumnRenamed("length", "length_s"))
    within = (items["length"] == s["length_s"]) & (items["rank"] >= s["first_rank"]) & (items["rank"] < s["first_rank"] + s["n"])
    k = F.col("rank") - F.col("first_rank")
    return items.join(s, within).select(
        *cutted.columns,
        (F.col("first_seq") + F.floor(k / F.col("each"))).cast("long").alias("sequence_id"),
        (F.col("first_offset") + (k % F.col("each")) * F.col("length")).cast("long").alias("offset"),
    )
