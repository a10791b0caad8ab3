"""Mix sources to target weights: capped water-filling and seeded whole and fractional repetitions.

Native DataFrame operations only.  Sources may be many: their table is never collected; the
driver sees three sums a round.  A hot source costs nothing extra: sizes are summed before
the shuffle, and the order of repetitions is resolved in hash buckets of a source.

Edge cases: a null text has size 0; a null source is a source of its own, last in the order;
documents of size 0 take nothing; an empty table gives an empty result; repeated rows count
as often as they stand there; other columns of the input pass through ``take`` untouched.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .base import WORD, settle

def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def cyclic_weights(sources: DataFrame, cycle: Sequence[float]) -> DataFrame:
    """Give sources, ordered by code point with null last, the weights of ``cycle`` in turn.

    The place in the order is the offset of the source's range partition plus its place there, so
    no task sorts all sources.
    """
    ranged = settle(
        sources.repartitionByRange(F.col("source").asc_nulls_last())
        .withColumn("part_", F.spark_partition_id())
        .withColumn("place_", F.row_number().over(Window.partitionBy("part_").orderBy(F.col("source").asc_nulls_last()))),
        "ranged_sources",
    )
    counts = ranged.groupBy("part_").agg(F.count("*").alias("rows_"))  # one row a range partition
    before = F.coalesce(F.sum("rows_").over(Window.orderBy("part_").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = counts.select("part_", before.alias("before_"))
    rank = (F.col("before_") + F.col("place_") - 1).cast("long")
    return ranged.join(F.broadcast(offsets), "part_").select(
        "source", "source_size", F.element_at(F.array(*[F.lit(float(w)) for w in cycle]), (rank % len(cycle) + 1).cast("int")).alias("weight")
    )


def water_fill(sources: DataFrame, max_epochs: float, budget: float | None = None) -> DataFrame:
    """Targets of sources (source, source_size, weight) that share ``budget`` (default: all words) by weight.

    A source whose share exceeds ``max_epochs`` times its size is clamped there and its excess goes to the
    others by weight; rounds follow until none is above.  If all are clamped the mix ends below its budget.
    Sources of no weight get nothing.
    """
    cap = F.col("source_size") * float(max_epochs)
    if budget is None:
        budget = float(sources.agg(F.sum("source_size")).first()[0] or 0)
    sources = sources.withColumn("ratio_", F.when(F.col("weight") > 0, cap / F.col("weight")))
    level, clamped = 0.0, -1
    while True:
        over = F.col("ratio_") < F.lit(level)
        n, held, free = sources.agg(
            F.count(F.when(over, 1)), F.sum(F.when(over, cap)), F.sum(F.when(~over, F.col("weight")))
        ).first()
        if n == clamped or not free:
            break
        clamped, level = n, max(level, (budget - (held or 0.0)) / free)
    target = F.when(F.col("ratio_") < F.lit(level), cap).otherwise(F.col("weight") * F.lit(level))
    return sources.select("source", "source_size", "weight", F.when(F.col("weight") > 0, F.least(target, cap)).otherwise(F.lit(0.0)).alias("target"))


def _plan(sized: DataFrame, narrow: DataFrame, cycle, max_epochs, budget, seed, bucket_bits) -> DataFrame:
    """``sized`` (id, source, size and whatever is carried) with source_size, target, copies and part; ``narrow``: the same rows' id, source, size.

    A bucket is the first bits of a document's hash, by which a source's documents are ordered; so their number changes no result, and
    without ``bucket_bits`` it follows the rows: 65,536 a bucket even if all are of one source.
    """
    if bucket_bits is None:
        bucket_bits = max(12, (narrow.count() >> 16).bit_length())
    sources = settle(narrow.groupBy("source").agg(F.sum("size").alias("source_size")), "source_sizes")
    targets = settle(water_fill(settle(cyclic_weights(sources, cycle), "weights"), max_epochs, budget), "targets")
    key = F.coalesce(F.concat(F.lit("s"), F.col("source")), F.lit("null"))
    h = F.conv(F.substring(F.md5(F.concat(F.coalesce(F.col("id").cast("string"), F.lit("null")), F.lit(f":{seed}"))), 1, 15), 16, 10).cast("long")

    def keyed(df: DataFrame) -> DataFrame:
        return df.withColumns({"key": key, "h": h}).withColumn("bucket", F.shiftright("h", 60 - bucket_bits))

    sums = keyed(narrow).groupBy("key", "bucket").agg(F.sum("size").alias("bucket_size"))
    upto = Window.partitionBy("key").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.select("key", "bucket", F.coalesce(F.sum("bucket_size").over(upto), F.lit(0)).alias("start"))
    # One row a source and bucket; the documents then meet their source's figures in the shuffle that orders them.
    starts = settle(starts.join(targets.select(key.alias("key"), "source_size", "target"), "key"), "bucket_starts")
    within = Window.partitionBy("key", "bucket").orderBy("h", "id", "size").rowsBetween(Window.unboundedPreceding, -1)
    # Merged, not broadcast: the documents are dealt by key and bucket anyway, and the table grows with the sources.
    placed = keyed(sized).withColumn("inner", F.coalesce(F.sum("size").over(within), F.lit(0))).join(starts.hint("merge"), ["key", "bucket"])
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    placed = placed.withColumn("copies", F.floor(rate).cast("long"))
    left = F.round(F.col("target"), 0).cast("long") - F.col("copies") * F.col("source_size")
    return placed.withColumn("part", F.greatest(F.lit(0), F.least(F.col("size"), left - F.col("start") - F.col("inner"))).cast("long"))


def mix(
    docs: DataFrame, cycle: Sequence[float] = (5, 2, 1), max_epochs: float = 3.0, budget: float | None = None,
    seed: int = 17, bucket_bits: int | None = None,
) -> DataFrame:
    """Words that the mix takes of each document: doc_id, source, size, source_size, target, taken, copies, part.

    Each document is taken ``copies`` = floor(target / size) whole times, with target and size of its source.
    The rest of the target goes to the source's documents in the order of a seeded hash, whole, but for the
    last, of which only the first ``part`` words are taken; so a source's words meet its target to one word.
    """
    narrow = settle(docs.select(F.col("doc_id").alias("id"), "source", word_count(F.col("text")).alias("size")), "sizes")
    return _plan(narrow, narrow, cycle, max_epochs, budget, seed, bucket_bits).select(
        F.col("id").alias("doc_id"), "source", "size", "source_size", "target", (F.col("copies") * F.col("size") + F.col("part")).alias("taken"), "copies", "part"
    )


def take(
    docs: DataFrame, cycle: Sequence[float] = (5, 2, 1), max_epochs: float = 3.0, budget: float | None = None,
    seed: int = 17, bucket_bits: int | None = None,
) -> DataFrame:
    """The mixed corpus: ``docs``' own columns, each row repeated as the mix takes it.

    The one document of a source that is taken in part keeps its first ``part`` words, joined by blanks.
    """
    sized = docs.select(F.struct("*").alias("row"), F.col("doc_id").alias("id"), "source", word_count(F.col("text")).alias("size"))
    planned = _plan(sized, sized.select("id", "source", "size"), cycle, max_epochs, budget, seed, bucket_bits)
    whole = F.when(F.col("size") > 0, F.col("copies") + (F.col("part") == F.col("size")).cast("long")).otherwise(F.lit(0))
    cut = F.when((F.col("part") > 0) & (F.col("part") < F.col("size")), F.array("part")).otherwise(F.array().cast("array<bigint>"))
    rows = planned.select("row", F.explode(F.concat(F.array_repeat(F.lit(-1).cast("long"), whole.cast("int")), cut)).alias("run"))
    words = F.regexp_extract_all(F.col("row.text"), F.lit(WORD), F.lit(0))
    text = F.when(F.col("run") < 0, F.col("row.text")).otherwise(F.array_join(F.slice(words, 1, F.greatest(F.col("run"), F.lit(1)).cast("int")), " "))
    return rows.select(*[(text if c == "text" else F.col("row").getField(c)).alias(c) for c in docs.columns])
