"""Positions of variable-length segments from the lists of fixed-length grams."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..store import either_way, settle
from .index import GramIndex, salts


def concat(a: tuple[int, int], b: tuple[int, int]) -> tuple[int, int]:
    """(offset, length) of two overlapping or consecutive segments joined; a gap is an error."""
    (start, n), (other, m) = sorted((a, b))
    if other > start + n:
        raise ValueError("segments with a gap between them do not join")
    return start, max(start + n, other + m) - start


def meet(tiles: DataFrame, index: GramIndex) -> DataFrame:
    """Tiles (with gram) joined with the index's postings.

    Only the tiles move: they are broadcast if few, else shuffled to the buckets of the stored postings; tiles of a
    gram that is dealt to several salts go to each of them.
    """
    if not index.salt_rows:
        return tiles.join(index.postings.drop("salt"), "gram")
    heavy = index.freqs.filter(F.col("freq") > index.salt_rows).select("gram", salts(F.col("freq"), index.salt_rows).alias("salts_"))
    dealt = tiles.join(F.broadcast(heavy), "gram", "left").withColumn("salt", F.explode(F.sequence(F.lit(0), F.coalesce("salts_", F.lit(1)) - 1))).drop("salts_")
    return either_way(dealt).join(index.postings, ["gram", "salt"]).drop("salt")


def locate_gram(index: GramIndex, tiles: DataFrame) -> DataFrame:
    """Positions normalised to the read's start: (read_id, sig_no, off, ref_id, npos) of tiles (read_id, sig_no, off, gram)."""
    return meet(tiles, index).select("read_id", "sig_no", "off", "ref_id", (F.col("pos") - F.col("off")).alias("npos"))


def positional_intersect(left: DataFrame, right: DataFrame, delta: int) -> DataFrame:
    """Rows (ref_id, pos) of ``left`` for which ``right`` has (ref_id, pos + delta)."""
    shifted = right.select("ref_id", (F.col("pos") - delta).alias("pos"))
    return left.join(shifted, ["ref_id", "pos"], "left_semi")


def exploded_tiles(signatures: DataFrame) -> DataFrame:
    """(read_id, sig_no, n_tiles, off, gram, freq) of signatures' tiles."""
    return signatures.select("read_id", "sig_no", F.size("tiles").alias("n_tiles"), F.explode("tiles").alias("t")).select(
        "read_id", "sig_no", "n_tiles", F.col("t.off").alias("off"), F.col("t.gram").alias("gram"), F.col("t.freq").alias("freq")
    )


def locate(signatures: DataFrame, index: GramIndex, strategy: str = "count") -> DataFrame:
    """Hits (read_id, sig_no, ref_id, npos) of every signature: the positions that all of its tiles imply.

    ``count``: one shuffle whatever the number of tiles, behind a partial count; a position that as many tiles imply as there are is in
    all lists.  ``join``: semi-joins from the rarest tile on.  ``array``: intersections of the lists of a contig.
    """
    tiles = exploded_tiles(signatures)
    key = ["read_id", "sig_no", "ref_id", "npos"]
    npos = (F.col("pos") - F.col("off")).alias("npos")
    if strategy == "count":
        found = meet(tiles, index).select("read_id", "sig_no", "n_tiles", "ref_id", npos)
        return found.groupBy(*key).agg(F.count("*").alias("n"), F.first("n_tiles").alias("n_tiles")).filter("n = n_tiles").select(*key)
    if strategy == "join":
        order = Window.partitionBy("read_id", "sig_no").orderBy("freq", "off")
        ranked = settle(tiles.withColumn("nth", F.row_number().over(order)), "ranked_tiles")
        most = ranked.agg(F.max("nth")).first()[0] or 0
        hits = meet(ranked.filter("nth = 1"), index).select(*key[:3], npos, "n_tiles")
        for n in range(2, most + 1):
            own = locate_gram(index, ranked.filter(F.col("nth") == n)).select(*key)
            hits = hits.join(own.withColumn("in_", F.lit(True)), key, "left").filter((F.col("n_tiles") < n) | F.col("in_")).drop("in_")
        return hits.select(*key)
    if strategy == "array":
        lists = meet(tiles, index).groupBy("read_id", "sig_no", "n_tiles", "ref_id", "off").agg(F.collect_set(F.col("pos") - F.col("off")).alias("ps"))
        both = lists.groupBy("read_id", "sig_no", "n_tiles", "ref_id").agg(F.collect_list("ps").alias("all")).filter("size(all) = n_tiles")
        met = F.aggregate(F.slice("all", 2, F.size("all")), F.get("all", F.lit(0)), lambda acc, x: F.array_intersect(acc, x))
        return both.select("read_id", "sig_no", "ref_id", F.explode(met).alias("npos"))
    raise ValueError(strategy)


def runs(reads: DataFrame, index: GramIndex, rate: int = 1) -> DataFrame:
    """(read_id, runs) with runs an array of (first, last, n): n places of the reference that hold the read's grams ``first`` to ``last`` and not the next.

    From these the true number of places of every segment follows.  ``rate``: only places of a hash sample of one in ``rate`` count.
    """
    from ..functions.encode import explode_grams

    grams = explode_grams(reads, "read_id", "seq", index.q, index.alphabet).withColumnRenamed("pos", "off")
    hits = meet(settle(grams, "read_grams"), index).select("read_id", "ref_id", (F.col("pos") - F.col("off")).alias("npos"), "off")
    if rate > 1:
        hits = hits.filter(F.pmod(F.col("ref_id") * 7919 + F.col("npos"), F.lit(rate)) == 0)
    place = Window.partitionBy("read_id", "ref_id", "npos").orderBy("off")
    islands = hits.withColumn("run", F.col("off") - F.row_number().over(place)).groupBy("read_id", "ref_id", "npos", "run").agg(F.min("off").alias("first"), F.max("off").alias("last"))
    counted = islands.groupBy("read_id", "first", "last").agg(F.count("*").alias("n"))  # bounded by the read's length squared
    return counted.groupBy("read_id").agg(F.collect_list(F.struct("first", "last", "n")).alias("runs"))
