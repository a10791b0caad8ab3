"""Accuracy and cost measures.

A true occurrence admits several neighbouring starts, so mappings are first coalesced to loci: runs of starts of one read
on one contig with steps of at most ``gap``.  A gold locus is found if a reported start lies in it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def loci(mappings: DataFrame, gap: int = 1) -> DataFrame:
    """(read_id, ref_id, lo, hi, dist): runs of starts and their least distance."""
    w = Window.partitionBy("read_id", "ref_id").orderBy("pos")
    fresh = (F.col("pos") - F.lag("pos").over(w) > gap).cast("int")
    island = F.sum(F.coalesce(fresh, F.lit(1))).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return mappings.withColumn("i_", island).groupBy("read_id", "ref_id", "i_").agg(F.min("pos").alias("lo"), F.max("pos").alias("hi"), F.min("dist").alias("dist")).drop("i_")


def matched(gold: DataFrame, found: DataFrame) -> DataFrame:
    """Gold loci with ``hit``: whether a found start (read_id, ref_id, pos) lies in them."""
    f = found.select(F.col("read_id").alias("fr"), F.col("ref_id").alias("fc"), "pos").distinct()
    on = (gold["read_id"] == f["fr"]) & (gold["ref_id"] == f["fc"]) & (f["pos"] >= gold["lo"]) & (f["pos"] <= gold["hi"])
    return gold.join(f, on, "left").groupBy("read_id", "ref_id", "lo", "hi", "dist").agg(F.max(F.col("pos").isNotNull().cast("int")).alias("hit"))


def score(hits: DataFrame, category: str = "all", by_distance: bool = False) -> DataFrame:
    """Percentage over reads of gold loci (read_id, dist, hit) found, as (dist or null for the total, n_reads, percent).

    ``all``: share of a read's loci; ``all_best``: of those at its least distance; ``any_best``: whether one of those is found.
    """
    least = F.min("dist").over(Window.partitionBy("read_id"))
    rows = hits if category == "all" else hits.withColumn("least_", least).filter("dist = least_")
    point = F.max("hit").cast("double") if category == "any_best" else F.avg("hit")

    def mean(df: DataFrame, keys: list[str]) -> DataFrame:
        per = df.groupBy("read_id", *keys).agg(point.alias("p"))
        return per.groupBy(*keys).agg(F.count("*").alias("n_reads"), F.round(F.avg("p") * 100, 3).alias("percent"))

    total = mean(rows, []).select(F.lit(None).cast("int").alias("dist"), "n_reads", "percent")
    return total.unionByName(mean(rows, ["dist"]).select(F.col("dist").cast("int").alias("dist"), "n_reads", "percent")) if by_distance else total


def recall_at_origin(found: DataFrame, reads: DataFrame, tolerance: int) -> DataFrame:
    """Simulated reads (read_id, origin_ref, origin_pos) and how many are reported within ``tolerance`` of their origin."""
    f = found.select("read_id", F.col("ref_id").alias("origin_ref"), "pos").distinct()
    joined = reads.join(f, ["read_id", "origin_ref"], "left")
    hit = F.max(F.coalesce((F.abs(F.col("pos") - F.col("origin_pos")) <= tolerance).cast("int"), F.lit(0)))
    per = joined.groupBy("read_id").agg(hit.alias("hit"))
    return per.agg(F.count("*").alias("n_reads"), F.sum("hit").alias("n_found"), F.round(F.avg("hit") * 100, 3).alias("percent"))


def invalid(mappings: DataFrame, reads: DataFrame, ref: DataFrame, k: int) -> DataFrame:
    """Mappings that leave their contig or whose text is further than k from the read: none should be."""
    texts = mappings.join(reads.select("read_id", F.col("seq").alias("read")), "read_id").join(ref.select("ref_id", "seq"), "ref_id")
    part = F.substring(F.col("seq"), F.col("pos") + 1, F.col("end_pos") - F.col("pos"))
    bad = (F.col("pos") < 0) | (F.col("end_pos") > F.char_length("seq")) | (F.levenshtein("read", part) != F.col("dist")) | (F.col("dist") > k)
    return texts.filter(bad).select(*mappings.columns)


def verify_work(cands: DataFrame, length: int, k: int, distance: str = "edit") -> DataFrame:
    from ..functions.cost import work

    return cands.agg(F.count("*").alias("n_candidates"), (F.count("*") * work(length, k, distance)).alias("work"))


def scanned(sigs: DataFrame, *by: str) -> DataFrame:
    """Postings that the tiles' lists hold, by the columns told."""
    each = F.aggregate("tiles", F.lit(0).cast("long"), lambda acc, t: acc + t["freq"])
    return sigs.groupBy(*by).agg(F.sum(each).alias("scanned"), F.count("*").alias("n_signatures"))


def estimate_error(sigs: DataFrame, hits: DataFrame, mu_milli: int, work: int) -> DataFrame:
    """(read_id, sig_no, length, estimate_milli, actual): what the cost took for a signature's positions beside their number."""
    scan = F.aggregate("tiles", F.lit(0).cast("long"), lambda acc, t: acc + t["freq"])
    milli = F.floor((F.col("cost") - 1000 * scan) * 1000 / (mu_milli * work)).cast("long")
    actual = hits.groupBy("read_id", "sig_no").agg(F.count("*").alias("actual"))
    return sigs.select("read_id", "sig_no", (F.col("e") - F.col("b") + 1).alias("length"), milli.alias("estimate_milli")).join(actual, ["read_id", "sig_no"], "left").na.fill({"actual": 0})
