"""Mapping of single and paired reads.

Reads of any length are mapped.  Those that the chosen signatures cannot serve (too short for so many grams, or with symbols outside the
alphabet) are seeded by k + 1 equal parts, of which one must be intact; only reads of at most k symbols, which lie within k edits
of every place, are left to ``unserved``.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.encode import BITS
from ..store import settle
from . import baselines, candidates, chunks, scan, segments, select, verify
from .index import GramIndex, portions


@dataclass(frozen=True)
class Config:
    """How reads are mapped; the defaults are the recommended method's."""

    k: int = 5
    extra: int = 2
    mu_milli: int = 100
    shape: str = "variable"
    distance: str = "edit"
    estimate: str = "scaled"
    scan: bool = True
    strategy: str = "count"
    keep: str = "one"
    starts: str = "best"
    full: bool = True
    tiling: str = "anchor"
    max_hits: int | None = None

    @property
    def choice(self) -> select.Choice:
        return select.Choice(self.k, self.extra, self.mu_milli, self.distance, self.shape, self.estimate, self.scan, self.tiling)


#: The earlier methods that the recommended one is held against.
PREDECESSOR_1 = Config(extra=1, shape="fixed", keep="union")
PREDECESSOR_2 = Config(extra=2, shape="fixed", keep="both", full=False)
PLAIN_GRAMS = Config(extra=1, shape="even", keep="union")
LEAST_FREQUENT = Config(scan=False)


def candidates_of(signatures: DataFrame, index: GramIndex, cfg: Config) -> DataFrame:
    """(read_id, ref_id, cpos) from chosen signatures."""
    hits = segments.locate(signatures, index, cfg.strategy)
    if cfg.max_hits:
        hits = baselines.capped_hits(hits, cfg.max_hits)
    if cfg.keep == "union" or cfg.extra < 2:
        return candidates.union(hits)
    if cfg.distance == "hamming":
        return candidates.coincide(hits).drop("n_sig")
    return candidates.keep_one(hits, cfg.k) if cfg.keep == "one" else candidates.keep_both(hits, cfg.k)


def kept_by(cfg: Config) -> str:
    """Which hits ``candidates_of`` keeps, as a word."""
    if cfg.keep == "union" or cfg.extra < 2:
        return "union"
    return "coincide" if cfg.distance == "hamming" else cfg.keep


def candidate_positions(reads: DataFrame, index: GramIndex, cfg: Config) -> DataFrame:
    return candidates_of(settle(select.signatures(reads, index, cfg.choice), "signatures"), index, cfg)


def unserved(reads: DataFrame, cfg: Config) -> DataFrame:
    """Reads that are not mapped: of at most k symbols, or null."""
    return reads.filter(F.coalesce(F.char_length("seq"), F.lit(0)) <= cfg.k)


def seeded(reads: DataFrame, ref: DataFrame, index: GramIndex, cfg: Config) -> DataFrame:
    """Candidates of the reads that signatures do not serve; the gram length follows the read's, so there are at most as many as a code has symbols."""
    rest = reads.filter(~select.servable(reads, index, cfg.choice) & (F.char_length("seq") > cfg.k))
    longest = 62 // BITS[index.alphabet]
    part = F.least(F.floor(F.char_length("seq") / (cfg.k + 1)), F.lit(longest)).cast("int")
    out = None
    for row in rest.groupBy(part.alias("part")).agg(F.count("*")).orderBy("part").collect():
        own = rest.filter(part == row["part"]).select("read_id", "seq")
        one = baselines.seeded_by_parts(baselines.equal_segments(own, cfg.k), ref, row["part"], index.alphabet)
        out = one if out is None else out.unionByName(one)
    return out


def map_reads(reads: DataFrame, ref: DataFrame, index: GramIndex, cfg: Config) -> DataFrame:
    """(read_id, ref_id, pos, end_pos, dist) of reads (read_id, seq) on contigs (ref_id, seq).

    The strategy "scan" finds and aligns the same candidates in one pass over the contigs; of the index it needs the frequencies only.
    """
    rest = seeded(reads, ref, index, cfg)
    if cfg.strategy == "scan" and cfg.distance == "edit" and not cfg.max_hits:
        found = scan.mappings(select.signatures(reads, index, cfg.choice), reads, ref, cfg.k, kept_by(cfg), cfg.starts, cfg.full)
        return found if rest is None else found.unionByName(verify_candidates(rest, reads, ref, index, cfg))
    cands = candidate_positions(reads, index, cfg)
    if rest is not None:
        cands = cands.unionByName(rest)
    return verify_candidates(cands, reads, ref, index, cfg)


def starts_by_scan(reads: DataFrame, ref: DataFrame, q: int, cfg: Config) -> DataFrame:
    """(read_id, ref_id, pos, dist): ``map_reads`` at all starts, for reads and contigs (both written) whose grams of ``q`` symbols are too many to be joined or stored.

    Signatures are chosen by portions of the reads from the frequencies of their own grams, and looked up in the contigs in one pass.
    """
    sigs = None
    for own, ix in portions(ref, q, reads):
        one = settle(select.signatures(own, ix, cfg.choice).select("read_id", "sig_no", "b", "e"), "signatures")
        ix.sent.destroy()
        sigs = one if sigs is None else sigs.unionByName(one)
    found, rest = scan.starts(sigs, reads, ref, cfg.k, kept_by(cfg)), seeded(reads, ref, ix, cfg)
    return found if rest is None else found.unionByName(verify_candidates(rest, reads, ref, ix, replace(cfg, starts="all")).select("read_id", "ref_id", "pos", "dist"))


def verify_candidates(cands: DataFrame, reads: DataFrame, ref: DataFrame, index: GramIndex, cfg: Config) -> DataFrame:
    """Mappings from candidates (read_id, ref_id, cpos)."""
    held = index.chunks if index.chunks is not None else chunks.cut(ref)
    if cfg.distance == "hamming":
        wins = verify.windows(cands.filter("cpos >= 0"), reads, held, 0)
        dist = verify.hamming(F.col("read"), F.col("window"))
        found = wins.select("read_id", "ref_id", F.col("cpos").alias("pos"), (F.col("cpos") + F.char_length("read")).alias("end_pos"), dist.cast("int").alias("dist"))
        return found.filter(F.col("dist") <= cfg.k)
    wins = verify.windows(cands, reads, held, cfg.k)
    return verify.distinct_best(verify.align(wins, cfg.k, cfg.starts, cfg.full))


def report(mappings: DataFrame, mode: str = "all") -> DataFrame:
    """All mappings, all of each read's least distance, or any one of those (the least contig and position)."""
    if mode == "all":
        return mappings
    rank = F.rank().over(Window.partitionBy("read_id").orderBy("dist"))
    if mode == "all_best":
        return mappings.withColumn("r_", rank).filter("r_ = 1").drop("r_")
    if mode == "any_best":
        first = F.row_number().over(Window.partitionBy("read_id").orderBy("dist", "ref_id", "pos"))
        return mappings.withColumn("r_", first).filter("r_ = 1").drop("r_")
    raise ValueError(mode)


def pair(one: DataFrame, two: DataFrame, low: int = 110, high: int = 290) -> DataFrame:
    """Pairs of mates' mappings (each with frag_id) on one contig whose starts differ by ``low`` to ``high``.

    An equi-join on position buckets of the range's width and the one after, so repeats do not meet all of a contig.
    """
    width = max(1, high)
    a = one.select("frag_id", "ref_id", F.col("pos").alias("pos1"), F.col("dist").alias("dist1"), F.explode(F.array(F.floor(F.col("pos") / width), F.floor(F.col("pos") / width) + 1)).alias("slot"))
    b = two.select("frag_id", "ref_id", F.col("pos").alias("pos2"), F.col("dist").alias("dist2"), F.floor(F.col("pos") / width).alias("slot"))
    gap = F.col("pos2") - F.col("pos1")  # by start positions
    return a.join(b, ["frag_id", "ref_id", "slot"]).filter((gap >= low) & (gap <= high)).select("frag_id", "ref_id", "pos1", "pos2", "dist1", "dist2")


def pairs_by_scan(frags: DataFrame, ref: DataFrame, index: GramIndex, cfg: Config, integrated: bool, low: int = 110, high: int = 290) -> DataFrame:
    """(frag_id, ref_id, n_pairs, dist): how many pairs of starts a fragment (frag_id, mate, seq) has on a contig, and the least sum of their distances.

    The pairs are those of ``pair`` and ``pair_integrated``, found in one pass over the contigs; fragments with a mate that signatures do not serve go by ``pair``.
    """
    keyed = settle(frags.select("frag_id", "mate", "seq", (F.col("frag_id") * 2 + F.col("mate") - 1).alias("read_id")), "mates")
    rest = settle(keyed.filter(~F.coalesce(select.servable(keyed, index, cfg.choice), F.lit(False))).select("frag_id").distinct(), "unserved_mates")
    some = not rest.isEmpty()
    served = keyed.join(rest, "frag_id", "left_anti") if some else keyed
    reads = served.select("read_id", "seq")
    sigs = settle(select.signatures(reads, index, cfg.choice), "signatures")
    chosen = sigs
    if integrated:
        costs = select.read_costs(sigs).select("read_id", "cost")
        cheaper = costs.groupBy(F.shiftright("read_id", 1)).agg(F.min(F.struct("cost", "read_id")).alias("m")).select("m.read_id")
        chosen = sigs.join(cheaper, "read_id", "left_semi")
    found = scan.pairs(chosen, reads, ref, cfg.k, kept_by(cfg), low, high, integrated)
    if not some:
        return found
    other = keyed.join(rest, "frag_id", "left_semi")
    each = [map_reads(other.filter(F.col("mate") == m).select(F.col("frag_id").alias("read_id"), "seq"), ref, index, cfg).withColumnRenamed("read_id", "frag_id") for m in (1, 2)]
    more = pair(*each, low, high).groupBy("frag_id", "ref_id").agg(F.countDistinct("pos1", "pos2").alias("n_pairs"), F.min(F.col("dist1") + F.col("dist2")).alias("dist"))
    return found.unionByName(more)


def pair_integrated(frags: DataFrame, ref: DataFrame, index: GramIndex, cfg: Config, low: int = 110, high: int = 290) -> DataFrame:
    """Map the mate of each fragment whose signatures cost less, then verify the other only where the range allows it: its
    signatures are not located.  (frag_id, mate, seq) to pairs."""
    keyed = settle(frags.select("frag_id", "mate", "seq", (F.col("frag_id") * 2 + F.col("mate") - 1).alias("read_id")), "mates")
    costs = select.read_costs(select.signatures(keyed.select("read_id", "seq"), index, cfg.choice)).select("read_id", "cost")
    costed = keyed.join(costs, "read_id", "left").groupBy("frag_id").agg(F.min(F.struct(F.coalesce("cost", F.lit(select.NEVER.item())).alias("cost"), "mate")).alias("m"))
    anchored = settle(keyed.join(costed.select("frag_id", F.col("m.mate").alias("anchor")), "frag_id"), "anchored_mates")
    one = settle(map_reads(anchored.filter("mate = anchor").select("read_id", "seq"), ref, index, cfg), "anchor_mappings")
    named = one.join(anchored.select("read_id", "frag_id", "mate"), "read_id")
    steps = F.sequence(F.lit(low), F.lit(high), F.lit(max(1, cfg.k)))  # windows of 2k + 1 starts around each step cover the range
    sign = F.when(F.col("mate") == 1, 1).otherwise(-1)
    places = named.select((F.col("frag_id") * 2 + 2 - F.col("mate")).alias("read_id"), "ref_id", F.explode(F.transform(steps, lambda s: F.col("pos") + sign * s)).alias("cpos")).distinct()
    two = verify_candidates(places, anchored.filter("mate <> anchor").select("read_id", "seq"), ref, index, cfg)
    every = one.unionByName(two).withColumn("frag_id", F.floor(F.col("read_id") / 2))
    return pair(*(every.filter(F.col("read_id") % 2 == m).drop("read_id") for m in (0, 1)), low, high)


def scan_reads(reads: DataFrame, ref: DataFrame, index: GramIndex, cfg: Config) -> DataFrame:
    """Hits without stored postings: the reads' grams go to the reference, which is read once and emits only the needed postings.

    ``index`` serves the frequencies only.
    """
    from .index import build

    sigs = settle(select.signatures(reads, index, cfg.choice), "signatures")
    needed = settle(segments.exploded_tiles(sigs).select("gram").distinct(), "needed_grams")
    fresh = build(ref, index.q, index.alphabet)
    fresh.postings = fresh.postings.join(segments.either_way(needed), "gram", "left_semi")
    return segments.locate(sigs, fresh, cfg.strategy)
