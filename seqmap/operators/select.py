"""Choice of the signatures of a read.

``optimal`` minimises the summed cost of disjoint variable-length segments by dynamic programming; fixed grams
of least frequency and evenly spaced grams are the baselines.  The program runs inside an Arrow batch, for all reads
of a length at once; with the frequencies as a dense array it needs no shuffle.

Ties are broken towards the least (start, end) of the leftmost signature, then of the next.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.cost import cheapest_tiles, tiles, work
from ..functions.encode import gram_codes, packed_rows
from ..session import ship
from . import index as grams
from .index import GramIndex

SIGNATURES = "read_id long, sig_no int, b int, e int, cost long, tiles array<struct<off:int,gram:long,freq:long>>"
NEVER = np.int64(1) << 60


@dataclass(frozen=True)
class Choice:
    """How signatures are chosen.

    ``shape``: variable, fixed (single grams), even (spaced, not chosen).  ``estimate`` of a segment's places: scaled or min (from its
    grams' least frequency), exact (counted) or sampled (counted among one place in ``rate``).  ``scan``: whether lists' lengths
    count.  ``tiling``: anchor or cheapest.  ``extra``: signatures beyond k.
    """

    k: int
    extra: int = 2
    mu_milli: int = 100
    distance: str = "edit"
    shape: str = "variable"
    estimate: str = "scaled"
    scan: bool = True
    tiling: str = "anchor"
    rate: int = 8

    @property
    def counted(self) -> int:
        """The share of places counted for the estimates, as one in so many; 0 if none are."""
        return {"exact": 1, "sampled": self.rate}.get(self.estimate, 0)

    @property
    def count(self) -> int:
        return self.k + self.extra


def segment_costs(freqs: np.ndarray, q: int, choice: Choice, length: int, counts: np.ndarray | None = None) -> np.ndarray:
    """Cost by read, start and length - q of every segment.  ``counts``: true positions of the segments in place of estimates."""
    grams = freqs.shape[1]
    widest = length - (choice.count - 1) * q if choice.shape == "variable" else q
    out = np.full((len(freqs), grams, widest - q + 1), NEVER, np.int64)
    ahead = np.zeros((len(freqs), length + q + 1), np.int64)  # sums of every q-th frequency from here on
    for i in range(grams - 1, -1, -1):
        ahead[:, i] = freqs[:, i] + ahead[:, i + q]
    if choice.tiling == "cheapest":
        cover = np.full((len(freqs), grams, widest - q + 1), NEVER, np.int64)  # least sum of a tiling from a start to a last gram
        cover[:, :, 0] = freqs
        for n in range(1, widest - q + 1):
            starts = grams - n
            cover[:, :starts, n] = freqs[:, n : n + starts] + cover[:, :starts, max(0, n - q) : n].min(axis=2)
    least = freqs.copy()
    w = work(length, choice.k, choice.distance)
    for n in range(q, widest + 1):
        starts = length - n + 1
        if n > q:
            least = np.minimum(least[:, :starts], freqs[:, n - q : n - q + starts])
        s, m = np.arange(starts), n // q
        scan = ahead[:, s] - ahead[:, s + m * q]
        if n % q:
            scan = scan + freqs[:, s + n - q]
        if choice.tiling == "cheapest":
            scan = cover[:, :starts, n - q]
        if counts is not None:
            milli = counts[:, :starts, n - q] * 1000
        else:
            milli = least * 1000 if n == q or choice.estimate == "min" else least * 1000 // (n - q)
        verify = choice.mu_milli * w * milli // 1000
        if choice.shape == "fixed":
            verify = np.zeros_like(verify)
        out[:, :starts, n - q] = (1000 * scan if choice.scan else 0) + verify
    return out


@dataclass
class Trace:
    """Least costs, chosen ends and chosen starts by level from the right end (level 0 first in ``value``)."""

    value: np.ndarray
    end: np.ndarray
    start: np.ndarray


def fill(costs: np.ndarray, q: int, n: int, length: int) -> Trace:
    """Solve from the right end: level j covers the last j signatures."""
    reads, _, widths = costs.shape
    value = np.full((n + 1, reads, length + 1), NEVER, np.int64)
    value[0] = 0
    end, start = np.zeros((n + 1, reads, length + 1), np.int64), np.zeros((n + 1, reads, length + 1), np.int64)
    for j in range(1, n + 1):
        first, last = (n - j) * q, length - j * q
        s = np.arange(first, last + 1)
        stop = s[:, None] + q + np.arange(widths)  # one past the end
        legal = stop <= length - (j - 1) * q
        total = costs[:, first : last + 1] + value[j - 1][:, np.minimum(stop, length)]
        total[:, ~legal] = NEVER
        at = total.argmin(axis=2)  # the first, hence shortest, of equal ends
        own = np.take_along_axis(total, at[:, :, None], 2)[:, :, 0]
        back = own[:, ::-1]
        best = np.minimum.accumulate(back, axis=1)  # of all starts from here on
        held = np.maximum.accumulate(np.where(back == best, np.arange(back.shape[1]), 0), axis=1)  # the least start of equal ones
        where = (own.shape[1] - 1 - held)[:, ::-1]
        here = slice(first, last + 1)
        value[j][:, here], start[j][:, here] = best[:, ::-1], first + where
        end[j][:, here] = first + where + q - 1 + np.take_along_axis(at, where, 1)
    return Trace(value, end, start)


def read_out(trace: Trace, n: int) -> np.ndarray:
    """(reads, n, 2): starts and ends of the chosen segments from left to right."""
    reads = trace.value.shape[1]
    out, at = np.zeros((reads, n, 2), np.int64), np.zeros(reads, np.int64)
    rows = np.arange(reads)
    for i, j in enumerate(range(n, 0, -1)):
        out[:, i, 0], out[:, i, 1] = trace.start[j][rows, at], trace.end[j][rows, at]
        at = out[:, i, 1] + 1
    return out


def choose(freqs: np.ndarray, q: int, choice: Choice, length: int, counts: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Chosen segments (reads, n, 2) and their costs (reads, n) of reads of one length."""
    n = choice.count
    costs = segment_costs(freqs, q, choice, length, counts)
    if choice.shape == "even":
        starts = np.array([i * (length - q) // max(1, n - 1) for i in range(n)])
        chosen = np.broadcast_to(np.stack([starts, starts + q - 1], 1), (len(freqs), n, 2))
    else:
        chosen = read_out(fill(costs, q, n, length), n)
    b, e = chosen[:, :, 0], chosen[:, :, 1]
    return chosen, costs[np.arange(len(freqs))[:, None], b, e - b + 1 - q]


def trace_one(freqs: list[int], q: int, choice: Choice, length: int, counts: np.ndarray | None = None) -> Trace:
    """All matrices for one read, for study and tests."""
    return fill(segment_costs(np.array([freqs]), q, choice, length, counts), q, choice.count, length)


def servable(reads: DataFrame, index: GramIndex, choice: Choice):
    """Whether a read has room for all signatures, and no symbol outside the alphabet."""
    letters = "ACGT" if index.alphabet == "dna4" else "a-z"
    return (F.char_length("seq") >= choice.count * index.q) & F.col("seq").rlike(f"^[{letters}]*$")


def segment_counts(runs: list[dict], grams: int, widths: int) -> np.ndarray:
    """Places by start and length - q of every segment, from the runs of grams that stand together."""
    out = np.zeros((grams, widths), np.int64)
    for r in runs:
        for b in range(r["first"], r["last"] + 1):
            out[b, : r["last"] - b + 1] += r["n"]
    return out


#: Bytes of the costs of the segments of the reads that are solved at once.
COSTS = 32 << 20


def signatures(reads: DataFrame, index: GramIndex, choice: Choice) -> DataFrame:
    """(read_id, sig_no, b, e, cost, tiles) of all reads (read_id, seq) that are ``servable``; others give no row (the mapper serves them without)."""
    from .segments import runs

    spark = reads.sparkSession
    ship(spark)
    joined = index.codes > grams.DENSE and index.known is None
    told = None if joined else index.sent
    q, alphabet, n = index.q, index.alphabet, choice.count
    given = reads.select(F.col("read_id").cast("long"), "seq")
    columns = ["read_id", "seq"]
    if joined:
        given, columns = given.join(frequency_vectors(given, index), "read_id"), [*columns, "freqs"]
    if choice.counted:
        given, columns = given.join(runs(given.select("read_id", "seq"), index, choice.counted), "read_id", "left"), [*columns, "runs"]

    def run(batches):
        known = None if joined else told.value
        for batch in batches:
            raw, offsets = packed_rows(batch.column(1))
            ids, sizes = batch.column(0).to_numpy(zero_copy_only=False), np.diff(offsets)
            code, row, _ = gram_codes(raw, offsets, q, alphabet)
            whole = np.bincount(row, minlength=len(sizes)) == np.maximum(sizes - q + 1, 0)  # no symbol outside the alphabet
            firsts = np.searchsorted(row, np.arange(len(sizes)))
            vectors = batch.column(columns.index("freqs")) if joined else None
            held = batch.column(columns.index("runs")) if choice.counted else None
            for length in np.unique(sizes[(sizes >= n * q) & whole]):
                mine = np.flatnonzero((sizes == length) & whole)
                width = length - choice.count * q + 1 if choice.shape == "variable" else 1
                chunk = max(1, min(512, COSTS // int(8 * width * (length - q + 1))))
                for part in np.array_split(mine, -(-len(mine) // chunk)):
                    codes = code[firsts[part][:, None] + np.arange(length - q + 1)]
                    freqs = np.array([vectors[int(r)].as_py() for r in part], np.int64) if joined else grams.looked_up(known, codes)
                    counts = None
                    if held is not None:
                        counts = choice.counted * np.array([segment_counts(held[int(r)].as_py() or [], length - q + 1, length - q + 1) for r in part])
                    chosen, costs = choose(freqs, q, choice, int(length), counts)
                    yield rows(ids[part], chosen, costs, codes, freqs)

    def rows(ids, chosen, costs, codes, freqs):
        offs: list[int] = []
        ends, owner = [0], []
        for r in range(len(ids)):
            for b, e in chosen[r].tolist():
                own = cheapest_tiles(freqs[r], b, e, q) if choice.tiling == "cheapest" else tiles(b, e, q)
                offs += own
                owner += [r] * len(own)
                ends.append(len(offs))
        at = np.array(offs, np.int64)
        of = pa.StructArray.from_arrays([pa.array(at.astype(np.int32)), pa.array(codes[owner, at]), pa.array(freqs[owner, at])], ["off", "gram", "freq"])
        every = [np.repeat(ids, n), np.tile(np.arange(n, dtype=np.int32), len(ids)), chosen[:, :, 0].ravel().astype(np.int32), chosen[:, :, 1].ravel().astype(np.int32), costs.ravel()]
        return pa.RecordBatch.from_arrays([*map(pa.array, every), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), of)], ["read_id", "sig_no", "b", "e", "cost", "tiles"])

    return given.select(*columns).mapInArrow(run, SIGNATURES)


def read_costs(sigs: DataFrame) -> DataFrame:
    """Summed cost and tiles' frequencies of each read's signatures, taken as independent."""
    scan = F.aggregate("tiles", F.lit(0).cast("long"), lambda acc, t: acc + t["freq"])
    return sigs.groupBy("read_id").agg(F.sum("cost").alias("cost"), F.sum(scan).alias("scan"), F.count("*").alias("n_sig"))


def frequency_vectors(reads: DataFrame, index: GramIndex) -> DataFrame:
    """(read_id, freqs array) by a join, for codes too many for a dense array."""
    from ..functions.encode import explode_grams

    every = explode_grams(reads, "read_id", "seq", index.q, index.alphabet)
    joined = every.join(index.freqs, "gram", "left").select("read_id", F.struct("pos", F.coalesce("freq", F.lit(0).cast("long")).alias("freq")).alias("f"))
    return joined.groupBy("read_id").agg(F.array_sort(F.collect_list("f")).alias("fs")).select("read_id", F.transform("fs", lambda x: x["freq"]).alias("freqs"))
