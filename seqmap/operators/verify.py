"""Verification: windows of the reference around candidates, and alignment of reads in them.

Edit distance is aligned in a band of 2k + 1 diagonals around the candidate's own, for all pairs of an Arrow batch
at once; pairs that have no cell within k left are dropped on the way.  A distance is computed for every start in the window; from
these come the best alignment of a window (least distance, then least start, then least end) or all its starts within k.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..store import either_way, settle
from .chunks import CORE, HALO

FAR = 1 << 20
#: Rows of the matrix between two looks for pairs that are beyond k everywhere.
CUTOFF = 8
#: The same where a row is a word, as distances must be spread out for it.
LOOKS = 32
MAPPINGS = "read_id long, ref_id long, pos int, end_pos int, dist int"


def windows(cands: DataFrame, reads: DataFrame, chunks: DataFrame, k: int, core: int = CORE, halo: int = HALO) -> DataFrame:
    """(read_id, ref_id, cpos, read, lo, window): the contig from max(0, cpos - k) on, up to cpos + |read| + k.

    Few candidates go to the chunks (of ``core`` symbols and ``halo`` more), many meet them in their buckets; the chunks stay where they
    are.  A window that leaves its chunk's halo is put together from all chunks that it touches.
    """
    sized = cands.join(reads.select("read_id", F.char_length("seq").alias("n_")), "read_id")
    lo = F.greatest(F.col("cpos") - k, F.lit(0)).cast("int")
    placed = sized.select("read_id", "ref_id", "cpos", lo.alias("lo"), (F.col("cpos") + F.col("n_") + k - lo).cast("int").alias("size")).filter("size > 0")
    first = F.floor(F.col("lo") / core).cast("int")
    last = F.greatest(first, F.ceil((F.col("lo") + F.col("size") - halo) / core).cast("int") - 1)
    placed = settle(placed.withColumn("first", first).withColumn("last", last), "placed_candidates")
    cut = lambda at, size: F.substring(F.col("seq"), F.col("lo") + at - F.col("start") + 1, size)
    one = either_way(placed.filter("first = last")).withColumnRenamed("first", "chunk_no").join(chunks, ["ref_id", "chunk_no"])
    # A window that cannot hold the read in its contig goes.
    roomy = F.col("lo") + F.col("size") - 2 * k <= F.col("len")
    found = one.filter(roomy).select("read_id", "ref_id", "cpos", "lo", cut(F.lit(0), F.col("size")).alias("window"))
    if not placed.filter("first < last").isEmpty():
        many = placed.filter("first < last").withColumn("chunk_no", F.explode(F.sequence("first", "last")))
        parts = many.join(chunks, ["ref_id", "chunk_no"]).filter(roomy)
        # Each chunk gives its own symbols, the last one its halo too.
        begin = F.greatest(F.lit(0), F.col("start") - F.col("lo"))
        end = F.when(F.col("chunk_no") == F.col("last"), F.col("size")).otherwise(F.col("start") + core - F.col("lo"))
        parts = parts.select("read_id", "ref_id", "cpos", "lo", "chunk_no", cut(begin, (end - begin).cast("int")).alias("part"))
        whole = parts.groupBy("read_id", "ref_id", "cpos", "lo").agg(F.array_sort(F.collect_list(F.struct("chunk_no", "part"))).alias("ps"))
        found = found.unionByName(whole.select("read_id", "ref_id", "cpos", "lo", F.array_join(F.transform("ps", lambda x: x["part"]), "").alias("window")))
    return found.join(reads.select("read_id", F.col("seq").alias("read")), "read_id").select("read_id", "ref_id", "cpos", "read", "lo", "window")


def hamming(a: Column, b: Column) -> Column:
    """Places in which two strings of one length differ; null if their lengths differ."""
    differ = F.zip_with(F.split(a, ""), F.split(b, ""), lambda x, y: (x != y).cast("int"))
    return F.when(F.char_length(a) == F.char_length(b), F.aggregate(differ, F.lit(0), lambda acc, x: acc + x))


def backward(reads: np.ndarray, wins: np.ndarray, lo: np.ndarray, hi: np.ndarray, k: int) -> np.ndarray:
    """Least edits of each read from each start (pairs by 2k + 1 starts), its end free.

    ``wins``: |read| + 2k symbols each; columns outside [lo, hi) do not exist.  Distances over ``k`` may come out as FAR.
    """
    found = _banded(reads, wins, hi, k) if 2 * k + 1 <= 63 else _by_cells(reads, wins, lo, hi, k)
    c = np.arange(2 * k + 1)
    found[(c < lo[:, None]) | (c > hi[:, None])] = FAR
    return found


def _banded(reads: np.ndarray, wins: np.ndarray, hi: np.ndarray, k: int) -> np.ndarray:
    """``backward`` with a row of each pair's band as bits of a word: where neighbouring starts differ by one more or one less.

    Bit b is the start 2k - b columns behind the row's own, so a start that skips a symbol of the window takes from the bit below.  A column that
    does not exist matches nothing: a path through it costs no less than one that leaves the read's symbols unpaired.
    """
    pairs, n = reads.shape
    width, one = 2 * k + 1, np.uint64(1)
    every, top = np.uint64((1 << width) - 1), np.uint64(2 * k)
    out = np.full((pairs, width), FAR, np.int32)
    live = np.flatnonzero(hi >= n)
    if not len(live):
        return out
    # Symbols by number, so that few bits tell them apart; one more for those that no read has.
    known = np.flatnonzero(np.bincount(reads.ravel(), minlength=256))
    number = np.full(256, len(known), np.uint8)
    number[known] = np.arange(len(known))
    text = number[wins[live].T]  # a row a column, as they are taken one after the other
    text[np.arange(n + 2 * k)[:, None] >= hi[live]] = len(known)
    planes = max(1, int(text.max(initial=0)).bit_length(), (len(known) - 1).bit_length())
    read, band = number[reads[live].T], []
    for p in range(planes):
        word = np.zeros(len(live), np.uint64)
        for j in range(n + 2 * k - 1, n - 1, -1):
            word = (word >> one) | (((text[j] >> p) & 1).astype(np.uint64) << top)
        band.append(word)
    more, less, last = np.zeros(len(live), np.uint64), np.zeros(len(live), np.uint64), np.zeros(len(live), np.int32)
    for i in range(n - 1, -1, -1):
        differ = np.zeros(len(more), np.uint64)
        for p in range(planes):
            band[p] = (band[p] >> one) | (((text[i] >> p) & 1).astype(np.uint64) << top)
            differ |= band[p] ^ (np.uint64(0) - ((read[i] >> p) & 1).astype(np.uint64))
        same = ~differ & every
        kept = ((((same & more) + more) ^ more) | same | less) & every  # no more edits than one symbol before on both sides
        last += 1 - (kept & one).astype(np.int32)
        up, down = less | ~(kept | more), kept & more
        kept >>= one
        more, less = (down | ~(kept | up)) & every, kept & up
        if i % LOOKS == 0 and i:
            hopeful = _spread(more, less, last, width).min(axis=1) <= k  # distances only grow towards the read's start
            if hopeful.sum() < 0.8 * len(hopeful):
                live, more, less, last = (x[hopeful] for x in (live, more, less, last))
                band, text, read = [x[hopeful] for x in band], text[:i, hopeful], read[:i, hopeful]
    out[live] = _spread(more, less, last, width)
    return out


def _spread(more: np.ndarray, less: np.ndarray, last: np.ndarray, width: int) -> np.ndarray:
    """Distances by start, from that of the last start and the bits of the differences."""
    out = np.empty((len(last), width), np.int32)
    out[:, width - 1] = last
    for b in range(width - 1):
        step = ((more >> np.uint64(b)) & np.uint64(1)).astype(np.int32) - ((less >> np.uint64(b)) & np.uint64(1)).astype(np.int32)
        out[:, width - 2 - b] = out[:, width - 1 - b] + step
    return out


def _by_cells(reads: np.ndarray, wins: np.ndarray, lo: np.ndarray, hi: np.ndarray, k: int) -> np.ndarray:
    """``backward`` cell by cell, for bands wider than a word."""
    pairs, n = reads.shape
    c = np.arange(2 * k + 1)
    ramp = c.astype(np.int32)
    out = np.full((pairs, len(c)), FAR, np.int32)
    live = np.arange(pairs)
    row = np.where((n + c >= lo[:, None]) & (n + c <= hi[:, None]), 0, FAR).astype(np.int32)
    for i in range(n - 1, -1, -1):
        j = i + c
        match = (wins[:, i : i + 2 * k + 1] != reads[:, i, None]).astype(np.int32)
        now = row + match
        now[j[None, :] >= hi[:, None]] = FAR  # no symbol there to pair with
        now[:, 1:] = np.minimum(now[:, 1:], row[:, :-1] + 1)
        now[(j < lo[:, None]) | (j > hi[:, None])] = FAR
        # Skipping symbols of the window: least of what stands to the right plus the way there.
        row = np.minimum.accumulate((now + ramp)[:, ::-1], axis=1)[:, ::-1] - ramp
        row[(j < lo[:, None]) | (j > hi[:, None])] = FAR
        if i % CUTOFF == 0 and i:
            hopeful = row.min(axis=1) <= k  # distances only grow towards the read's start
            if hopeful.sum() < 0.8 * len(hopeful):
                live, row, reads, wins, lo, hi = (x[hopeful] for x in (live, row, reads, wins, lo, hi))
    out[live] = row
    return out


def forward_end(reads: np.ndarray, wins: np.ndarray, lo: np.ndarray, hi: np.ndarray, k: int, start: np.ndarray) -> np.ndarray:
    """Least end (column, exclusive) of a best alignment that starts at column ``start``."""
    pairs, n = reads.shape
    c = np.arange(2 * k + 1)
    ramp = c.astype(np.int32)
    row = np.where((c >= start[:, None]) & (c <= hi[:, None]), c - start[:, None], FAR).astype(np.int32)
    for i in range(n):
        j = i + 1 + c
        now = row + (wins[:, i : i + 2 * k + 1] != reads[:, i, None])
        now[:, :-1] = np.minimum(now[:, :-1], row[:, 1:] + 1)
        now[(j > hi[:, None]) | (j < lo[:, None])] = FAR
        row = np.minimum.accumulate(now - ramp, axis=1) + ramp
        row[(j > hi[:, None]) | (j < lo[:, None])] = FAR
    return n + row.argmin(axis=1)


def bit_parallel(reads: np.ndarray, wins: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Least edits of each read (row of symbols) against any part of its window (the first ``sizes`` symbols of a row).

    A column of each pair's matrix is two vectors of bits in words of 64; all pairs go on together.
    """
    pairs, m = reads.shape
    if not m:
        return np.zeros(pairs, np.int32)
    words, one = -(-m // 64), np.uint64(1)
    alphabet, code = np.unique(reads, return_inverse=True)
    where = np.zeros((len(alphabet) + 1, pairs, words), np.uint64)  # places of each symbol in each read; last: of none
    for i, own in enumerate(code.reshape(pairs, m).T):
        where[own, np.arange(pairs), i // 64] |= one << np.uint64(i % 64)
    symbol = np.full(256, len(alphabet))
    symbol[alphabet] = np.arange(len(alphabet))
    up, down = np.full((pairs, words), ~np.uint64(0)), np.zeros((pairs, words), np.uint64)
    score, best = np.full(pairs, m, np.int32), np.full(pairs, m, np.int32)
    top, every = np.uint64((m - 1) % 64), np.arange(pairs)

    def shifted(x):
        out = x << one
        out[:, 1:] |= x[:, :-1] >> np.uint64(63)
        return out

    for j in range(wins.shape[1]):
        eq = where[symbol[wins[:, j]], every]
        total, carry = np.empty_like(up), np.zeros(pairs, np.uint64)
        for w in range(words):
            part = (eq[:, w] & up[:, w]) + up[:, w]
            over = part < up[:, w]
            total[:, w] = part + carry
            carry = (over | (total[:, w] < part)).astype(np.uint64)
        diag = (total ^ up) | eq | down
        more, less = down | ~(diag | up), up & diag
        change = ((more[:, -1] >> top) & one).astype(np.int32) - ((less[:, -1] >> top) & one).astype(np.int32)
        score = score + change
        best = np.where(j < sizes, np.minimum(best, score), best)
        more, less = shifted(more), shifted(less)
        up, down = less | ~(diag | more), more & diag
    return best


def cigar(read: str, part: str) -> str:
    """Operations that turn ``part`` into ``read``: = and X on the diagonal, I for symbols of the read alone, D for the reference's.

    Aligned in a band, doubled until the distance fits it.
    """
    n, m = len(read), len(part)
    a, b = np.frombuffer(read.encode("latin-1", "replace"), np.uint8), np.frombuffer(part.encode("latin-1", "replace"), np.uint8)
    width = max(1, abs(n - m))
    while True:
        # Column c of row i is place i + c - width of the part.
        c = np.arange(2 * width + 1)
        cost = np.full((n + 1, len(c)), FAR, np.int32)
        for i in range(n + 1):
            j = i + c - width
            if i == 0:
                now = np.where(j == 0, 0, FAR)
            else:
                symbol = b[np.clip(j - 1, 0, max(0, m - 1))] if m else np.zeros(len(c), np.uint8)
                now = np.where(j >= 1, cost[i - 1] + (symbol != a[i - 1]), FAR)
                now[:-1] = np.minimum(now[:-1], cost[i - 1, 1:] + 1)
            now = np.where((j >= 0) & (j <= m), now, FAR)
            now = np.minimum.accumulate(now - c) + c
            cost[i] = np.where((j >= 0) & (j <= m), np.minimum(now, FAR), FAR)
        if cost[n, m - n + width] <= width:
            break
        width *= 2
    at = lambda i, j: cost[i, j - i + width] if i >= 0 and j >= 0 and abs(j - i) <= width else FAR
    ops, i, j = [], n, m
    while i or j:
        if i and j and at(i, j) == at(i - 1, j - 1) + (read[i - 1] != part[j - 1]):
            ops.append("=" if read[i - 1] == part[j - 1] else "X")
            i, j = i - 1, j - 1
        elif i and at(i, j) == at(i - 1, j) + 1:
            ops.append("I")
            i -= 1
        else:
            ops.append("D")
            j -= 1
    ops.reverse()
    out, at_ = [], 0
    while at_ < len(ops):
        end = at_
        while end < len(ops) and ops[end] == ops[at_]:
            end += 1
        out.append(f"{end - at_}{ops[at_]}")
        at_ = end
    return "".join(out)


#: Bytes of the windows of all starts that are aligned at once.
WINDOWS = 32 << 20


def align(wins: DataFrame, k: int, starts: str = "best", full: bool = True) -> DataFrame:
    """Mappings (read_id, ref_id, pos, end_pos, dist) within ``k`` edits of windows (read_id, ref_id, cpos, read, lo, window).

    ``starts``: "best" keeps the best of each window, "all" every start (its end_pos is then its own best).  ``full`` False
    narrows the window to what lies behind the candidate, as methods without widened windows do.
    """

    def run(batches):
        for batch in batches:
            reads, texts = batch.column(3).to_pylist(), batch.column(5).to_pylist()
            ids, refs, cpos, los = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1, 2, 4))
            sizes = np.array([len(x) for x in reads], np.int64)
            for n in np.unique(sizes):
                mine = np.flatnonzero(sizes == n)
                chunk = max(1, min(8192, WINDOWS // int((2 * k + 1) * (n + 2 * k + 1))))
                for part in np.array_split(mine, -(-len(mine) // chunk)):
                    yield one(reads, texts, ids, refs, cpos.astype(np.int64), los.astype(np.int64), part, int(n))

    def one(reads, texts, ids, refs, cpos, los, part, n):
        width = n + 2 * k
        r = np.frombuffer("".join(reads[i] for i in part).encode("latin-1", "replace"), np.uint8).reshape(len(part), n)
        w = np.zeros((len(part), width), np.uint8)
        lo = los[part] - (cpos[part] - k)  # columns before the contig's start do not exist
        hi = np.zeros(len(part), np.int64)
        for row, i in enumerate(part):
            raw = np.frombuffer(texts[i].encode("latin-1", "replace"), np.uint8)[: width - lo[row]]
            w[row, lo[row] : lo[row] + len(raw)] = raw
            hi[row] = lo[row] + len(raw)
        if not full:
            lo = np.maximum(lo, k)
        found = backward(r, w, lo, hi, k)
        if starts == "all":
            row, at = np.nonzero(found <= k)
        else:
            at = found.argmin(axis=1)
            row = np.flatnonzero(found[np.arange(len(part)), at] <= k)
            at = at[row]
        end = forward_end(r[row], w[row], lo[row], hi[row], k, at) if len(row) else at
        base = cpos[part][row] - k
        columns = [ids[part][row], refs[part][row], (base + at).astype(np.int32), (base + end).astype(np.int32), found[row, at].astype(np.int32)]
        return pa.RecordBatch.from_arrays([pa.array(x) for x in columns], ["read_id", "ref_id", "pos", "end_pos", "dist"])

    return wins.select("read_id", "ref_id", "cpos", "read", "lo", "window").mapInArrow(run, MAPPINGS)


def least_edits(wins: DataFrame, chunk: int = 8192) -> DataFrame:
    """(read_id, ref_id, cpos, dist): the least distance of each window's read to any part of the window, bit-parallel."""

    def run(batches):
        for batch in batches:
            reads, texts = (np.array(batch.column(i).to_pylist(), object) for i in (3, 4))
            for key in sorted({len(x) for x in reads}):
                mine = np.flatnonzero(np.array([len(x) for x in reads]) == key)
                for part in np.array_split(mine, -(-len(mine) // chunk)):
                    sizes = np.array([len(texts[i]) for i in part])
                    r = np.frombuffer("".join(reads[part]).encode("latin-1", "replace"), np.uint8).reshape(len(part), key)
                    w = np.zeros((len(part), max(1, sizes.max())), np.uint8)
                    for row, i in enumerate(part):
                        w[row, : sizes[row]] = np.frombuffer(texts[i].encode("latin-1", "replace"), np.uint8)
                    own = pa.array(part)
                    yield pa.RecordBatch.from_arrays([*(batch.column(i).take(own) for i in range(3)), pa.array(bit_parallel(r, w, sizes))], ["read_id", "ref_id", "cpos", "dist"])

    return wins.select("read_id", "ref_id", "cpos", "read", "window").mapInArrow(run, "read_id long, ref_id long, cpos int, dist int")


def distinct_best(mappings: DataFrame) -> DataFrame:
    """One row a read, contig and start: least distance, then least end."""
    return mappings.groupBy("read_id", "ref_id", "pos").agg(F.min(F.struct("dist", "end_pos")).alias("m")).select(
        "read_id", "ref_id", "pos", F.col("m.end_pos").alias("end_pos"), F.col("m.dist").alias("dist")
    )
