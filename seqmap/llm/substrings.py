"""Substring dedup by super-k-mer partitioning.

A window is ``window`` consecutive words; its minimiser is the least hash of its runs of ``gram`` words.  Consecutive windows
that share a minimiser form a super-k-mer, which travels as one packed string to the bucket of its minimiser, where its
windows are sorted and equal ones meet.

1. One scan notes each document's super-k-mers (minimiser, place, windows).  A minimiser that only one document has
   cannot hold a window of two, so those go no further: minimisers are counted, summed before the shuffle.
2. The texts of documents with shared minimisers are cut into packed strings.  Equal strings are one row with the least
   doc_id before they travel to their bucket.
3. A bucket sorts its windows and gives each string the first document of every window; strings return them to their
   occurrences, and each document drops the words of windows that a smaller doc_id has.

A minimiser of more than ``hot`` different strings is too large for one bucket.  Its strings are partitioned once more, by
minimisers of longer runs, each again a packed string of consecutive windows that share one; the last level takes whole
windows, of which a bucket holds equal ones only.  So no bucket holds many more than ``hot`` strings and none is dropped.

Very long texts are read in parts that overlap by a window less one word.

Edge cases: null texts have no words; texts shorter than a window lose nothing; a window that repeats within one
document, or in rows that repeat its doc_id, stays; a null doc_id counts as larger than all others; equal texts under
different ids lose all but the first; an empty table gives an empty result; further columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import either_way, settle, slices, utf8

LAST = (1 << 63) - 1
P = 0x9E3779B97F4A7C15
P_INVERSE = pow(P, -1, 1 << 64)
NOTES = "id long, th long, n_words long, sha string, minis array<long>, starts array<int>, counts array<int>"
PIECES = "mini long, packed binary, sk binary, id long, th long, start int, n int"
#: Bytes that are taken at once.
PART = 4 << 20


@lru_cache(4)
def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    with np.errstate(over="ignore"):
        return tuple(np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(n, p, np.uint64)]), dtype=np.uint64) for p in (P, P_INVERSE))


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return (x ^ (x >> np.uint64(29))) * np.uint64(0xC2B2AE3D27D4EB4F)


def _spans(values: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A hash of each values[start:end], from prefix sums of a polynomial modulo 2^64."""
    size = 1 << max(16, int(len(values)).bit_length())
    up, down = _powers(size)
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(values.astype(np.uint64) * up[: len(values)], dtype=np.uint64)])
    return _mixed((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))


def words_of(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Byte spans of the words of rows laid end to end, and how many words stand before each row."""
    white = (raw == 32) | ((raw >= 9) & (raw <= 13))
    head = ~white
    tail = head.copy()
    at_start, at_end = np.zeros(len(raw), bool), np.zeros(len(raw), bool)
    at_start[offsets[:-1][offsets[:-1] < len(raw)]] = True
    at_end[(offsets[1:] - 1)[offsets[1:] > 0]] = True
    head[1:] &= white[:-1] | at_start[1:]
    tail[:-1] &= white[1:] | at_end[:-1]
    starts, ends = np.flatnonzero(head), np.flatnonzero(tail) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def super_kmers(raw: np.ndarray, offsets: np.ndarray, window: int, gram: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of the rows: (minimiser, row, first word in the row, windows) of every super-k-mer, and the rows' word counts."""
    starts, ends, before = words_of(raw, offsets)
    n = np.diff(before)
    none = np.zeros(0, np.int64)
    if len(starts) < window:
        return none.view(np.uint64), none, none, none, n
    grams = len(starts) - gram + 1
    at = np.arange(grams)
    g = _spans(_spans(raw, starts, ends), at, at + gram)
    span = window - gram + 1
    have = 1
    while 2 * have <= span:
        g = np.minimum(g[:-have], g[have:])
        have *= 2
    least = np.minimum(g[: len(g) - (span - have)], g[span - have :])  # one a window
    row = np.repeat(np.arange(len(n)), n)[: len(least)]
    place = np.arange(len(least)) - before[row]
    valid = place + window <= n[row]
    change = np.ones(len(least), bool)
    change[1:] = (least[1:] != least[:-1]) | (row[1:] != row[:-1]) | ~valid[:-1]
    heads = np.flatnonzero(change & valid)
    stops = np.concatenate([np.flatnonzero(change | ~valid), [len(least)]])
    counts = stops[np.searchsorted(stops, heads, "right")] - heads
    return least[heads], row[heads], place[heads], counts, n


def _lists(values: np.ndarray, rows: np.ndarray, n: int, kind) -> pa.Array:
    ends = np.concatenate([[0], np.cumsum(np.bincount(rows, minlength=n))]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(values.astype(kind)))


def word_spans(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Where the words of a text start and end, found part by part."""
    view, starts, ends, at = np.frombuffer(raw, np.uint8), [], [], 0
    while at < len(raw):
        stop = at + PART
        while stop < len(raw) and raw[stop] not in b" \t\n\x0b\x0c\r":
            stop += 1
        a, b, _ = words_of(view[at:stop], np.array([0, min(stop, len(raw)) - at]))
        starts.append(a + at)
        ends.append(b + at)
        at = stop
    return (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (starts, ends))


def parts_of(raw: bytes, window: int) -> Iterator[tuple[int, bytes]]:
    """(words before it, part) of a long text, each beginning with the last ``window`` - 1 words of the one before."""
    starts, ends = word_spans(raw)
    at = 0
    while at < len(starts):
        stop = max(at + window, int(np.searchsorted(ends, starts[at] + PART)))
        yield at, raw[starts[at] : ends[min(stop, len(ends)) - 1]]
        if stop >= len(starts):
            return
        at = stop - window + 1


def _long(raw: bytes, window: int, gram: int):
    """Super-k-mers (minimisers, places, windows), words and digest of a text longer than a part."""
    found, digest, n = [], hashlib.sha256(), 0
    for before, part in parts_of(raw, window):
        minis, _, places, counts, words = super_kmers(np.frombuffer(part, np.uint8), np.array([0, len(part)]), window, gram)
        found.append((minis, places + before, counts))
        digest.update((b" " if n else b"") + b" ".join(part.split()[n - before :]))
        n = before + int(words[0])
    minis, places, counts = (np.concatenate(x) for x in zip(*found)) if found else super_kmers(np.zeros(0, np.uint8), np.zeros(2, np.int64), window, gram)[:3]
    return minis, places, counts, n, digest.hexdigest()


def notes(docs: DataFrame, window: int, gram: int) -> DataFrame:
    """One row a document: words, digest of its words joined by blanks, and its super-k-mers."""

    def run(batches):
        for batch in batches:
            raw, offsets = utf8(batch.column(2))
            for lo, hi in slices(offsets, PART):
                part, ends = raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
                whole = part.tobytes()
                if len(whole) > PART:  # a single text
                    minis, places, counts, words, digest = _long(whole, window, gram)
                    rows, n, sha = np.zeros(len(minis), np.int64), np.array([words]), [digest]
                else:
                    minis, rows, places, counts, n = super_kmers(part, ends, window, gram)
                    sha = [hashlib.sha256(b" ".join(whole[a:b].split())).hexdigest() for a, b in zip(ends[:-1].tolist(), ends[1:].tolist())]
                ids, ths = batch.column(0).slice(lo, hi - lo), batch.column(1).slice(lo, hi - lo)
                lists = [_lists(minis.view(np.int64), rows, hi - lo, np.int64), _lists(places, rows, hi - lo, np.int32), _lists(counts, rows, hi - lo, np.int32)]
                yield pa.RecordBatch.from_arrays([ids, ths, pa.array(n), pa.array(sha), *lists], [f.split()[0] for f in NOTES.split(", ")])

    return docs.mapInArrow(run, NOTES)


def cut(flagged: DataFrame, window: int) -> DataFrame:
    """Packed strings of the flagged super-k-mers of (id, th, text, kmers)."""

    def run(batches):
        kinds = [pa.int64(), pa.binary(), pa.binary(), pa.int64(), pa.int64(), pa.int32(), pa.int32()]
        names = [f.split()[0] for f in PIECES.split(", ")]
        for batch in batches:
            out: list[list] = [[] for _ in kinds]
            size = 0
            for id_, th, text, kmers in zip(*(batch.column(i) for i in range(4))):
                id_, th, raw = id_.as_py(), th.as_py(), text.as_py().encode()
                starts, ends = word_spans(raw)
                for k in kmers.as_py():
                    start, n = k["start"], k["n"]
                    packed = b" ".join(raw[starts[start] : ends[start + n + window - 2]].split())
                    size += len(packed) + 80
                    for column, value in zip(out, (k["mini"], packed, xxhash.xxh3_128_digest(packed), id_, th, start, n)):
                        column.append(value)
                    if size > PART:
                        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, kinds)], names)
                        out, size = [[] for _ in kinds], 0
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, kinds)], names)

    return flagged.mapInArrow(run, PIECES)


def split(strings: DataFrame, window: int, gram: int) -> DataFrame:
    """The packed strings (packed, first) cut into super-k-mers of minimisers of ``gram`` words: (mini, packed, sk, parent, at, n, first)."""

    def run(batches):
        for batch in batches:
            raw, offsets = utf8(batch.column(0).cast(pa.string()))
            for lo, hi in slices(offsets, PART):
                part, ends = raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
                minis, rows, places, counts, _ = super_kmers(part, ends, window, gram)
                whole = part.tobytes()
                strings = [whole[a:b] for a, b in zip(ends[:-1].tolist(), ends[1:].tolist())]
                starts, stops, before = words_of(part, ends)
                first = before[rows] + places
                pieces = [whole[a:b] for a, b in zip(starts[first].tolist(), stops[first + counts + window - 2].tolist())]
                parents = [xxhash.xxh3_128_digest(x) for x in strings]
                columns = [
                    pa.array(minis.view(np.int64)), pa.array(pieces, pa.binary()), pa.array([xxhash.xxh3_128_digest(x) for x in pieces], pa.binary()), pa.array([parents[r] for r in rows.tolist()], pa.binary()),
                    pa.array(places.astype(np.int32)), pa.array(counts.astype(np.int32)), batch.column(1).slice(lo, hi - lo).take(pa.array(rows)),
                ]
                yield pa.RecordBatch.from_arrays(columns, ["mini", "packed", "sk", "parent", "at", "n", "first"])

    return strings.mapInArrow(run, "mini long, packed binary, sk binary, parent binary, at int, n int, first long")


def first_documents(strings: list[bytes], firsts: list[int], window: int) -> list[list[int]]:
    """For each packed string the least document of each of its windows, among all strings of the bucket; by sorting the windows."""
    rows = []
    for s, (string, first) in enumerate(zip(strings, firsts)):
        words = string.split(b" ")
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1).tolist()
        begins = [0, *ends[:-1]]
        rows += [(string[begins[i] : ends[i + window - 1] - 1], first, s, i) for i in range(len(words) - window + 1)]
    rows.sort()
    out: list[list[int]] = [[0] * (s.count(b" ") + 2 - window) for s in strings]
    last, least = None, 0
    for text, first, s, i in rows:
        if text != last:
            last, least = text, first  # the least document sorts first among equal windows
        out[s][i] = least
    return out


def firsts_of(distinct: DataFrame, window: int, grams: list[int], hot: int) -> DataFrame:
    """(sk, firsts) of every different packed string (mini, packed, first); ``grams``: run lengths that are left for crowded minimisers."""
    crowded = settle(distinct.groupBy("mini").agg(F.count("*").alias("c")).filter(F.col("c") > hot).select("mini"), "crowded")
    if not grams or crowded.isEmpty():
        return bucket_firsts(distinct, window)
    few = bucket_firsts(distinct.join(either_way(crowded), "mini", "left_anti"), window)
    parts = settle(split(distinct.join(either_way(crowded), "mini", "left_semi").select("packed", "first"), window, grams[0]), "split_strings")
    below = settle(parts.groupBy("mini", "packed").agg(F.min("first").alias("first")), "distinct_parts")
    found = settle(firsts_of(below, window, grams[1:], hot), "part_firsts")
    # One value stands for all windows of a part if they agree.
    whole = F.when(F.size("firsts") == F.col("n"), F.col("firsts")).otherwise(F.array_repeat(F.get("firsts", F.lit(0)), F.col("n")))
    joined = parts.select("sk", "parent", "at", "n").join(found.hint("merge"), "sk").select("parent", F.struct("at", whole.alias("w")).alias("p"))
    ordered = joined.groupBy(F.col("parent").alias("sk")).agg(F.array_sort(F.collect_list("p")).alias("ps"))
    return few.unionByName(ordered.select("sk", F.flatten(F.transform("ps", lambda p: p["w"])).alias("firsts")))


def bucket_firsts(distinct: DataFrame, window: int) -> DataFrame:
    """(sk, firsts) of every different packed string; one value stands for all windows if they agree."""
    dealt = distinct.select("mini", "packed", "first").repartition("mini").sortWithinPartitions("mini")

    def settle_bucket(strings: list[bytes], firsts: list[int]):
        found = first_documents(strings, firsts, window) if len(strings) > 1 else [[firsts[0]]]
        return [xxhash.xxh3_128_digest(s) for s in strings], [x[:1] if min(x) == max(x) else x for x in found]

    def run(batches):
        mini, strings, firsts = None, [], []
        sks: list[bytes] = []
        lists: list[list[int]] = []

        def close():
            if strings:
                a, b = settle_bucket(strings, firsts)
                sks.extend(a)
                lists.extend(b)

        def batch_out():
            out = pa.RecordBatch.from_arrays([pa.array(sks, pa.binary()), pa.array(lists, pa.list_(pa.int64()))], ["sk", "firsts"])
            sks.clear()
            lists.clear()
            return out

        for batch in batches:
            for m, s, f in zip(*(batch.column(i).to_pylist() for i in range(3))):
                if m != mini:
                    close()
                    mini, strings, firsts = m, [], []
                strings.append(s)
                firsts.append(f)
            yield batch_out()
        close()
        yield batch_out()

    return dealt.mapInArrow(run, "sk binary, firsts array<long>")


def remove_repeats(docs: DataFrame, window: int = 50, gram: int = 16, hot: int = 2000) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of every row: words of windows that also start in a document of smaller doc_id go."""
    keyed = docs.select(
        F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST)).alias("id"), F.xxhash64("text").alias("th"), F.coalesce("text", F.lit("")).alias("text")
    )
    gram = min(gram, window)
    noted = settle(notes(keyed, window, gram), "super_kmers")
    kmers = noted.select("id", "th", F.explode(F.arrays_zip("minis", "starts", "counts")).alias("k")).select(
        "id", "th", F.col("k.minis").alias("mini"), F.col("k.starts").alias("start"), F.col("k.counts").alias("n")
    )
    shared = settle(kmers.groupBy("mini").agg(F.min("id").alias("a"), F.max("id").alias("b")).filter("a < b").select("mini"), "shared_minimisers")
    flagged = kmers.join(shared.hint("merge"), "mini").distinct().groupBy("id", "th").agg(F.collect_list(F.struct("mini", "start", "n")).alias("kmers"))
    # Rows that repeat an id and text give the same strings twice, which changes no minimum.
    texts = settle(keyed.join(settle(flagged, "flagged").hint("merge"), ["id", "th"]), "flagged_texts")
    pieces = settle(cut(texts.select("id", "th", "text", "kmers"), window), "packed_strings")
    distinct = settle(pieces.groupBy("mini", "packed").agg(F.min("id").alias("first")), "distinct_strings")
    strings = settle(firsts_of(distinct, window, sorted({(gram + window) // 2, window}), hot), "string_firsts")
    occurrences = pieces.select("sk", "id", "th", "start", "n").join(strings.hint("merge"), "sk")
    gone = occurrences.filter(F.exists("firsts", lambda f: f < F.col("id"))).select("id", "th", "start", "n", "firsts").distinct()
    gone = settle(gone.groupBy("id", "th").agg(F.collect_list(F.struct("start", "n", "firsts")).alias("gone")), "repeats")

    def strip(batches):
        for batch in batches:
            ids, ths, removed, shas = [], [], [], []
            for id_, th, text, gone in zip(*(batch.column(i) for i in range(4))):
                raw, id_ = text.as_py().encode(), id_.as_py()
                begins, stops = word_spans(raw)
                cover = np.zeros(len(begins) + 1, np.int64)
                for g in gone.as_py():
                    firsts = np.array(g["firsts"] if len(g["firsts"]) == g["n"] else g["firsts"] * g["n"])
                    at = g["start"] + np.flatnonzero(firsts < id_)
                    np.add.at(cover, at, 1)
                    np.add.at(cover, at + window, -1)
                keep = np.cumsum(cover[:-1]) == 0
                edges = np.flatnonzero(np.diff(np.concatenate([[0], keep, [0]])))  # runs of kept words
                digest, some = hashlib.sha256(), False
                for a, b in zip(edges[::2].tolist(), edges[1::2].tolist()):
                    digest.update((b" " if some else b"") + b" ".join(raw[begins[a] : stops[b - 1]].split()))
                    some = True
                ids.append(id_)
                ths.append(th.as_py())
                removed.append(int((~keep).sum()))
                shas.append(digest.hexdigest())
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(ths, pa.int64()), pa.array(removed, pa.int64()), pa.array(shas, pa.string())], ["id", "th", "removed", "kept"])

    touched = texts.select("id", "th", "text").join(gone.hint("merge"), ["id", "th"]).select("id", "th", "text", "gone")
    touched = settle(touched.mapInArrow(strip, "id long, th long, removed long, kept string").distinct(), "stripped")
    return noted.select("id", "th", "n_words", "sha").join(touched.hint("merge"), ["id", "th"], "left").select(
        F.when(F.col("id") < LAST, F.col("id")).alias("doc_id"), "n_words",
        F.coalesce("removed", F.lit(0).cast("long")).alias("n_removed"), F.coalesce("kept", "sha").alias("kept_sha256"),
    )
