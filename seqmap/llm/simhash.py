"""SimHash near-dedup by a binary-trie self-join.

Fingerprints that differ in at most ``budget`` bits agree on one of ``budget`` + 1 blocks of bits.  Each distinct
fingerprint is sent to one group a block (the block's first bits, as many as the number of fingerprints calls
for), whatever their number.  A group sorts its fingerprints, which makes them a binary trie whose nodes are ranges,
and joins the trie with itself: node pairs descend together, differing bits add up, and a pair over the budget is
pruned; small ranges are compared outright.  Of the links found a group emits a spanning forest (of least
weight), so a group of copies never becomes all its pairs, and connectivity is kept.

The bits are dealt to the blocks in order of balance, so that skewed bits do not make large groups.

``fingerprints``/``link_documents`` serve any shingle size over all shingles; ``near_duplicates`` links documents by the same
fingerprints and trie join, and then, among what these leave apart, those whose sets of shingles are alike by Jaccard, all of
them: prefixes of the sets in one order of all shingles, rare ones first, find the candidates, bounds by size, by place and by
a sketch of the sets thin them, and every such link is checked exactly on the shingle sets.

Edge cases: null texts and texts without words have fingerprint zero, which links like any other; fewer words than
a shingle make one shingle; repeated rows and copies share one fingerprint and so one node; rows of null
doc_id are linked but never give the component's id unless they are alone (then null); empty tables give empty results; very
long texts are hashed in slices; further columns are not read.
"""

from __future__ import annotations

import math
from collections.abc import Iterable
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .base import either_way, forget, settle, small_batches
from .components import components

LANES = np.uint64(0x0101010101010101)
#: Fingerprints a group takes before a block is told apart by one more bit.
GROUP = 1 << 14


def shingle_hashes(text: str | None, size: int, seed: int = 42) -> np.ndarray:
    """XXH64 of every shingle of ``size`` words, A-Z lower-cased and joined by blanks; of the whole if there are fewer words."""
    words = (text or "").encode().lower().split()
    if not words:
        return np.zeros(0, np.uint64)
    if len(words) <= size:
        return np.array([xxhash.xxh64_intdigest(b" ".join(words), seed)], np.uint64)
    line = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    cuts = map(line.__getitem__, map(slice, starts[: len(words) - size + 1].tolist(), ends[size - 1 :].tolist()))
    return np.fromiter(map(xxhash.xxh64_intdigest, cuts, repeat(seed)), np.uint64, len(words) - size + 1)


def bit_majority(h: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """One 64-bit fingerprint a document: bits set in over half of its hashes.  ``sizes``: hashes of each document, laid end to end."""
    out = np.zeros(len(sizes), np.uint64)
    full = np.flatnonzero(sizes)
    if not len(full):
        return out
    n = sizes[full]
    parts = -(-n // 255)  # byte lanes hold 255 rows
    first = np.concatenate([[0], np.cumsum(n)[:-1]])
    owner = np.repeat(np.arange(len(full)), parts)
    nth = np.arange(len(owner)) - np.repeat(np.concatenate([[0], np.cumsum(parts)[:-1]]), parts)
    starts = first[owner] + 255 * nth
    heads = np.concatenate([[0], np.cumsum(parts)[:-1]])
    made = np.zeros(len(full), np.uint64)
    for j in range(8):
        lanes = np.add.reduceat((h >> np.uint64(j)) & LANES, starts)
        counts = np.add.reduceat(lanes.view(np.uint8).reshape(-1, 8).astype(np.int64), heads, axis=0)  # little-endian lanes
        for lane in range(8):
            made |= (2 * counts[:, lane] > n).astype(np.uint64) << np.uint64(8 * lane + j)
    out[full] = made
    return out


def simhashes(hashes: Iterable[np.ndarray]) -> np.ndarray:
    """The fingerprint of each document's hashes, some ten thousands of them at a time, so that little stays in a worker."""
    fps, held, sizes, total = [], [], [], 0
    for h in hashes:
        held.append(h)
        sizes.append(len(h))
        total += len(h)
        if total > 1 << 16:
            fps.append(bit_majority(np.concatenate(held), np.array(sizes)))
            held, sizes, total = [], [], 0
    if sizes:
        fps.append(bit_majority(np.concatenate(held), np.array(sizes)))
    return np.concatenate(fps) if fps else np.zeros(0, np.uint64)


def fingerprints(docs: DataFrame, size: int = 3) -> DataFrame:
    """(doc_id, fp): 64-bit SimHash of every text, all its shingles counted, repeats too."""

    def run(batches):
        for batch in batches:
            fp = simhashes(shingle_hashes(text.as_py(), size) for text in batch.column(1))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fp.view(np.int64))], ["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, fp long")


class Forest:
    """A spanning forest of least weight over nodes 0..n-1, fed with links in any order and any amounts."""

    def __init__(self, n: int):
        self.n = n
        self.u = self.v = np.zeros(0, np.int64)
        self.w = np.zeros(0, np.int32)

    def add(self, u: np.ndarray, v: np.ndarray, w: np.ndarray) -> None:
        u, v, w = (np.concatenate(x) for x in ((self.u, u), (self.v, v), (self.w, w)))
        root, kept = np.arange(self.n), []
        for weight in np.unique(w):
            at = np.flatnonzero(w == weight)
            while True:
                a, b = root[u[at]], root[v[at]]
                differ = a != b
                if not differ.any():
                    break
                at, a, b = at[differ], a[differ], b[differ]
                high, low = np.maximum(a, b), np.minimum(a, b)
                order = np.lexsort((low, high))
                heads = order[np.unique(high[order], return_index=True)[1]]
                root[high[heads]] = low[heads]  # to a smaller root, so no cycle
                kept.append(at[heads])
                while not np.array_equal(up := root[root], root):
                    root = up
        keep = np.concatenate(kept) if kept else np.zeros(0, np.int64)
        self.u, self.v, self.w = u[keep], v[keep], w[keep]


def trie_pairs(keys: np.ndarray, budget: int, width: int = 64, leaf: int = 16, chunk: int = 1 << 14):
    """Pairs of places in sorted ``keys`` (their first ``width`` bits count) whose keys differ in at most ``budget`` bits, in portions.

    Node pairs are ranges of the sorted keys: (first, end) of one, (first, end) of the other, differing bits so far.
    """
    n, ones = len(keys), {}
    if n < 2:
        return
    stack = [(0, np.array([[0], [n], [0], [n], [0]], np.int64))]
    while stack:
        depth, f = stack.pop()
        if f.shape[1] > chunk:
            stack += [(depth, f[:, i : i + chunk]) for i in range(0, f.shape[1], chunk)]
            continue
        work = (f[1] - f[0]) * (f[3] - f[2])
        done = (work <= leaf) | (depth >= width)
        yield from _compare(keys, f[:, done], budget)
        f = f[:, ~done]
        if not f.shape[1]:
            continue
        if depth not in ones:
            bit = (keys >> np.uint64(63 - depth)) & np.uint64(1)
            ones[depth] = np.concatenate([[0], np.cumsum(bit.astype(np.int64))])
        c = ones[depth]
        a0, a1, b0, b1, err = f
        am, bm = a1 - (c[a1] - c[a0]), b1 - (c[b1] - c[b0])
        twin = a0 == b0
        children = [np.array([a0, am, b0, bm, err]), np.array([am, a1, bm, b1, err]), np.array([a0, am, bm, b1, err + 1]), np.array([am, a1, b0, bm, err + 1])[:, ~twin]]
        g = np.concatenate(children, axis=1)
        same = g[0] == g[2]
        g = g[:, (g[4] <= budget) & (g[1] - g[0] > same) & (g[3] > g[2])]
        if g.shape[1]:
            stack.append((depth + 1, g))


def _compare(keys: np.ndarray, f: np.ndarray, budget: int, most: int = 1 << 18):
    """All pairs of the ranges of node pairs, ``most`` or so at a time."""
    while f.shape[1]:
        nb = f[3] - f[2]
        work = (f[1] - f[0]) * nb
        take = max(1, int(np.searchsorted(np.cumsum(work), most, "right")))
        part, f = f[:, :take].copy(), f[:, take:]
        if take == 1 and work[0] > most and part[1, 0] - part[0, 0] > 1:  # one large pair of ranges: halve it
            middle = (part[0, 0] + part[1, 0]) // 2
            rest = part.copy()
            part[1, 0], rest[0, 0] = middle, middle
            f = np.concatenate([part, rest, f], axis=1)
            continue
        nb, work = nb[:take], work[:take]
        of = np.repeat(np.arange(take), work)
        inner = np.arange(int(work.sum())) - np.repeat(np.cumsum(work) - work, work)
        i, j = part[0][of] + inner // nb[of], part[2][of] + inner % nb[of]
        ok = i < j  # of two ranges that differ the first lies before the other
        i, j = i[ok], j[ok]
        near = np.bitwise_count(keys[i] ^ keys[j]) <= budget
        if near.any():
            yield i[near], j[near]


def permuted(x: np.ndarray, order: list[int]) -> np.ndarray:
    """Bits of ``x`` in another order: bit ``order[0]`` becomes the highest."""
    out = np.zeros(len(x), np.uint64)
    for k, source in enumerate(order):
        out |= ((x >> np.uint64(source)) & np.uint64(1)) << np.uint64(63 - k)
    return out


def balanced_order(ones: list[float], n: int, blocks: int) -> list[list[int]]:
    """Bits dealt to blocks from the most balanced on; each block starts with its most balanced bit."""
    order = sorted(range(len(ones)), key=lambda b: (abs(ones[b] - n / 2), b))
    return [order[k::blocks] for k in range(blocks)]


def prefix_bits(n: int, block_bits: int) -> int:
    return max(0, min(block_bits, math.ceil(math.log2(max(1, n) / GROUP))))


def bit_counts(df: DataFrame, column: str, bits: range) -> list[float]:
    got = df.agg(*[F.sum(F.shiftrightunsigned(column, b).bitwiseAND(F.lit(1))).alias(f"b{b}") for b in bits]).first()
    return [x or 0 for x in got]


def link_fingerprints(distinct: DataFrame, budget: int = 3) -> DataFrame:
    """Links (u, v) among distinct 64-bit fingerprints (column fp) that connect all that differ in at most ``budget`` bits."""
    n = distinct.count()
    dealt = balanced_order(bit_counts(distinct, "fp", range(64)), n, budget + 1)
    width = prefix_bits(n, 64 // (budget + 1))
    first = [sum((dealt[(k + i) % (budget + 1)] for i in range(budget + 1)), []) for k in range(budget + 1)]

    def deal(batches):
        for batch in batches:
            x = batch.column(0).to_numpy().view(np.uint64)
            key = [(permuted(x, order[:width]) >> np.uint64(64 - width) if width else np.zeros(len(x), np.uint64)).astype(np.int64) * (budget + 1) + k for k, order in enumerate(first)]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(key)), pa.array(np.tile(x.view(np.int64), budget + 1))], ["g", "fp"])

    def join(group: pa.Table) -> pa.Table:
        order = first[group.column("g")[0].as_py() % (budget + 1)]
        x = group.column("fp").to_numpy().view(np.uint64)
        keys = permuted(x, order)
        at = np.argsort(keys)
        keys, x = keys[at], x[at]
        forest = Forest(len(x))
        for i, j in trie_pairs(keys, budget):
            forest.add(i, j, np.bitwise_count(keys[i] ^ keys[j]).astype(np.int32))
        return pa.table({"u": x[forest.u].view(np.int64), "v": x[forest.v].view(np.int64)})

    return distinct.select("fp").mapInArrow(deal, "g long, fp long").groupBy("g").applyInArrow(join, "u long, v long")


def fingerprint_components(made: DataFrame, budget: int = 3) -> DataFrame:
    """(fp, component_id) of the fingerprints of (doc_id, fp): the least doc_id reachable over those that differ in at most ``budget`` bits."""
    firsts = settle(made.groupBy("fp").agg(F.min("doc_id").alias("first")), "distinct_simhashes")
    found = settle(components(link_fingerprints(firsts, budget)), "components")
    placed = settle(firsts.join(found.withColumnRenamed("u", "fp").hint("merge"), "fp", "left").select("fp", "first", F.coalesce("root", "fp").alias("root")), "placed")
    least = settle(placed.groupBy("root").agg(F.min("first").alias("component_id")), "component_ids")
    return settle(placed.join(least.hint("merge"), "root").select("fp", "component_id"), "fingerprint_components")


def link_documents(docs: DataFrame, size: int = 3, budget: int = 3) -> DataFrame:
    """(doc_id, fp, component_id): the least doc_id reachable over fingerprints that differ in at most ``budget`` bits."""
    made = settle(fingerprints(docs, size), "simhashes")
    of = fingerprint_components(made, budget)
    return made.join(of.hint("merge"), "fp").select("doc_id", "fp", "component_id")


#: Documents looked at for frequent shingles (or one in ``SAMPLE_SHARE``, if more), in how many of them a shingle must be, and most kept.
SAMPLE, SAMPLE_SHARE, SAMPLE_HOLDERS, MOST_FREQUENT = 1 << 13, 64, 8, 1 << 16
#: Nodes that those of a group of near-duplicates are first linked to, more or less: each is one more check a node, each too few leaves more to pair in full.
PIVOTS = 2
#: Least bits of a sketch; one bit a shingle, or up to two, beyond that.
SKETCH_BITS = 256
PREFIXES = "id long, fp long, d1 long, d2 long, n int, sketch array<long>, prefix array<long>"


def parity_sketch(h: np.ndarray) -> np.ndarray:
    """Parities of the numbers of hashes at each of a power of two of places, by their lowest bits; so a sketch folds to half its size by exclusive or."""
    bits = max(SKETCH_BITS, 1 << max(0, len(h) - 1).bit_length())
    counts = np.bincount((h & np.uint64(bits - 1)).astype(np.int64), minlength=bits)
    return np.packbits((counts & 1).astype(np.uint8), bitorder="little").view(np.int64)
#: Allowance for binary fractions; only ever lets more pairs be checked.
SLACK = 1e-9


def frequent_shingles(docs: DataFrame, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes, ascending, of frequent shingles of (id, text) and their class (the more holders, the higher), by a sample.

    They only order the shingles: any set of them gives the same links.
    """
    n = docs.count()
    share = max(1, min(SAMPLE_SHARE, n // SAMPLE))

    def run(batches):
        for batch in batches:
            for text in batch.column(1):
                yield pa.RecordBatch.from_arrays([pa.array(np.unique(shingle_hashes(text.as_py(), size)).view(np.int64))], ["h"])

    sample = docs.filter(F.pmod(F.xxhash64("id"), F.lit(share)) == 0)
    held = sample.mapInArrow(run, "h long").groupBy("h").agg(F.count("*").alias("c")).filter(F.col("c") >= SAMPLE_HOLDERS)
    got = held.orderBy(F.desc("c"), "h").limit(MOST_FREQUENT).toArrow()
    h, c = got.column("h").to_numpy().view(np.uint64), got.column("c").to_numpy()
    at = np.argsort(h)
    return h[at], np.frexp(c[at].astype(float))[1]


def prefixes(docs: DataFrame, size: int, similarity: float) -> DataFrame:
    """Of (id, text): the SimHash, a 128-bit digest of the set of shingles, its size, a sketch, and as many of its first shingles, rare
    ones before frequent ones, that two sets as alike as ``similarity`` must share one of them.

    Two sketches, the larger folded, differ in no more bits than the sets in shingles.
    """
    often, classes = frequent_shingles(docs, size)

    def first(h: np.ndarray) -> np.ndarray:
        keep = len(h) - math.ceil(similarity * len(h) - SLACK) + 1 if len(h) else 0
        if len(often):
            at = np.minimum(np.searchsorted(often, h), len(often) - 1)
            h = h[np.lexsort((h, np.where(often[at] == h, classes[at], 0)))]
        return h[:keep]

    def run(batches):
        for batch in batches:
            digests, sizes, kept = [], [], []
            sketches = []

            def each():
                for text in batch.column(1):
                    every = shingle_hashes(text.as_py(), size)
                    h = np.unique(every)
                    sketches.append(parity_sketch(h))
                    digests.append(xxhash.xxh3_128_digest(h.tobytes()))
                    sizes.append(len(h))
                    kept.append(first(h).view(np.int64))
                    yield every

            fp = simhashes(each())
            if not sizes:
                continue
            d = np.frombuffer(b"".join(digests), np.int64).reshape(-1, 2)
            lists = [pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum([len(k) for k in x])]).astype(np.int32)), pa.array(np.concatenate(x))) for x in (sketches, kept)]
            arrays = [batch.column(0), pa.array(fp.view(np.int64)), pa.array(d[:, 0].copy()), pa.array(d[:, 1].copy()), pa.array(sizes, pa.int32()), *lists]
            yield pa.RecordBatch.from_arrays(arrays, [f.split()[0] for f in PREFIXES.split(", ")])

    return docs.mapInArrow(run, PREFIXES)


def may_link(similarity: float, one: str, other: str) -> Column:
    """Whether sets of sizes n that share the shingle at place i (from 0) of their orders may be as alike as ``similarity``, if it is the first they share."""
    n, m, i, j = (F.col(f"{side}.{c}") for c in ("n", "i") for side in (one, other))
    most = F.lit(1) + F.least(n - i, m - j) - 1
    return (F.least(n, m) >= F.greatest(n, m) * similarity - SLACK) & (most * (1 + similarity) >= (n + m) * similarity - SLACK)


def shared_shingles(nodes: DataFrame) -> DataFrame:
    """(h, id, n, i) of the prefixes' shingles that several nodes hold in theirs, and one of these, ``pivot`` (id, n, i), another by shingle."""
    every = nodes.select("id", "n", F.posexplode("prefix").alias("i", "h"))
    me = F.struct(F.xxhash64(F.pmod("h", F.lit(PIVOTS)), "id").alias("x"), "id", "n", "i")
    several = settle(every.groupBy("h").agg(F.count("*").alias("c"), F.min(me).alias("pivot")).filter("c > 1").drop("c"), "shared_shingles")
    return every.join(either_way(several), "h")


def pivot_links(shared: DataFrame, roots: DataFrame, nodes: DataFrame, similarity: float) -> DataFrame:
    """Candidate links (u, v) of every node with its shingles' pivots in other components (``roots`` as for ``candidate_links``)."""
    found = shared.select(F.struct("id", "n", "i").alias("a"), "pivot").filter("a.id <> pivot.id").filter(may_link(similarity, "a", "pivot"))
    links = found.select(F.greatest("a.id", "pivot.id").alias("u"), F.least("a.id", "pivot.id").alias("v")).distinct()
    for side in "uv":
        links = links.join(roots.select(F.col("u").alias(side), F.col("root").alias(f"{side}_root")).hint("merge"), side, "left")
    apart = links.filter(F.coalesce("u_root", "u") != F.coalesce("v_root", "v")).select("u", "v")
    return plausible(apart, nodes, similarity)


def plausible(links: DataFrame, nodes: DataFrame, similarity: float) -> DataFrame:
    """The links (u, v) whose sketches differ in few enough bits."""
    for side in "uv":
        links = links.join(nodes.select(F.col("id").alias(side), F.col("n").alias(f"{side}_n"), F.col("sketch").alias(f"{side}_s")).hint("merge"), side)
    k = F.least(F.size("u_s"), F.size("v_s"))

    def folded(x: str) -> Column:
        halves = F.transform(F.sequence(F.lit(0), k - 1), lambda i: F.get(x, i).bitwiseXOR(F.get(x, i + k)))
        return F.when(F.size(x) > k, halves).otherwise(F.col(x))

    # Sets of more than twice the other's size are no link, so one fold is enough.
    differ = F.aggregate(F.zip_with(folded("u_s"), folded("v_s"), lambda a, b: F.bit_count(a.bitwiseXOR(b))), F.lit(0), lambda acc, x: acc + x)
    both = F.col("u_n") + F.col("v_n")
    sized = F.greatest("u_n", "v_n") * similarity <= F.least("u_n", "v_n") + SLACK
    return links.filter(sized & ((F.greatest(F.size("u_s"), F.size("v_s")) > 2 * k) | ((both - differ) / 2 * (1 + similarity) >= both * similarity - SLACK))).select("u", "v")


#: Holders of a shingle that meet in one place; more are dealt to several, each pair to one.
HOLDERS = 1 << 11


def candidate_links(shared: DataFrame, roots: DataFrame, nodes: DataFrame, similarity: float) -> DataFrame:
    """All candidate links (u, v) of nodes in different components (``roots``: u, root; a node without a row is its own)."""
    placed = shared.join(roots.withColumnRenamed("u", "id").hint("merge"), "id", "left").select("h", "id", "n", "i", F.coalesce("root", "id").alias("root"))
    placed = settle(placed, "placed_shingles")
    apart = settle(placed.groupBy("h").agg(F.count("*").alias("c"), F.min("root").alias("a"), F.max("root").alias("z")).filter("a <> z").select("h", "c"), "apart_shingles")
    held = placed.join(either_way(apart), "h").withColumn("parts", F.ceil(F.col("c") / HOLDERS).cast("int"))
    held = held.withColumn("part", F.pmod(F.xxhash64("id"), F.col("parts")).cast("int"))
    me = F.struct("id", "n", "i", "root")
    # A holder goes to the pairs of parts that have its own; sides are told apart by the part, so each pair meets once.
    left = held.select("h", me.alias("a"), F.col("part").alias("p"), F.explode(F.sequence("part", F.col("parts") - 1)).alias("q"))
    right = held.select("h", me.alias("b"), F.col("part").alias("q"), F.explode(F.sequence(F.lit(0), F.col("part"))).alias("p"))
    # At the first shingle that a pair shares the bound by place holds, so a pair that never passes it is none.
    meet = left.hint("merge").join(right, ["h", "p", "q"]).filter("a.root <> b.root AND (p < q OR a.id < b.id)").filter(may_link(similarity, "a", "b"))
    pairs = settle(meet.select(F.greatest("a.id", "b.id").alias("u"), F.least("a.id", "b.id").alias("v")).distinct(), "pairs")
    forget(placed, apart)
    return plausible(pairs, nodes, similarity)


def verified(links: DataFrame, docs: DataFrame, size: int, similarity: float) -> DataFrame:
    """The links (u, v) whose documents' (id, text) sets of shingles have a Jaccard similarity of at least ``similarity``."""

    def sets(batches):
        for batch in batches:
            made = [np.unique(shingle_hashes(t.as_py(), size)).tobytes() for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(made, pa.binary())], ["id", "hashes"])

    def alike(batches):
        for batch in batches:
            keep = []
            for a, b in zip(batch.column(2), batch.column(3)):
                x, y = np.frombuffer(a.as_py(), np.uint64), np.frombuffer(b.as_py(), np.uint64)
                common = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(common >= similarity * (len(x) + len(y) - common))
            mask = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(mask), batch.column(1).filter(mask)], ["u", "v"])

    ends = settle(links.select(F.col("u").alias("id")).union(links.select(F.col("v").alias("id"))).distinct(), "link_ends")
    held = settle(docs.join(either_way(ends), "id").mapInArrow(sets, "id long, hashes binary").dropDuplicates(["id"]), "shingle_sets")
    one = links.join(held.select(F.col("id").alias("u"), F.col("hashes").alias("a")).hint("merge"), "u")
    both = one.join(held.select(F.col("id").alias("v"), F.col("hashes").alias("b")).hint("merge"), "v")
    found = settle(both.select("u", "v", "a", "b").mapInArrow(alike, "u long, v long"), "verified_links")
    forget(ends, held)
    return found


def near_duplicates(docs: DataFrame, size: int = 5, similarity: float = 0.8, budget: int = 3) -> DataFrame:
    """(doc_id, group_id) of every different non-null doc_id: the least doc_id that links reach.

    SimHashes that differ in at most ``budget`` bits are links; so are sets of shingles as alike as ``similarity``.  Equal sets are
    one node.  No link is missed: the trie join is complete, and two sets as alike as ``similarity`` share one of the first shingles
    of both, in any order of all shingles.  Nodes that SimHash leaves apart are first linked to a few others by shingle; what these
    leave apart is then paired in full.
    """
    texts = docs.filter("doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("id"), "text")
    made = settle(prefixes(texts, size, similarity), "prefixes")
    nodes = settle(made.groupBy("d1", "d2").agg(F.min_by(F.struct("id", "n", "sketch", "prefix"), "id").alias("node")).select("d1", "d2", "node.*"), "shingle_set_nodes")
    of = fingerprint_components(made.select(F.col("id").alias("doc_id"), "fp"), budget)
    # A component's least document has a row here too, which ties its node to it.
    linked = made.join(of.hint("merge"), "fp").select("d1", "d2", "component_id").distinct().join(nodes.select("d1", "d2", "id").hint("merge"), ["d1", "d2"])
    near = settle(linked.filter("id <> component_id").select(F.col("id").alias("u"), F.col("component_id").alias("v")), "simhash_links")
    found = settle(components(near), "simhash_components")
    shared = settle(shared_shingles(nodes), "shared_holders")
    checked = verified(settle(pivot_links(shared, found, nodes, similarity), "pivot_links"), texts, size, similarity)
    links = near.unionByName(checked)
    if not checked.isEmpty():
        found = settle(components(links), "near_components")
    rest = settle(candidate_links(shared.drop("pivot"), found, nodes, similarity), "candidate_links")
    forget(shared)
    more = verified(rest, texts, size, similarity)
    if not more.isEmpty():
        found = settle(components(links.unionByName(more)), "near_components")
    grouped = nodes.join(found.withColumnRenamed("u", "id").hint("merge"), "id", "left").select("d1", "d2", F.coalesce("root", "id").alias("group_id"))
    members = made.select("id", "d1", "d2").join(settle(grouped, "node_groups").hint("merge"), ["d1", "d2"])
    groups = settle(members.groupBy(F.col("id").alias("doc_id")).agg(F.min("group_id").alias("group_id")), "near_groups")
    forget(made, nodes)
    return groups


def keep_one(docs: DataFrame, size: int = 5, similarity: float = 0.8, budget: int = 3) -> DataFrame:
    """``docs`` with one document of each group of near-duplicates, by SimHash or by Jaccard, that of the least doc_id.

    Rows of null doc_id stay; of rows that share a doc_id the one whose text hashes lowest stays.
    """
    small_batches(docs.sparkSession)
    groups = near_duplicates(docs, size, similarity, budget)
    gone = settle(groups.filter("doc_id <> group_id").select(F.col("doc_id").alias("gone_")), "near_removed")
    kept = docs.join(either_way(gone), docs["doc_id"].cast("long") == F.col("gone_"), "left_anti")
    if docs.filter("doc_id IS NOT NULL").count() > groups.count():
        order = Window.partitionBy("id").orderBy(F.xxhash64("row.text"))
        packed = kept.select(F.struct("*").alias("row"), F.col("doc_id").alias("id")).withColumn("nth", F.row_number().over(order))
        kept = packed.filter("id IS NULL OR nth = 1").select("row.*")
    return kept
