"""Exact top-k by inner product: columnar branch-and-bound.

A block of candidates holds its components dimension by dimension (vertical layout), in the order of falling sums of squares,
with the mass (norm) that remains after each block of dimensions.  For a block of queries partial products are
accumulated one block of dimensions at a time; after each, a candidate is bounded by partial product +- remaining mass of
both, the k-th best lower bound is the threshold, and only survivors are compacted into the next block of
dimensions.  Bounds are widened by a rounding margin, so the result is exact.

Queries are a stated set that meets all candidates in blocks: candidates are dealt to parts and queries to parts, both by a
hash of the id and of at most ``cell_bytes`` each, and each pair of parts is one cell of a grid, joined by the pair's
numbers.  The driver sees counts only, nothing is broadcast, and a cell's products are taken ``QUERY_ROWS`` by ``BLOCK_ROWS`` at a
time.  The work is queries times candidates and no more; each cell sends k rows a query at most to the merge,
which itself keeps k a partition before it shuffles.

Edge cases: vectors that are null or hold null or non-finite components, and rows without a vec_id, take no part, as query or
candidate; shorter vectors count as followed by zeros; ties go to the smaller vec_id; a row is never its query's candidate if it
has the same vec_id, so rows that repeat an id neither find each other nor count twice (one of them, the largest vector, takes
part); an empty table gives an empty result; further columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .base import settle

FOUND = "query_id long, vec_id long, score double"
BLOCK_ROWS, QUERY_ROWS = 4096, 256
DIMS = 16


def whole_numbers(column: str, scale: int = 256):
    """Components as floor(scale * x), exact in doubles; null if the vector takes no part."""
    xs = F.col(column)
    ok = xs.isNotNull() & ~F.exists(xs, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return F.when(ok, F.transform(xs, lambda x: F.floor(x.cast("double") * scale).cast("double")))


def remaining_mass(m: np.ndarray, step: int) -> np.ndarray:
    """Norms of the vectors (columns of dims by vectors) from each block of dimensions on; a last row of zeros."""
    squares = [np.square(m[i : i + step]).sum(axis=0) for i in range(0, len(m), step)]
    tail = np.cumsum(np.array(squares)[::-1], axis=0)[::-1] if squares else np.zeros((0, m.shape[1]))
    return np.sqrt(np.vstack([tail, np.zeros(m.shape[1])]))


def branch_and_bound(q: np.ndarray, c: np.ndarray, k: int, floor: np.ndarray, step: int = DIMS, same: np.ndarray | None = None) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each query (column of ``q``) the candidates (columns of ``c``) that can be among its k best, with their scores.

    ``floor``: scores that are already sure of k candidates elsewhere.  ``same``: for each query the column that is itself, or -1.
    """
    qm, cm = remaining_mass(q, step), remaining_mass(c, step)
    n, out = c.shape[1], []
    # The first block of dimensions is shared by all queries: one matrix product.
    first = q[:step].T @ c[:step]
    for j in range(q.shape[1]):
        alive, partial, mass = np.arange(n), first[j], cm[1]
        if same is not None and same[j] >= 0:
            alive = np.delete(alive, same[j])
            partial, mass = partial[alive], mass[alive]
        least = floor[j]
        block = c
        for b in range(1, len(qm)):
            rest = qm[b, j] * mass
            margin = 1e-9 * (1 + np.abs(partial) + rest)
            low = partial - rest - margin
            if len(low) > k:
                least = max(least, np.partition(low, len(low) - k)[len(low) - k])
            keep = partial + rest + margin >= least
            if b == len(qm) - 1:
                out.append((alive[keep], partial[keep]))
                break
            if not keep.all():
                alive, partial = alive[keep], partial[keep]
            d = slice(b * step, (b + 1) * step)
            partial = partial + q[d, j] @ block[d][:, alive]
            mass = cm[b + 1, alive]
    return out


def best(ids: np.ndarray, scores: np.ndarray, k: int) -> np.ndarray:
    """Places of the k highest scores, ties to smaller ids."""
    return np.lexsort((ids, -scores))[:k]


def _usable(vectors: DataFrame) -> DataFrame:
    return vectors.filter("v IS NOT NULL AND vec_id IS NOT NULL").groupBy(F.col("vec_id").cast("long").alias("vec_id")).agg(F.max("v").alias("v"))


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 5, dims: int = DIMS, cell_bytes: int = 32 << 20) -> DataFrame:
    """The k candidates of highest inner product of every query: query_id, rank, vec_id, score.

    Both frames: vec_id long, v array of doubles or null.
    """
    spark = vectors.sparkSession
    usable, asked = settle(_usable(vectors), "vectors"), settle(_usable(queries), "queries")
    n, longest = usable.agg(F.count("*"), F.max(F.size("v"))).first()
    m, longer = asked.agg(F.count("*"), F.max(F.size("v"))).first()
    width = max(1, longest or 0, longer or 0)
    rows = max(1, cell_bytes // (8 * width))  # of a part
    spread = min(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-n // BLOCK_ROWS))  # small tables too are spread over tasks
    parts, groups = max(1, -(-n // rows), spread), max(1, -(-m // rows))
    deal = lambda count: F.pmod(F.xxhash64("vec_id"), F.lit(count))
    every = lambda count: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(count - 1).cast("long")))
    held = usable.select(deal(parts).alias("p"), every(groups).alias("g"), "vec_id", "v").repartition(parts * groups, "p", "g")
    met = asked.select(every(parts).alias("p"), deal(groups).alias("g"), "vec_id", "v").repartition(parts * groups, "p", "g")

    def cell(queries: pa.Table, candidates: pa.Table) -> pa.Table:
        ids, q = queries.column("vec_id").to_numpy(), _matrix(queries.column("v"), width)
        c_ids, c = candidates.column("vec_id").to_numpy(), _matrix(candidates.column("v"), width)
        found = list(_cell(ids, q, c_ids, c, k, dims)) or [(np.zeros(0, np.int64),) * 2 + (np.zeros(0),)]
        return pa.table({x: np.concatenate(y) for x, y in zip(("query_id", "vec_id", "score"), zip(*found))})

    found = met.groupBy("p", "g").cogroup(held.groupBy("p", "g")).applyInArrow(cell, FOUND)
    order = Window.partitionBy("query_id").orderBy(F.col("score").desc(), F.col("vec_id").asc())
    return (
        found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)
        .select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", F.col("score").cast("long").alias("score"))
    )


def _matrix(column: pa.ChunkedArray, width: int) -> np.ndarray:
    """Lists as a vectors by dims matrix, padded with zeros."""
    out, at = np.zeros((len(column), width)), 0
    for part in column.chunks:
        sizes, values = part.value_lengths().to_numpy(zero_copy_only=False).astype(np.int64), part.flatten().to_numpy(zero_copy_only=False)
        row = np.repeat(np.arange(len(part)), sizes)
        out[at + row, np.arange(len(values)) - np.repeat(np.cumsum(sizes) - sizes, sizes)] = values
        at += len(part)
    return out


def _cell(ids: np.ndarray, q: np.ndarray, c_ids: np.ndarray, c: np.ndarray, k: int, dims: int):
    """(query ids, vec ids, scores) of the k best of each query (rows of ``q``) among the candidates (rows of ``c``), block by block."""
    blocks = []
    for at in range(0, len(c), BLOCK_ROWS):
        part = c[at : at + BLOCK_ROWS].T
        order = np.argsort(-np.square(part).sum(axis=1), kind="stable")  # heavy dimensions first
        own = c_ids[at : at + BLOCK_ROWS]
        blocks.append((own, np.ascontiguousarray(part[order]), order, dict(zip(own.tolist(), range(len(own))))))
    for at in range(0, len(q) if blocks else 0, QUERY_ROWS):
        some, asked = q[at : at + QUERY_ROWS].T, ids[at : at + QUERY_ROWS]
        floor = np.full(len(asked), -np.inf)  # the k-th best score so far prunes the later blocks
        kept: list[tuple[np.ndarray, np.ndarray]] = [(np.zeros(0, np.int64), np.zeros(0))] * len(asked)
        for own, block, order, place in blocks:
            same = np.array([place.get(v, -1) for v in asked.tolist()], np.int64)
            for j, (alive, scores) in enumerate(branch_and_bound(some[order], block, k, floor, dims, same)):
                every, points = np.concatenate([kept[j][0], own[alive]]), np.concatenate([kept[j][1], scores])
                top = best(every, points, k)
                kept[j] = every[top], points[top]
                if len(top) == k:
                    floor[j] = points[top[-1]]
        yield np.repeat(asked, [len(a) for a, _ in kept]), np.concatenate([a for a, _ in kept]), np.concatenate([s for _, s in kept])
