"""Cost model of signatures, in thousandths and whole numbers, so that every engine agrees to the last digit.

A signature's cost is what scanning the lists of its tiles takes plus a weighted estimate of the verifications that its
positions cause: 1000 * scan + mu * work * estimate, mu and the estimate being in thousandths.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def q_upper(length: int, k: int) -> int:
    """Longest gram of which k + 2 fit a read of ``length``."""
    return length // (k + 2)


def q_good(length: int, k: int) -> int:
    """Gram length that leaves the choice of signatures some room."""
    return length // (k + 3)


def work(length: int, k: int, distance: str) -> int:
    """Symbols compared to verify a position: the read's for mismatches, the band's for edits."""
    return length if distance == "hamming" else k * (length + k)


def estimate_milli(least: Column, length: Column, q: int, mode: str = "scaled") -> Column:
    """Estimated positions of a segment from the least frequency of its grams; exact for a single gram."""
    if mode == "min":
        return least * 1000
    return F.when(length == q, least * 1000).otherwise(F.expr("0") + F.floor(least * 1000 / F.greatest(length - q, F.lit(1)))).cast("long")


def cost_milli(scan: Column, estimate: Column, mu_milli: int, work_: int) -> Column:
    return (scan * 1000 + F.floor(estimate * F.lit(mu_milli * work_) / 1000)).cast("long")


def tiles(b: int, e: int, q: int) -> list[int]:
    """Offsets of the grams that tile [b..e]: every q from b on, the last anchored at the end."""
    offs = list(range(b, e - q + 2, q))
    return offs if offs[-1] == e - q + 1 else [*offs, e - q + 1]


def cheapest_tiles(freqs, b: int, e: int, q: int) -> list[int]:
    """Offsets of the grams that tile [b..e] with the least summed frequency; of equal ones the least offsets from the end on."""
    last = e - q + 1
    best, way = {b: int(freqs[b])}, {}
    for o in range(b + 1, last + 1):
        way[o] = min(range(max(b, o - q), o), key=lambda p: (best[p], p))
        best[o] = best[way[o]] + int(freqs[o])
    out = [last]
    while out[-1] != b:
        out.append(way[out[-1]])
    return out[::-1]


def tiles_sql(b: Column, e: Column, q: int) -> Column:
    last = e - q + 1
    return F.array_distinct(F.concat(F.sequence(b, last, F.lit(q)), F.array(last)))
