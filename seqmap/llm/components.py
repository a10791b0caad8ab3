"""Connected components of a link table: alternating large and small stars, one written table a half-round.

Nothing is collected; links meet their node's least neighbour in a join whose sides are both plain shuffles of
written tables, so Spark can split the links of a node that has very many.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import settle


def _least(links: DataFrame) -> DataFrame:
    """(u, m): the least of each node and its neighbours; counted before the shuffle."""
    return settle(links.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")), "least_neighbours")


def components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """(u, root) of every node that has a link (columns u, v): the least node that it reaches."""
    def plain(df: DataFrame) -> DataFrame:
        return df.filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()

    edges = settle(plain(links), "links")
    told = None
    for _ in range(rounds):
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = both.join(_least(both), "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = settle(plain(large), "large_star")
        low = _least(large)
        small = large.join(low, "u")
        edges = settle(plain(small.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v")))), "small_star")
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == told:
            return edges.select("u", F.col("v").alias("root")).unionByName(edges.select(F.col("v").alias("u"), F.col("v").alias("root")).distinct())
        told = now
    raise RuntimeError("components did not settle")
