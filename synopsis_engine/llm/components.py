"""Connected components of a table of links, by rounds of large-star and small-star rewiring.

Each round is two aggregates and joins over the links; no link or label goes to the driver, only a count and a
checksum of each round. A round is cut with a checkpoint in the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut


def _large(links: DataFrame) -> DataFrame:
    """Neighbours larger than a node are tied to the least of its neighbours and itself."""
    both = links.select("u", "v").union(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.join(least, "u").where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("m").alias("v"))


def _small(links: DataFrame) -> DataFrame:
    """A node and its smaller neighbours are tied to the least of those."""
    down = links.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    ties = down.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where(F.col("u") != F.col("v"))
    return ties.union(least.select("u", F.col("m").alias("v")))


def _mark(links: DataFrame) -> tuple:
    return tuple(links.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).head())


def components(links: DataFrame) -> DataFrame:
    """node, root (the least node reachable) for every node of links(u, v), u and v of one orderable type."""
    now = cut(links.select("u", "v").where(F.col("u") != F.col("v")).distinct())
    mark = _mark(now)
    while True:
        now = cut(_small(_large(now).distinct()).distinct())
        new = _mark(now)
        if new == mark:
            break
        mark = new
    roots = now.select("v").distinct()
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).union(roots.select("v", "v"))
