"""Connected components of links too many for one machine."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .exchange import lineage_cut


#: Links that one partition may hold.
LINKS_A_PART = 200_000


def components(links: DataFrame) -> DataFrame:
    """(node, label) for every node of the links (a, b): label is the smallest node reachable.

    Alternates two star steps until nothing changes: every larger neighbour of a node is linked to
    the smallest node around it, then every node's smaller neighbours are.  The number of rounds
    grows with the logarithm of the longest path; each is checkpointed in the shared folder.
    Self links and repeated links are fine; an empty table has no nodes.  Few links are kept in few
    partitions: each exchange writes files for each of its map tasks, whatever they hold."""
    lineage_cut(links.sparkSession)
    edges = links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct().checkpoint()
    seen = None
    parts = -(-edges.count() // LINKS_A_PART) or 1
    edges = edges.coalesce(parts)
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct().coalesce(parts)
        lower = large.groupBy("u").agg(F.min("v").alias("m")).coalesce(parts)
        joined = large.join(lower, "u")
        small = joined.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).coalesce(parts)
        edges = small.unionByName(lower.select("u", F.col("m").alias("v"))).distinct().coalesce(parts).checkpoint()
        now = tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if now == seen:
            break
        seen = now
    return edges.select(F.col("u").alias("node"), F.col("v").alias("label")).unionByName(edges.select(F.col("v").alias("node"), F.col("v").alias("label")).distinct())
