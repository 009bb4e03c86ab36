"""Label counts around nodes: necessary conditions and ranking scores for matches."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.patterns import Pattern, distances, expand_copies
from ..sources.graph import PropertyGraph
from .topology import neighbourhood_counts


def hop_sketch(g: PropertyGraph, ids: DataFrame, k: int, mode: str = "exact") -> DataFrame:
    """(id, hop, label, cnt): nodes of each label within 1..k undirected hops, the node itself left out.

    upper: sums of the neighbours' counts instead of distinct ones; never too small, so still a
    sound filter, at the cost of k aggregations and no lists of neighbours."""
    if mode == "exact":
        out = []
        for hop in range(1, k + 1):
            near = neighbourhood_counts(g, ids, hop)
            out.append(near.select(F.col("center").alias("id"), F.lit(hop).alias("hop"), "label", F.col("n").alias("cnt")))
        return reduce(DataFrame.unionByName, out)
    both = g.edges.select(F.col("src").alias("id"), F.col("dst").alias("other"), F.col("dst_label").alias("label"))
    both = both.unionByName(g.edges.select(F.col("dst").alias("id"), F.col("src").alias("other"), F.col("src_label").alias("label"))).where("id <> other").distinct()
    first = both.groupBy("id", "label").agg(F.count("*").alias("cnt"))
    levels, last = [first.select("id", F.lit(1).alias("hop"), "label", "cnt")], first
    for hop in range(2, k + 1):
        ahead = both.select("id", "other").distinct().join(last.select(F.col("id").alias("other"), "label", "cnt"), "other").groupBy("id", "label").agg(F.sum("cnt").alias("cnt"))
        last = ahead.unionByName(first).groupBy("id", "label").agg(F.sum("cnt").alias("cnt"))
        levels.append(last.select("id", F.lit(hop).alias("hop"), "label", "cnt"))
    return reduce(DataFrame.unionByName, levels).join(ids.select("id").distinct(), "id", "left_semi")


def pattern_sketch(p: Pattern, k: int, node: str | None = None) -> list[tuple[int, str, int]]:
    """(hop, label, count) around a pattern node, x by default, copies expanded."""
    p = expand_copies(p)
    away = distances(p, node or p.x)
    out = []
    for hop in range(1, k + 1):
        counts: dict[str, int] = {}
        for n in p.nodes:
            if 1 <= away.get(n.name, k + 1) <= hop:
                counts[n.label] = counts.get(n.label, 0) + 1
        out += [(hop, label, c) for label, c in sorted(counts.items())]
    return out


def _needed(spark: SparkSession, p: Pattern, k: int) -> DataFrame:
    return F.broadcast(spark.createDataFrame(pattern_sketch(p, k) or [(1, "", 0)], "hop int, label string, need bigint"))  # one row for each hop and label of a pattern


def sketch_rows(g: PropertyGraph, candidates: DataFrame, p: Pattern, k: int, mode: str = "exact") -> DataFrame:
    """(id, hop, label, need, cnt): each candidate's counts beside what the pattern needs."""
    need = _needed(g.spark, p, k)
    grid = candidates.select("id").distinct().join(need)
    return grid.join(hop_sketch(g, candidates, k, mode), ["id", "hop", "label"], "left").fillna(0, ["cnt"])


def sketch_filter(g: PropertyGraph, candidates: DataFrame, p: Pattern, k: int, mode: str = "exact") -> DataFrame:
    """(id, keep): keep is false if some label is short, so no match can start there."""
    return sketch_rows(g, candidates, p, k, mode).groupBy("id").agg(F.bool_and(F.col("cnt") >= F.col("need")).alias("keep"))


def sketch_score(g: PropertyGraph, candidates: DataFrame, p: Pattern, k: int) -> DataFrame:
    """(id, score, rk) of the candidates that pass: the surplus summed over hops and labels, ranked."""
    rows = sketch_rows(g, candidates, p, k).groupBy("id").agg(F.sum(F.col("cnt") - F.col("need")).alias("score"), F.bool_and(F.col("cnt") >= F.col("need")).alias("keep")).where("keep")
    # ranks run over the candidates of one pattern, as a report
    return rows.select("id", "score", F.rank().over(Window.partitionBy(F.lit(0)).orderBy(F.col("score").desc())).alias("rk"))
