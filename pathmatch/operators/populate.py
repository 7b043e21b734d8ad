"""Candidate pairs of a pattern edge: a strategy for each upper bound, scanned from either side."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.stats import degrees, neighbour_costs, two_hop_costs, two_hop_counts
from ..sources.graphs import DataGraph
from .distance import DistanceProvider, MeetInMiddle


def neighbour_pairs(left: DataFrame, right: DataFrame, graph: DataGraph, scan: str = "out") -> DataFrame:
    """(vi, vj, d = 1) of adjacent candidates.

    out scans the neighbours of the left level, in those of the right; cost splits the left
    level by which of the two is modelled cheaper for the vertex.
    """
    if scan == "cost":
        cheap, dear = _split(left, right, graph)
        return neighbour_pairs(cheap, right, graph, "out").unionByName(neighbour_pairs(dear, right, graph, "in"))
    if scan == "out":
        found = left.join(graph.adj, F.col("v") == F.col("src")).select(F.col("src").alias("vi"), F.col("dst").alias("vj"))
        kept = found.join(right.select(F.col("v").alias("vj")), "vj", "left_semi")
    else:
        found = right.join(graph.adj, F.col("v") == F.col("src")).select(F.col("src").alias("vj"), F.col("dst").alias("vi"))
        kept = found.join(left.select(F.col("v").alias("vi")), "vi", "left_semi")
    return kept.select("vi", "vj", F.lit(1).alias("d"))


def _split(left: DataFrame, right: DataFrame, graph: DataGraph) -> tuple[DataFrame, DataFrame]:
    other, total = right.count(), graph.total or graph.vertices.count()
    out, into = neighbour_costs(F.col("deg"), other / max(1, total), other)
    rows = left.join(degrees(graph), "v").withColumn("cheap", out < into)
    return rows.where("cheap").select("v"), rows.where("not cheap").select("v")


def two_hop_pairs(left: DataFrame, right: DataFrame, graph: DataGraph, scan: str = "out") -> DataFrame:
    """(vi, vj, d) of candidates one or two hops apart; in merges the neighbours of both sides on the middle."""
    if scan == "cost":
        other, total = right.count(), graph.total or graph.vertices.count()
        mean = right.join(degrees(graph), "v").agg(F.avg("deg")).first()[0] or 0.0
        out, into = two_hop_costs(F.col("deg"), F.col("two_hop"), other / max(1, total), other, float(mean))
        rows = left.join(degrees(graph), "v").join(two_hop_counts(graph), "v").withColumn("cheap", out < into)
        return two_hop_pairs(rows.where("cheap").select("v"), right, graph, "out").unionByName(two_hop_pairs(rows.where("not cheap").select("v"), right, graph, "in"))
    near = left.join(graph.adj, F.col("v") == F.col("src")).select(F.col("src").alias("vi"), F.col("dst").alias("m"))
    if scan == "out":
        far = graph.through(near.select("vi", F.col("m").alias("src")), graph.adj, "src", "dst").select("vi", F.col("dst").alias("vj"), F.lit(2).alias("d"))
        both = far.unionByName(near.select("vi", F.col("m").alias("vj"), F.lit(1).alias("d")))
        both = both.join(right.select(F.col("v").alias("vj")), "vj", "left_semi")
    else:
        ends = right.join(graph.adj, F.col("v") == F.col("src")).select(F.col("src").alias("vj"), F.col("dst").alias("m"))
        both = graph.through(near, ends, "m", "vj").select("vi", "vj", F.lit(2).alias("d")).unionByName(neighbour_pairs(left, right, graph, "in").select("vi", "vj", "d"))
    return both.where("vi <> vj").groupBy("vi", "vj").agg(F.min("d").alias("d"))


def far_pairs(left: DataFrame, right: DataFrame, upper: int, provider: DistanceProvider) -> DataFrame:
    return provider.within(left, right, upper)


def populate(left: DataFrame, right: DataFrame, upper: int, graph: DataGraph, provider: DistanceProvider | None = None, strategies: int = 3, scan: str = "out") -> DataFrame:
    """(vi, vj, d) with distance <= upper; strategies = 1 leaves every bound to the distance provider."""
    if strategies == 3 and upper == 1:
        return neighbour_pairs(left, right, graph, scan)
    if strategies == 3 and upper == 2:
        return two_hop_pairs(left, right, graph, scan)
    return far_pairs(left, right, upper, provider or MeetInMiddle(graph))
