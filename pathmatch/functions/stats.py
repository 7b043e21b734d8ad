"""Per-vertex and per-label statistics, and the modelled costs of the scans."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import CostParams
from ..sources.graphs import DataGraph
from ..store import Store, numbered


def degrees(graph: DataGraph) -> DataFrame:
    """v, deg of every vertex, 0 for isolated ones."""
    if graph.deg is not None:
        return graph.deg
    found = graph.adj.groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("deg"))
    return graph.vertices.select("v").join(found, "v", "left").select("v", F.coalesce("deg", F.lit(0)).alias("deg"))


def two_hop_counts(graph: DataGraph, mode: str = "exact") -> DataFrame:
    """v, two_hop: other vertices within two hops; hll sends sketches instead of neighbours."""
    near = graph.adj.select(F.col("src").alias("v"), F.col("dst").alias("m"))
    if mode == "hll":
        own = near.groupBy("v").agg(F.expr("hll_sketch_agg(m)").alias("s"))
        via = near.join(own.select(F.col("v").alias("m"), "s"), "m").select("v", "s")
        both = own.select("v", "s").unionByName(via)
        found = both.groupBy("v").agg(F.expr("hll_sketch_estimate(hll_union_agg(s))").alias("two_hop"))
        return graph.vertices.select("v").join(found, "v", "left").select("v", F.greatest(F.coalesce(F.col("two_hop") - 1, F.lit(0)), F.lit(0)).cast("long").alias("two_hop"))
    far = near.join(graph.adj.select(F.col("src").alias("m"), F.col("dst").alias("w")), "m").select("v", "w")
    reach = far.unionByName(near.select("v", F.col("m").alias("w"))).where("v <> w").distinct()
    found = reach.groupBy("v").agg(F.count(F.lit(1)).alias("two_hop"))
    return graph.vertices.select("v").join(found, "v", "left").select("v", F.coalesce("two_hop", F.lit(0)).alias("two_hop"))


def label_stats(graph: DataGraph) -> DataFrame:
    """label, n and p, the chance that a vertex has the label."""
    counts = graph.labels()
    total = counts.agg(F.sum("n").alias("total"))
    return counts.crossJoin(F.broadcast(total)).select("label", "n", (F.col("n") / F.col("total")).alias("p"))


def log2_steps(n: Column) -> Column:
    """Steps of a search among n sorted entries, at least one."""
    return F.greatest(F.lit(1.0), F.log2(F.greatest(n, F.lit(1)).cast("double")))


def neighbour_costs(deg: Column, p: float, other: int) -> tuple[Column, Column]:
    """Modelled steps for one candidate: scan its neighbours, or probe them with the other level."""
    out = deg + deg * F.lit(p) * log2_steps(F.lit(other))
    return out, F.lit(float(other)) * log2_steps(deg)


def two_hop_costs(deg: Column, two_hop: Column, p: float, other: int, other_deg: float) -> tuple[Column, Column]:
    """The same for two hops: all vertices within them, or merged neighbour lists for each of the other level."""
    out = two_hop + two_hop * F.lit(p) * log2_steps(F.lit(other))
    return out, F.lit(float(other)) * (deg + F.lit(other_deg))


def scan_costs(graph: DataGraph, label_i: str, label_j: str) -> DataFrame:
    """v, out_cost, in_cost, choice of each vertex of label_i towards label_j for upper bound 1; a tie is probed."""
    total = graph.vertices.count()
    other = graph.candidates(label_j).count()
    out, into = neighbour_costs(F.col("deg"), other / total, other)
    rows = graph.candidates(label_i).join(degrees(graph), "v").withColumns({"out_cost": out, "in_cost": into})
    return rows.select("v", F.round("out_cost", 6).alias("out_cost"), F.round("in_cost", 6).alias("in_cost"), F.when(F.col("out_cost") < F.col("in_cost"), "out").otherwise("in").alias("choice"))


def te_from_events(events: DataFrame, scale: float = 19150.0) -> DataFrame:
    """users, gaps and t_e: the mean gap between a user's successive events, in drawing seconds."""
    before = F.lag("ts").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    micros = lambda t: F.unix_micros(t.cast("timestamp"))
    gaps = events.select("user_id", ((micros(F.col("ts")) - micros(before)) / F.lit(1e6)).alias("gap")).where("gap is not null")
    return gaps.agg(F.countDistinct("user_id").alias("users"), F.count(F.lit(1)).alias("gaps"), F.round(F.avg("gap") / F.lit(scale), 6).alias("t_e"))


def drawn_pairs(graph: DataGraph, n: int, seed: int = 7) -> DataFrame:
    """(vi, vj): n repeatable pairs, each vertex drawn by its rank modulo the number of vertices."""
    total = graph.vertices.count()
    ranks = numbered(graph.vertices.select("v"), ["v"], Store(graph.spark), "r")
    drawn = graph.spark.range(n).select("id", F.pmod(F.col("id") * 7919 + seed, F.lit(total)).alias("x"), F.pmod(F.col("id") * 104729 + 31 * seed, F.lit(total)).alias("y"))
    left, right = ranks.select(F.col("v").alias("vi"), F.col("r").alias("x")), ranks.select(F.col("v").alias("vj"), F.col("r").alias("y"))
    return drawn.join(left, "x").join(right, "y").where("vi <> vj").select("vi", "vj").distinct()


def calibrate(graph: DataGraph, lookup: Callable[[DataFrame], DataFrame], n: int = 1_000_000, params: CostParams | None = None) -> tuple[CostParams, dict]:
    """Cost parameters whose t_avg is the mean time of n drawn distance queries, and what was measured.

    lookup gives the distances of pairs (vi, vj).  The pairs are drawn and written first, so
    the clock runs over the queries alone.
    """
    store = Store(graph.spark)
    pairs = store.save(drawn_pairs(graph, n), "drawn")
    start = time.perf_counter()
    lookup(pairs).write.format("noop").mode("overwrite").save()
    spent = time.perf_counter() - start
    store.drop(pairs)
    found = {"pairs": pairs.rows, "seconds": spent, "pairs_per_second": pairs.rows / max(spent, 1e-9), "t_avg": spent / max(1, pairs.rows)}
    return replace(params or CostParams(), t_avg=found["t_avg"]), found
