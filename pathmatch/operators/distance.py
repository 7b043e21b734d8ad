"""Exact bounded distances: frontier expansion, meeting in the middle, hub labels, and a mix of them."""

from __future__ import annotations

from dataclasses import dataclass
from typing import Protocol

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.stats import degrees
from ..sources.graphs import DataGraph
from ..store import Store, numbered


class DistanceProvider(Protocol):
    def within(self, left: DataFrame, right: DataFrame, upper: int) -> DataFrame:
        """(vi, vj, d): d = distance <= upper, vi of left (v), vj of right (v), vi <> vj."""


def ball(graph: DataGraph, start: DataFrame, radius: int, avoid: DataFrame | None = None) -> DataFrame:
    """(s, v, d): everything within radius of each start vertex.

    Every round moves all that is known one edge further or leaves it where it is, and keeps
    the least distance, so the plan has one join and one aggregation for each round.
    avoid: vertices (v) that may not be passed nor reached.
    """
    found = start.select(F.col("v").alias("s"), F.col("v").alias("src"), F.lit(0).alias("d"))
    if not radius:
        return found.select("s", F.col("src").alias("v"), "d").distinct()
    steps = graph.steps()
    if avoid is not None:
        steps = steps.join(avoid.select(F.col("v").alias("dst")), "dst", "left_anti").select("src", "dst", "w")
    for _ in range(radius):
        moved = graph.through(found, steps, "src", "dst")
        found = moved.groupBy("s", F.col("dst").alias("src")).agg(F.min(F.col("d") + F.col("w")).alias("d"))
    return found.select("s", F.col("src").alias("v"), "d")


@dataclass
class FrontierBFS:
    graph: DataGraph

    def within(self, left: DataFrame, right: DataFrame, upper: int) -> DataFrame:
        found = ball(self.graph, left, upper).where("s <> v")
        return found.join(right, "v", "left_semi").select(F.col("s").alias("vi"), F.col("v").alias("vj"), "d")


@dataclass
class MeetInMiddle:
    """Balls of half the length around either side, joined where they meet."""

    graph: DataGraph

    def within(self, left: DataFrame, right: DataFrame, upper: int) -> DataFrame:
        near = ball(self.graph, left, (upper + 1) // 2).select(F.col("s").alias("vi"), F.col("v").alias("m"), F.col("d").alias("x"))
        far = ball(self.graph, right, upper // 2).select(F.col("s").alias("vj"), F.col("v").alias("m"), F.col("d").alias("y"))
        met = near.join(far, "m").where("vi <> vj")
        return met.groupBy("vi", "vj").agg(F.min(F.col("x") + F.col("y")).cast("int").alias("d"))


def build_hub_labels(graph: DataGraph, store: Store, max_depth: int | None = None, first: int = 32, growth: int = 64, budget: int | None = None) -> DataFrame:
    """(v, hub, d): a distance-aware two-hop cover, in batches of hubs from the highest degree down.

    A batch runs one breadth-first search for all of its hubs.  A vertex that the hubs of the
    first batch already answer at that distance gets no label and is not expanded, at the
    cost of at most `first` probes.  Other hubs prune nothing, which costs labels and never
    exactness.  max_depth bounds every
    search; the cover is then complete for distances up to it.

    budget: a further batch is searched only while its hubs x vertices stay below it.  The
    labels then answer for all paths through the hubs done, which ``hubs`` (v) of the result
    names; it is None where every vertex was one.
    """
    order = numbered(degrees(graph).select("v", "deg"), [F.desc("deg"), F.col("v")], store, "rank")
    order = store.save(order.select("v", (F.col("rank") + 1).alias("rank")), "hub-order")
    total, done, size = order.rows, 0, first
    labels = marks = None
    while done < total and not (budget and done and min(size, total - done) * total > budget):
        hubs = order.where((F.col("rank") > done) & (F.col("rank") <= done + size)).select(F.col("v").alias("hub"))
        seen = store.save(hubs.select("hub", F.col("hub").alias("v"), F.lit(0).alias("d")), "hub-0")
        front, depth = seen, 0
        mine = marks.join(hubs, marks["v"] == hubs["hub"]).select(marks["v"].alias("h"), marks["hub"].alias("via"), marks["d"].alias("x")) if marks is not None else None
        if mine is not None:
            mine = store.save(mine, "hub-own")
        while max_depth is None or depth < max_depth:
            depth += 1
            nxt = graph.through(front.select("hub", F.col("v").alias("src")), graph.adj, "src", "dst").select("hub", F.col("dst").alias("v")).distinct()
            nxt = nxt.join(seen.select("hub", "v"), ["hub", "v"], "left_anti")
            if mine is not None:
                known = nxt.join(mine, F.col("hub") == F.col("h")).join(marks.select(F.col("v").alias("w"), F.col("hub").alias("via2"), F.col("d").alias("y")), (F.col("v") == F.col("w")) & (F.col("via") == F.col("via2"))).where(F.col("x") + F.col("y") <= depth).select("hub", "v").distinct()
                nxt = nxt.join(known, ["hub", "v"], "left_anti")
            front = store.save(nxt.withColumn("d", F.lit(depth)), f"hub-{depth}")
            if not front.rows:
                break
            seen = seen.unionByName(front)
        found = seen.select("v", "hub", "d")
        grown = store.save(found if labels is None else labels.unionByName(found), "hub-labels")
        marks = grown if labels is None else marks
        labels, done, size = grown, done + size, size * growth
    if labels is None:
        labels = graph.spark.createDataFrame([], "v long, hub long, d int")
        labels.rows = 0
    labels.hubs = None if done >= total else order.where(F.col("rank") <= done).select("v")
    return labels


def distances(pairs: DataFrame, labels: DataFrame) -> DataFrame:
    """(vi, vj, d) of pairs (vi, vj): the least sum over hubs that both ends share; unreachable pairs go."""
    left = labels.select(F.col("v").alias("vi"), "hub", F.col("d").alias("x"))
    right = labels.select(F.col("v").alias("vj"), "hub", F.col("d").alias("y"))
    met = pairs.join(left, "vi").join(right, ["vj", "hub"])
    return met.groupBy("vi", "vj").agg(F.min(F.col("x") + F.col("y")).cast("int").alias("d"))


@dataclass
class HubLabels:
    """The distance index: ends meet at the hubs that both know."""

    labels: DataFrame

    def within(self, left: DataFrame, right: DataFrame, upper: int) -> DataFrame:
        near = left.join(self.labels, "v").where(F.col("d") <= upper).select(F.col("v").alias("vi"), "hub", F.col("d").alias("x"))
        far = right.join(self.labels, "v").where(F.col("d") <= upper).select(F.col("v").alias("vj"), "hub", F.col("d").alias("y"))
        met = near.join(far, "hub").where((F.col("vi") != F.col("vj")) & (F.col("x") + F.col("y") <= upper))
        return met.groupBy("vi", "vj").agg(F.min(F.col("x") + F.col("y")).cast("int").alias("d"))

    def exists(self, left: DataFrame, right: DataFrame, upper: int) -> DataFrame:
        """(v) of left with any partner: each hub keeps the two nearest of the other level, so no pair is made."""
        far = right.join(self.labels, "v").where(F.col("d") <= upper)
        nth = F.row_number().over(Window.partitionBy("hub").orderBy("d", "v"))
        best = far.withColumn("nth", nth).where("nth <= 2").groupBy("hub").agg(F.collect_list(F.struct("d", "v")).alias("two"))
        near = left.join(self.labels, "v").where(F.col("d") <= upper)
        met = near.join(best, "hub")
        return met.where(F.exists("two", lambda t: (t["v"] != F.col("v")) & (t["d"] + F.col("d") <= upper))).select("v").distinct()


def met_pairs(pairs: DataFrame, near: DataFrame, far: DataFrame) -> DataFrame:
    """(vi, vj, d) of given pairs whose balls near (vi, m, x) and far (vj, m, y) meet; no other pair is made."""
    met = pairs.select("vi", "vj").join(near, "vi").join(far, ["vj", "m"])
    return met.groupBy("vi", "vj").agg(F.min(F.col("x") + F.col("y")).cast("int").alias("d"))


def test_pairs(graph: DataGraph, pairs: DataFrame, upper: int, provider: DistanceProvider | None = None) -> DataFrame:
    """(vi, vj, d) of those given pairs that lie within upper hops: the bounded test, for pairs that are known."""
    ends = {e: pairs.select(F.col(e).alias("v")).distinct() for e in ("vi", "vj")}
    balls = lambda start, radius, avoid, names: ball(graph, start, radius, avoid).select(*[F.col(a).alias(b) for a, b in zip(("s", "v", "d"), names, strict=True)])
    avoid, found = None, None
    provider = provider.index() if hasattr(provider, "index") else provider
    if isinstance(provider, HubLabels | HubsAndMiddle):
        found = distances(pairs, provider.labels).where(F.col("d") <= upper)
        if isinstance(provider, HubLabels):
            return found
        avoid = provider.hubs
        ends = {e: v.join(avoid, "v", "left_anti") for e, v in ends.items()}
    around = met_pairs(pairs, balls(ends["vi"], (upper + 1) // 2, avoid, ("vi", "m", "x")), balls(ends["vj"], upper // 2, avoid, ("vj", "m", "y")))
    return around if found is None else found.unionByName(around).groupBy("vi", "vj").agg(F.min("d").alias("d"))


@dataclass
class HubsAndMiddle:
    """Written labels of the highest-degree vertices for paths through any of them, and meeting in the
    middle on the graph without them for the others.  Exact; the labels are hubs x vertices at most."""

    graph: DataGraph
    labels: DataFrame
    hubs: DataFrame

    def within(self, left: DataFrame, right: DataFrame, upper: int) -> DataFrame:
        through = HubLabels(self.labels).within(left, right, upper)
        start, end = left.join(self.hubs, "v", "left_anti"), right.join(self.hubs, "v", "left_anti")
        near = ball(self.graph, start, (upper + 1) // 2, self.hubs).select(F.col("s").alias("vi"), F.col("v").alias("m"), F.col("d").alias("x"))
        far = ball(self.graph, end, upper // 2, self.hubs).select(F.col("s").alias("vj"), F.col("v").alias("m"), F.col("d").alias("y"))
        around = near.join(far, "m").where("vi <> vj").select("vi", "vj", (F.col("x") + F.col("y")).alias("d"))
        return through.unionByName(around).groupBy("vi", "vj").agg(F.min("d").cast("int").alias("d"))


@dataclass
class HubPlusFrontier:
    """Distances through the highest-degree vertices, and a search that never enters them."""

    graph: DataGraph
    hubs: int = 32

    def within(self, left: DataFrame, right: DataFrame, upper: int) -> DataFrame:
        top = degrees(self.graph).orderBy(F.desc("deg"), "v").limit(self.hubs).select("v")
        reach = ball(self.graph, top, upper)
        near = reach.join(left, "v").select(F.col("v").alias("vi"), F.col("s").alias("hub"), F.col("d").alias("x"))
        far = reach.join(right, "v").select(F.col("v").alias("vj"), F.col("s").alias("hub"), F.col("d").alias("y"))
        through = near.join(far, "hub").where((F.col("vi") != F.col("vj")) & (F.col("x") + F.col("y") <= upper)).select("vi", "vj", (F.col("x") + F.col("y")).alias("d"))
        start = left.join(top, "v", "left_anti")
        around = ball(self.graph, start, upper, avoid=top).where("s <> v").join(right, "v", "left_semi").select(F.col("s").alias("vi"), F.col("v").alias("vj"), "d")
        return through.unionByName(around).groupBy("vi", "vj").agg(F.min("d").cast("int").alias("d"))


PROVIDERS = {"frontier": FrontierBFS, "middle": MeetInMiddle, "hybrid": HubPlusFrontier}
