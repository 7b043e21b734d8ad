"""Pattern templates, their labels on each graph, and the experiments' parameters."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import CostParams, Pattern, PatternEdge
from ..operators.distance import DistanceProvider, HubLabels, HubsAndMiddle, MeetInMiddle, build_hub_labels
from ..operators.enumerate import dealt, implied, join_order, matches, order_by_growth, order_by_pairs
from ..operators.lower import lower_filter
from ..operators.populate import populate
from ..sources.graphs import DataGraph, graph
from ..store import BROADCAST_ROWS, Store
from .index import PairIndex
from .session import Session

#: Edges in drawing order, and default upper bounds on the two unweighted-label graphs.
SHAPES = {
    "T1": (((1, 2), (2, 3), (1, 3)), (1, 2, 3)),
    "T2": (((1, 2), (2, 3), (3, 4), (4, 1)), (1, 2, 1, 2)),
    "T3": (((1, 2), (2, 3), (1, 3), (1, 4)), (1, 2, 2, 1)),
    "T4": (((1, 2), (2, 3), (3, 4), (4, 5), (5, 1)), (1, 1, 2, 1, 2)),
    "T5": (((1, 2), (1, 3), (1, 4), (1, 5)), (1, 1, 1, 2)),
    "T6": (((1, 2), (2, 3), (1, 3), (1, 4), (4, 5), (1, 5)), (1, 2, 2, 1, 2, 2)),
}
LABELS = {"copurchase": ("N0", "N1", "N2", "N3", "N0"), "coorder": ("Brand#1", "Brand#2", "Brand#3", "Brand#4", "Brand#1")}
TRADE = {
    "T1": (("order", "part", "supplier"), (1, 1, 2)),
    "T2": (("customer", "order", "part", "supplier"), (1, 1, 1, 3)),
    "T3": (("order", "part", "supplier", "customer"), (1, 1, 2, 1)),
    "T4": (("nation", "customer", "order", "part", "supplier"), (1, 1, 1, 1, 1)),
    "T5": (("order", "part", "customer", "part", "supplier"), (1, 1, 1, 2)),
    "T6": (("order", "part", "supplier", "part", "customer"), (1, 1, 2, 1, 2, 1)),
}
TEMPLATES, GRAPHS = tuple(SHAPES), ("copurchase", "coorder", "trade")

#: Four-way comparison: changed upper bounds {edge: upper} by graph and template.
FOUR_WAY = {
    "trade": {"T1": {1: 5, 2: 1}, "T2": {1: 5}, "T3": {1: 5, 3: 1}, "T4": {1: 5}, "T5": {1: 4, 2: 1, 3: 1}, "T6": {1: 5, 5: 1, 6: 2}},
    "coorder": {"T1": {1: 5, 2: 5}, "T2": {1: 5, 2: 5}, "T3": {1: 5, 2: 5, 3: 1}, "T4": {1: 5, 2: 5}, "T5": {1: 5, 2: 5, 3: 1}, "T6": {1: 5, 2: 5, 5: 1, 6: 2}},
    "copurchase": {"T1": {1: 5, 2: 5}, "T2": {1: 5, 2: 5}, "T3": {1: 5, 2: 5, 3: 1}, "T4": {1: 5, 2: 5}, "T5": {1: 5, 2: 5, 3: 3}, "T6": {1: 5, 2: 5, 5: 1, 6: 2}},
}
#: Labels on trade whose widened edge joins suppliers and parts, with the other bounds.
TRADE_WIDE = {
    "T1": (("supplier", "part", "order"), (5, 1, 2)),
    "T2": (("supplier", "part", "order", "customer"), (5, 1, 1, 3)),
    "T3": (("supplier", "part", "nation", "part"), (5, 2, 1, 1)),
    "T4": (("supplier", "part", "order", "customer", "nation"), (5, 1, 1, 1, 1)),
    "T5": (("supplier", "part", "nation", "part", "customer"), (4, 1, 1, 2)),
    "T6": (("supplier", "part", "nation", "part", "order"), (5, 2, 2, 1, 1, 2)),
}
#: Upper-bound sweep: (graph, template) -> (fixed bounds, swept edges).
SWEEP = {("copurchase", "T2"): ({}, (1, 2)), ("copurchase", "T6"): ({5: 2, 6: 2}, (1, 2)), ("coorder", "T5"): ({3: 1, 4: 2}, (2,)), ("coorder", "T6"): ({4: 2, 5: 2, 6: 1}, (1, 3))}
UPPERS = (1, 3, 5, 10)
#: Drawing orders of the order experiment.
ORDERS = {"T1": ((1, 2, 3), (2, 1, 3), (3, 2, 1)), "T6": ((1, 2, 3, 4, 5, 6), (4, 1, 2, 3, 5, 6), (2, 3, 4, 1, 5, 6), (5, 6, 2, 3, 4, 1))}


def template(name: str, graph_name: str = "copurchase", uppers: dict[int, int] | None = None, ones: bool = False) -> Pattern:
    """A template on a graph; uppers changes single bounds, ones sets all to 1."""
    edges, bounds = SHAPES[name]
    labels: Iterable[str]
    if graph_name == "trade":
        labels, bounds = TRADE[name]
    else:
        labels = LABELS[graph_name][: max(q for e in edges for q in e)]
    bounds = [1 if ones else (uppers or {}).get(i, u) for i, u in enumerate(bounds, 1)]
    return Pattern.of(labels, [(*e, u) for e, u in zip(edges, bounds, strict=True)])


def four_way(name: str, graph_name: str) -> Pattern:
    """A template with the wide bounds of the four-way comparison."""
    if graph_name != "trade":
        return template(name, graph_name, FOUR_WAY[graph_name][name])
    labels, bounds = TRADE_WIDE[name]
    return Pattern.of(labels, [(*e, u) for e, u in zip(SHAPES[name][0], bounds, strict=True)])


_sizes: dict[tuple, dict[str, int]] = {}


def label_sizes(g: DataGraph, sf_dir: str) -> dict[str, int]:
    key = (g.spark.sparkContext.applicationId, sf_dir, g.name)
    if key not in _sizes:
        _sizes[key] = {r["label"]: r["n"] for r in g.labels().collect()}
    return _sizes[key]


def lazy_pairs(g: DataGraph, pattern: Pattern, provider: DistanceProvider | None = None, strategies: int = 3, scan: str = "out") -> dict[int, DataFrame]:
    """The pair table of every edge as a plan, the smaller level expanded first."""
    return {x.e: populate(g.candidates(pattern.labels[x.qi]), g.candidates(pattern.labels[x.qj]), x.upper, g, provider, strategies, scan) for x in pattern.edges}


#: Longest searches of the distance index that the engine builds (bounds beyond it get an index
#: without a limit), and hubs x vertices up to which it searches another batch of hubs.
INDEX_DEPTH, INDEX_BUDGET = 5, 500_000
_indexes: dict[tuple, DataFrame] = {}


def hub_labels(spark: SparkSession, sf_dir: str, graph_name: str, max_depth: int | None = None, budget: int | None = None) -> DataFrame:
    """The hub labels of a graph, built and written once for a Spark application and a folder."""
    key = (spark.sparkContext.applicationId, sf_dir, graph_name, max_depth, budget)
    if key not in _indexes:
        _indexes[key] = build_hub_labels(graph(spark, sf_dir, graph_name), Store(spark), max_depth, budget=budget)
    return _indexes[key]


def distance_index(spark: SparkSession, sf_dir: str, graph_name: str, upper: int = INDEX_DEPTH, depth: int = INDEX_DEPTH) -> DistanceProvider:
    """The distance provider of sessions and baselines, exact for distances up to `upper` and to `depth`.

    Hub labels of all vertices where they can be had within INDEX_BUDGET; else labels of the
    highest-degree hubs, and a search around them.
    """
    labels = hub_labels(spark, sf_dir, graph_name, depth if upper <= depth else None, INDEX_BUDGET)
    return HubLabels(labels) if labels.hubs is None else HubsAndMiddle(graph(spark, sf_dir, graph_name), labels, labels.hubs)


@dataclass
class LateIndex:
    """The distance index, built when it is asked for the first time, for distances up to the longest bound alone."""

    spark: SparkSession
    sf_dir: str
    graph_name: str
    upper: int

    def index(self) -> DistanceProvider:
        return distance_index(self.spark, self.sf_dir, self.graph_name, self.upper, min(self.upper, INDEX_DEPTH))

    def within(self, left: DataFrame, right: DataFrame, upper: int) -> DataFrame:
        return self.index().within(left, right, upper)


def _provider(spark: SparkSession, sf_dir: str, graph_name: str, pattern: Pattern, strategies: int) -> DistanceProvider | None:
    """The distance index if any edge will ask for it."""
    most = max((x.upper for x in pattern.edges), default=0)
    return distance_index(spark, sf_dir, graph_name, most) if most >= 3 or strategies == 1 else None


def build_index(g: DataGraph, pattern: Pattern, sizes: dict[str, int], provider: DistanceProvider | None = None, strategies: int = 3, candidates: dict[int, DataFrame] | None = None, most: int | None = 1) -> PairIndex:
    """The pair index of a whole pattern: near edges first, from small label classes on, wide ones
    between what is left, then `most` prune jobs (None: to the fixpoint)."""
    index = PairIndex(g, Store(g.spark), provider, strategies)
    for q, label in pattern.labels.items():
        index.add_vertex(q, label, (candidates or {}).get(q))
    left = list(pattern.edges)
    while left:
        known = {q for e in index.edges.values() for q in (e.qi, e.qj)}

        def cost(x: PatternEdge) -> tuple:
            met = (x.qi in known) + (x.qj in known)
            return x.upper if x.upper >= 3 else 0, -met, min(sizes.get(pattern.labels[q], 0) for q in (x.qi, x.qj)), x.e

        edge = min(left, key=cost)
        left.remove(edge)
        index.process_edge(edge, settle=False)
    if pattern.edges:
        index.settle(pattern.edges[0], most)
    return index


def match(spark: SparkSession, sf_dir: str, graph_name: str, pattern: Pattern, injective: bool = True, lower: str = "none", limit: int | None = None, strategies: int = 3, candidates: dict[int, DataFrame] | None = None, provider: DistanceProvider | None = None) -> DataFrame:
    """All matches, from a pruned pair index by joins that start at the edge with fewest pairs.

    lower: none leaves lower bounds to whoever opens a match, all filters by them.
    candidates: {pattern vertex: (v)} in place of label classes, for instance by similarity.
    """
    pattern.check()
    g = graph(spark, sf_dir, graph_name)
    provider = provider or (MeetInMiddle(g) if strategies == 3 else _provider(spark, sf_dir, graph_name, pattern, strategies))
    index = build_index(g, pattern, label_sizes(g, sf_dir), provider, strategies, candidates)
    rows = matches(pattern, index.tables, order_by_pairs(pattern, index.counts), index.level, injective, counts=index.counts)
    if candidates and injective:
        for a in pattern.labels:
            for b in pattern.labels:
                if a < b and pattern.labels[a] != pattern.labels[b]:
                    rows = rows.where(F.col(f"q{a}") != F.col(f"q{b}"))
    if lower == "all":
        rows = lower_filter(rows, pattern, g)
    return rows.limit(limit) if limit else rows


def lazy_match(spark: SparkSession, sf_dir: str, graph_name: str, pattern: Pattern) -> DataFrame:
    """The same rows in one plan without an index: whole pair tables, joined from the smallest label class on."""
    g = graph(spark, sf_dir, graph_name)
    sizes = label_sizes(g, sf_dir)
    order = join_order(pattern, {q: sizes.get(label, 0) for q, label in pattern.labels.items()})
    return matches(pattern, lazy_pairs(g, pattern), order, lambda q: g.candidates(pattern.labels[q]))


def pruned(spark: SparkSession, sf_dir: str, graph_name: str, pattern: Pattern) -> DataFrame:
    """(e, vi, vj, d) of the fully pruned index; every drawing order ends with the same."""
    g = graph(spark, sf_dir, graph_name)
    return build_index(g, pattern, label_sizes(g, sf_dir), MeetInMiddle(g), most=None).pairs()


def pruned_levels(pairs: DataFrame, pattern: Pattern) -> DataFrame:
    out = None
    for q in pattern.labels:
        x = next(x for x in pattern.edges if q in (x.qi, x.qj))
        own = pairs.where(F.col("e") == x.e).select(F.lit(q).alias("q"), F.col("vi" if x.qi == q else "vj").alias("v")).distinct()
        out = own if out is None else out.unionByName(own)
    return out


def session(spark: SparkSession, sf_dir: str, graph_name: str, policy: str = "eager", params: CostParams | None = None, **how) -> Session:
    """A drawing session; provider None stands for meeting in the middle."""
    return Session(graph(spark, sf_dir, graph_name), Store(spark), policy, params or CostParams(), **how)


def drawn(spark: SparkSession, sf_dir: str, graph_name: str, pattern: Pattern, policy: str = "eager", **how) -> Session:
    """A session on the distance index that has drawn the pattern and pressed Run."""
    how.setdefault("provider", _provider(spark, sf_dir, graph_name, pattern, how.get("strategies", 3)))
    s = session(spark, sf_dir, graph_name, policy, **how).draw(pattern)
    s.run()
    return s


def drawn_matches(spark: SparkSession, sf_dir: str, graph_name: str, pattern: Pattern, policy: str = "eager", **how) -> DataFrame:
    """The matches of a drawing session that makes no pairs of edges which are too wide."""
    provider = LateIndex(spark, sf_dir, graph_name, max(x.upper for x in pattern.edges))
    return session(spark, sf_dir, graph_name, policy, provider=provider, holds=True, **how).draw(pattern).run()


def late_matches(spark: SparkSession, sf_dir: str, graph_name: str, pattern: Pattern) -> DataFrame:
    """Park-to-run whose far closing edges are tested on the matches of the others."""
    return drawn_matches(spark, sf_dir, graph_name, pattern, "park_run", late=True)


_links: dict[tuple, dict[tuple[str, str], int]] = {}


def label_links(g: DataGraph, sf_dir: str) -> dict[tuple[str, str], int]:
    """How many edges lead from vertices of one label to those of another."""
    key = (g.spark.sparkContext.applicationId, sf_dir, g.name)
    if key not in _links:
        ends = [g.vertices.select(F.col("v").alias(c), F.col("label").alias(f"{c}_label")) for c in ("src", "dst")]
        found = g.adj.join(ends[0], "src").join(ends[1], "dst").groupBy("src_label", "dst_label").agg(F.count(F.lit(1)).alias("n"))
        _links[key] = {(r["src_label"], r["dst_label"]): r["n"] for r in found.collect()}
    return _links[key]


def expected_pairs(edge: PatternEdge, pattern: Pattern, sizes: dict[str, int], links: dict[tuple[str, str], int]) -> int:
    """Walks of at most the upper bound between the label classes at both ends, or all pairs if those are fewer."""
    a, b = pattern.labels[edge.qi], pattern.labels[edge.qj]
    now, walks = {a: float(sizes.get(a, 0))}, 0.0
    for _ in range(edge.upper):
        nxt: dict[str, float] = {}
        for (x, y), n in links.items():
            if x in now:
                nxt[y] = nxt.get(y, 0.0) + now[x] * n / max(1, sizes.get(x, 0))
        now = nxt
        walks += now.get(b, 0.0)
    return int(min(walks, sizes.get(a, 0) * sizes.get(b, 0)))


def no_index(spark: SparkSession, sf_dir: str, graph_name: str, pattern: Pattern, provider: DistanceProvider | None = None) -> DataFrame:
    """Baseline after Run without a pair index: partial matches grow vertex by vertex, each edge by
    tests on the distance index.  The partial matches before the last step are written.

    The order keeps partial matches few by what the labels let expect, and no test is made where the
    edges so far imply it.
    """
    g, store = graph(spark, sf_dir, graph_name), Store(spark)
    sizes, links = label_sizes(g, sf_dir), label_links(g, sf_dir)
    likely = {x.e: expected_pairs(x, pattern, sizes, links) for x in pattern.edges}
    order = order_by_growth(pattern, likely, {q: sizes.get(label, 0) for q, label in pattern.labels.items()})
    known: list[PatternEdge] = []
    steps: list[list[PatternEdge]] = []
    for i, q in enumerate(order[1:], 1):
        asked = sorted((x for x in pattern.edges if q in (x.qi, x.qj) and x.other(q) in order[:i]), key=lambda x: likely[x.e])
        steps.append([])
        for x in asked:
            if not steps[-1] or not implied(x, known):
                steps[-1].append(x)
                known.append(x)
    provider = provider or LateIndex(spark, sf_dir, graph_name, max((x.upper for x in known), default=1))
    rows = g.candidates(pattern.labels[order[0]]).select(F.col("v").alias(f"q{order[0]}"))
    now = sizes.get(pattern.labels[order[0]], 0)
    for i, (q, asked) in enumerate(zip(order[1:], steps, strict=True), 1):
        right, done = g.candidates(pattern.labels[q]), order[:i]
        for k, x in enumerate(asked):
            if k:
                rows = store.save(rows, f"partial-{i}-{k}")
                right = rows.select(F.col(f"q{q}").alias("v")).distinct()
            r = x.other(q)
            left = rows.select(F.col(f"q{r}").alias("v")).distinct()
            near = populate(left, right, x.upper, g, provider, strategies=1).select(F.col("vi").alias(f"q{r}"), F.col("vj").alias(f"q{q}"))
            if likely[x.e] <= BROADCAST_ROWS:
                near = store.save(near, f"near-{i}-{k}")
                if k == 0:
                    rows = dealt(rows, now, now * near.rows / max(1, min(now, sizes.get(pattern.labels[r], 0))), [f"q{r}"])
                near = F.broadcast(near) if near.rows <= BROADCAST_ROWS else near
            rows = rows.join(near, f"q{r}") if k == 0 else rows.join(near, [f"q{r}", f"q{q}"], "left_semi")
            for same in pattern.same_label(q):
                if k == 0 and same in done:
                    rows = rows.where(F.col(f"q{same}") != F.col(f"q{q}"))
        if i < len(order) - 1:
            rows = store.save(rows, f"partial-{i}")
            now = rows.rows
    return rows.select([f"q{q}" for q in sorted(pattern.labels)])
