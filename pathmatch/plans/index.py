"""The candidate-pair index that grows while a pattern is drawn."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Pattern, PatternEdge
from ..operators.distance import DistanceProvider
from ..operators.populate import populate
from ..operators.prune import ends, fixpoint
from ..sources.graphs import DataGraph
from ..store import Store


@dataclass
class PairIndex:
    """Levels of candidates and, for processed edges, their pairs within the upper bound.

    Levels without a processed edge are label classes; the others are the ends of their
    pairs.  Only sizes are kept on the driver.
    """

    graph: DataGraph
    store: Store
    provider: DistanceProvider | None = None
    strategies: int = 3
    scan: str = "out"
    prunes: bool = True
    labels: dict[int, str] = field(default_factory=dict)
    edges: dict[int, PatternEdge] = field(default_factory=dict)
    tables: dict[int, DataFrame] = field(default_factory=dict)
    counters: dict[str, int] = field(default_factory=lambda: {"populated": 0, "rounds": 0, "peak": 0})
    counts: dict[int, int] = field(default_factory=dict)
    given: dict[int, DataFrame] = field(default_factory=dict)
    _classes: dict[str, int] = field(default_factory=dict)
    _sizes: dict[int, int] | None = None

    def add_vertex(self, q: int, label: str, candidates: DataFrame | None = None) -> None:
        """candidates: (v) in place of the label class."""
        if label is None:
            raise ValueError("a vertex needs a label")
        self.labels[q], self._sizes = label, None
        if candidates is not None:
            self.given[q] = self.store.save(candidates.select("v").distinct(), f"given-{q}")

    def level(self, q: int) -> DataFrame:
        """(v): the candidates of a pattern vertex that are left."""
        edge = min((x for x in self.edges.values() if q in (x.qi, x.qj)), key=lambda x: self.counts[x.e], default=None)
        if edge is None or not self.prunes:
            return self.given[q] if q in self.given else self.graph.candidates(self.labels[q])
        return self.tables[edge.e].select(F.col("vi" if edge.qi == q else "vj").alias("v")).distinct()

    def process_edge(self, edge: PatternEdge, settle: bool = True) -> None:
        """Populates an edge's pairs and prunes what they isolate; counts come with the writes."""
        found = populate(self.level(edge.qi), self.level(edge.qj), edge.upper, self.graph, self.provider, self.strategies, self.scan)
        table = self.store.save(found.select(F.lit(edge.e).alias("e"), "vi", "vj", "d"), f"edge-{edge.e}")
        self.tables[edge.e], self.counts[edge.e] = table, table.rows
        self.counters["populated"] += table.rows
        self.edges[edge.e], self._sizes = edge, None
        self.counters["peak"] = max(self.counters["peak"], sum(self.counts.values()))
        if settle:
            self.settle(edge)

    def settle(self, edge: PatternEdge, most: int | None = None) -> None:
        """Prunes the component of an edge to its fixpoint, or for at most so many jobs."""
        if not self.prunes:
            return
        group = next(c for c in self.components() if edge.qi in c)
        own = tuple(x for x in self.edges.values() if x.qi in group)
        if len(own) > 1:
            pairs, rounds = fixpoint(self.pairs(own), own, self.store, most)
            self.counters["rounds"] += rounds
            if rounds:
                for x in own:
                    self.tables[x.e], self.counts[x.e] = pairs.where(F.col("e") == x.e), pairs.totals[f"e{x.e}"]
        self._sizes = None

    def tighten(self, edge: PatternEdge) -> None:
        """A smaller upper bound of a processed edge: a filter on the stored distances."""
        table = self.store.save(self.tables[edge.e].where(F.col("d") <= edge.upper), f"tight-{edge.e}")
        self.tables[edge.e], self.counts[edge.e] = table, table.rows
        self.edges[edge.e], self._sizes = edge, None
        self.settle(edge)

    def reset(self, group: set[int]) -> list[PatternEdge]:
        """Takes the processed edges of a component back; its levels are label classes again."""
        gone = [x for x in self.edges.values() if x.qi in group]
        for x in gone:
            del self.edges[x.e], self.tables[x.e], self.counts[x.e]
        self._sizes = None
        return gone

    def components(self) -> list[set[int]]:
        return Pattern(self.labels, tuple(self.edges.values())).components()

    def pairs(self, edges: tuple[PatternEdge, ...] | None = None) -> DataFrame:
        """(e, vi, vj, d) of processed edges; ``rows`` is their number."""
        out, edges = None, edges or tuple(self.edges.values())
        for x in edges:
            out = self.tables[x.e] if out is None else out.unionByName(self.tables[x.e])
        if out is not None:
            out = out.select("e", "vi", "vj", "d")
            out.rows = sum(self.counts[x.e] for x in edges)
        return out

    def partners(self, e: int, q: int) -> DataFrame:
        """(v, partners): each candidate of q with its sorted partner set along edge e."""
        here, there = ("vi", "vj") if self.edges[e].qi == q else ("vj", "vi")
        return self.tables[e].groupBy(F.col(here).alias("v")).agg(F.array_sort(F.collect_set(there)).alias("partners"))

    def levels(self) -> DataFrame:
        """(q, v) of all levels."""
        out = None
        for q in sorted(self.labels):
            own = self.level(q).select(F.lit(q).alias("q"), "v")
            out = own if out is None else out.unionByName(own)
        return out

    def level_sizes(self) -> dict[int, int]:
        """Candidates of each level, counted in one job for all processed ones."""
        if self._sizes is None:
            touched = {q for x in self.edges.values() for q in (x.qi, x.qj)} if self.prunes else set()
            found: dict[int, int] = {}
            if touched:
                rows = ends(self.pairs(), tuple(self.edges.values())).groupBy("q").agg(F.countDistinct("v").alias("n")).collect()
                found = {r["q"]: r["n"] for r in rows}
            for q, label in self.labels.items():
                if q in self.given and q not in touched:
                    found[q] = self.given[q].rows
                elif q not in touched:
                    if label not in self._classes:
                        self._classes[label] = self.graph.candidates(label).count()
                    found[q] = self._classes[label]
            self._sizes = {q: found.get(q, 0) for q in self.labels}
        return self._sizes

    def size(self) -> dict[str, int]:
        """Candidates, pairs, and their total."""
        n = sum(self.counts.values())
        v = sum(self.level_sizes().values())
        return {"vertices": v, "pairs": n, "total": v + n}

    def size_table(self) -> DataFrame:
        """(kind, id, n): candidates of each level and pairs of each edge."""
        levels = self.levels().groupBy("q").agg(F.count(F.lit(1)).alias("n")).select(F.lit("level").alias("kind"), F.col("q").alias("id"), "n")
        pairs = self.pairs()
        if pairs is None:
            return levels
        return levels.unionByName(pairs.groupBy("e").agg(F.count(F.lit(1)).alias("n")).select(F.lit("edge").alias("kind"), F.col("e").alias("id"), "n"))
