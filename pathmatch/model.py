"""Patterns, drawing actions and cost parameters: driver objects no larger than a pattern."""

from __future__ import annotations

import re
from collections.abc import Iterable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class PatternEdge:
    e: int
    qi: int
    qj: int
    lower: int = 1
    upper: int = 1

    def __post_init__(self) -> None:
        if self.qi == self.qj:
            raise ValueError(f"edge {self.e} is a self-loop")
        if not 1 <= self.lower <= self.upper:
            raise ValueError(f"edge {self.e} needs 1 <= lower <= upper")

    def other(self, q: int) -> int:
        return self.qj if q == self.qi else self.qi


@dataclass(frozen=True)
class Pattern:
    """Labelled vertices and length-bounded edges; ``check`` says whether it may be run."""

    labels: dict[int, str] = field(default_factory=dict)
    edges: tuple[PatternEdge, ...] = ()

    def __post_init__(self) -> None:
        if any(label is None for label in self.labels.values()):
            raise ValueError("a pattern vertex needs a label")
        seen: set[frozenset] = set()
        for edge in self.edges:
            if edge.qi not in self.labels or edge.qj not in self.labels:
                raise ValueError(f"edge {edge.e} names an unknown vertex")
            pair = frozenset((edge.qi, edge.qj))
            if pair in seen:
                raise ValueError(f"edge {edge.e} repeats a pair of vertices")
            seen.add(pair)

    @staticmethod
    def of(labels: Iterable[str], edges: Iterable[tuple]) -> Pattern:
        """Vertices numbered from 1; edges (qi, qj), (qi, qj, upper) or (qi, qj, lower, upper)."""
        made = []
        for i, (qi, qj, *bounds) in enumerate(edges, 1):
            lower, upper = (1, *bounds) if len(bounds) == 1 else (bounds or (1, 1))
            made.append(PatternEdge(i, qi, qj, lower, upper))
        return Pattern(dict(enumerate(labels, 1)), tuple(made))

    def edge(self, e: int) -> PatternEdge:
        return next(x for x in self.edges if x.e == e)

    def with_edge(self, edge: PatternEdge) -> Pattern:
        return replace(self, edges=(*[x for x in self.edges if x.e != edge.e], edge))

    def without(self, e: int) -> Pattern:
        return replace(self, edges=tuple(x for x in self.edges if x.e != e))

    def bounds(self, changes: dict[int, tuple[int, int]]) -> Pattern:
        return replace(self, edges=tuple(replace(x, lower=changes[x.e][0], upper=changes[x.e][1]) if x.e in changes else x for x in self.edges))

    def ordered(self, sequence: Iterable[int]) -> Pattern:
        return replace(self, edges=tuple(self.edge(e) for e in sequence))

    def components(self, edges: Iterable[PatternEdge] | None = None) -> list[set[int]]:
        """Vertices joined by the given edges (default: all), as sets."""
        up = {q: q for q in self.labels}

        def root(q: int) -> int:
            while up[q] != q:
                q = up[q]
            return q

        for edge in self.edges if edges is None else edges:
            up[root(edge.qi)] = root(edge.qj)
        groups: dict[int, set[int]] = {}
        for q in self.labels:
            groups.setdefault(root(q), set()).add(q)
        return sorted(groups.values(), key=min)

    def check(self) -> None:
        if not self.labels:
            raise ValueError("the pattern is empty")
        if len(self.components()) > 1:
            raise ValueError("the pattern is not connected")

    def same_label(self, q: int) -> list[int]:
        return [r for r in self.labels if r != q and self.labels[r] == self.labels[q]]

    def nodes_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(sorted(self.labels.items()), "q int, label string")

    def edges_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([(x.e, x.qi, x.qj, x.lower, x.upper) for x in self.edges], "e int, qi int, qj int, lower int, upper int")

    def text(self) -> str:
        """The form that parse_pattern reads."""
        parts = [f"(q{x.qi}:{self.labels[x.qi]})-[{x.lower}..{x.upper}]-(q{x.qj}:{self.labels[x.qj]})" for x in self.edges]
        return ", ".join(parts or [f"(q{q}:{label})" for q, label in self.labels.items()])


NODE = re.compile(r"\(\s*(\w+)\s*(?::\s*([^)]+?)\s*)?\)")
EDGE = re.compile(r"\s*-\s*(?:\[\s*(?:(\d+)\s*\.\.\s*)?(\d+)\s*\]\s*-\s*)?")


def parse_pattern(text: str) -> Pattern:
    """Reads ``(a:N0)-[1..2]-(b:N1), (b)-[3]-(c:N2)``: [u] is 1..u, a bare - is 1..1."""
    names: dict[str, int] = {}
    labels: dict[int, str] = {}
    edges: list[PatternEdge] = []
    at, before, bounds = 0, None, None
    while at < len(text):
        node = NODE.match(text, at)
        if not node:
            raise ValueError(f"a vertex is expected at {text[at : at + 20]!r}")
        name, label = node.groups()
        q = names.setdefault(name, len(names) + 1)
        if label:
            labels[q] = label
        if before is not None:
            edges.append(PatternEdge(len(edges) + 1, before, q, *bounds))
        at, before = node.end(), None
        gap = re.match(r"\s*,\s*", text[at:])
        if gap:
            at += gap.end()
        elif at < len(text):
            link = EDGE.match(text, at)
            if not link or not link.group().strip():
                raise ValueError(f"an edge is expected at {text[at : at + 20]!r}")
            lower, upper = link.groups()
            before, bounds = q, (int(lower or 1), int(upper or 1))
            at = link.end()
    if before is not None:
        raise ValueError("the last edge has no end")
    if set(names.values()) - set(labels):
        raise ValueError("a vertex has no label")
    return Pattern(labels, tuple(edges))


@dataclass(frozen=True)
class Action:
    """One drawing step: vertex, edge, delete, bounds or run."""

    kind: str
    q: int | None = None
    label: str | None = None
    e: int | None = None
    qi: int | None = None
    qj: int | None = None
    lower: int = 1
    upper: int = 1


def drawing(pattern: Pattern, run: bool = True) -> list[Action]:
    """The actions that draw a pattern edge by edge, each vertex just before it is needed."""
    out, seen = [], set()
    for x in pattern.edges:
        for q in (x.qi, x.qj):
            if q not in seen:
                seen.add(q)
                out.append(Action("vertex", q=q, label=pattern.labels[q]))
        out.append(Action("edge", e=x.e, qi=x.qi, qj=x.qj, lower=x.lower, upper=x.upper))
    for q in pattern.labels:
        if q not in seen:
            out.append(Action("vertex", q=q, label=pattern.labels[q]))
    return [*out, Action("run")] if run else out


@dataclass(frozen=True)
class CostParams:
    """Seconds: a distance test, drawing an edge, the shortest drawing step, a modelled scan step."""

    t_avg: float = 1e-3
    t_e: float = 2.0
    t_lat: float = 2.0
    t_scan: float = 1e-6


@dataclass(frozen=True)
class LatencyModel:
    """Drawing times in seconds: move, select, drag, edge, bounds."""

    move: float = 1.0
    select: float = 1.0
    drag: float = 1.0
    edge: float = 2.0
    bounds: float = 1.0

    def vertex_time(self) -> float:
        return self.move + self.select + self.drag

    def edge_time(self, with_bounds: bool = False) -> float:
        return self.edge + (self.bounds if with_bounds else 0.0)

    def t_lat(self) -> float:
        """The least time that any drawing step leaves."""
        return min(self.vertex_time(), self.edge_time())
