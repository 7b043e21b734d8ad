"""Drawing sessions: the actions of a user, and when the work of each drawn edge is done."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Action, CostParams, Pattern, PatternEdge, drawing
from ..operators.enumerate import implied, join_order, matches, order_by_growth, order_by_pairs
from ..operators.distance import DistanceProvider, test_pairs
from ..sources.graphs import DataGraph
from ..store import Store
from .index import PairIndex

#: Candidate pairs of a far edge beyond which a session that holds leaves the edge to Run and to the ends of matches.
WIDE_PAIRS = 5_000_000
POLICIES = ("eager", "park_run", "park_idle", "all_at_run")


@dataclass
class ModelClock:
    """Charges far edges with their estimate and near ones with modelled scan steps: repeatable traces."""

    params: CostParams

    def charge(self, index: PairIndex, edge: PatternEdge, estimate: float, work) -> float:
        cost = estimate
        if edge.upper <= 2:
            sizes = index.level_sizes()
            cost = (sizes[edge.qi] + sizes[edge.qj]) * self.params.t_scan
        work()
        return cost

    def idle(self, step: float) -> float:
        return self.params.t_lat

    def wait(self) -> float:
        return 0.0


@dataclass
class WallClock:
    """Real work on the time line of a user who draws: a step lasts as long as it is said to.

    Work begins when its step is drawn or when earlier work ends, whatever is later; what is
    still undone when Run is pressed is waited for.
    """

    params: CostParams
    drawn: float = 0.0
    free: float = 0.0

    def charge(self, index: PairIndex, edge: PatternEdge, estimate: float, work) -> float:
        start = time.perf_counter()
        work()
        spent = time.perf_counter() - start
        self.free = max(self.free, self.drawn) + spent
        return spent

    def idle(self, step: float) -> float:
        """A step of so many seconds passes; what is left of the next one after the work that is due."""
        self.drawn += step
        return self.drawn + self.params.t_lat - max(self.free, self.drawn)

    def wait(self) -> float:
        """Seconds from Run until the work that was begun while drawing is done."""
        return max(0.0, self.free - self.drawn)


@dataclass
class Session:
    """One user on one graph.  apply() takes actions; run() gives the upper-bound matches.

    eager processes each edge as it is drawn; park_run leaves expensive ones until Run;
    park_idle takes them up in the idle rest of each drawing step; all_at_run parks all.
    """

    graph: DataGraph
    store: Store
    policy: str = "eager"
    params: CostParams = field(default_factory=CostParams)
    provider: DistanceProvider | None = None
    strategies: int = 3
    prunes: bool = True
    scan: str = "out"
    #: At Run, parked far edges between vertices that other edges join are tested on the ends of the
    #: matches so far, instead of being populated between whole levels.
    late: bool = False
    #: Far edges of more than WIDE_PAIRS candidate pairs wait for Run under every policy; one that is still so wide then
    #: and whose ends other edges join is not populated: it is implied by them or tested on the ends of the matches.
    holds: bool = False
    clock: object | None = None
    #: Says whether a fresh action has come in; idle work then stops before the next edge.
    pending: Callable[[], bool] = lambda: False
    pattern: Pattern = field(default_factory=Pattern)
    parked: list[int] = field(default_factory=list)
    trace: list[tuple] = field(default_factory=list)
    before_run: list[int] = field(default_factory=list)
    pairs_at_run: int | None = None
    waited: float = 0.0
    done: bool = False

    def __post_init__(self) -> None:
        if self.policy not in POLICIES:
            raise ValueError(f"policy is one of {POLICIES}")
        self.index = PairIndex(self.graph, self.store, self.provider, self.strategies, self.scan, self.prunes)
        self.clock = self.clock or ModelClock(self.params)

    # what a user does

    def apply(self, action: Action) -> DataFrame | None:
        idle = self.clock.idle(self.params.t_lat if action.kind == "vertex" else self.params.t_e)
        if action.kind == "vertex":
            self.pattern = Pattern({**self.pattern.labels, action.q: action.label}, self.pattern.edges)
            self.index.add_vertex(action.q, action.label)
        elif action.kind == "edge":
            edge = PatternEdge(action.e, action.qi, action.qj, action.lower, action.upper)
            self.pattern = Pattern(self.pattern.labels, (*self.pattern.edges, edge))
            idle -= self._arrive(edge)
        elif action.kind == "delete":
            idle -= self.delete(action.e)
        elif action.kind == "bounds":
            idle -= self.set_bounds(action.e, action.lower, action.upper)
        elif action.kind == "run":
            return self.run()
        else:
            raise ValueError(f"unknown action {action.kind}")
        if self.policy == "park_idle":
            self._probe(idle)
        return None

    def draw(self, pattern: Pattern) -> Session:
        for action in drawing(pattern, run=False):
            self.apply(action)
        return self

    def delete(self, e: int) -> float:
        """A parked edge just goes.  A processed one takes its component's index with it, whose other edges start anew."""
        edge = self.pattern.edge(e)
        self.pattern = self.pattern.without(e)
        if e in self.parked:
            self.parked.remove(e)
            self.trace.append(("drop", e, 0.0))
            return 0.0
        return self._redo(edge, keep=None)

    def set_bounds(self, e: int, lower: int, upper: int) -> float:
        old = self.pattern.edge(e)
        new = replace(old, lower=lower, upper=upper)
        self.pattern = Pattern(self.pattern.labels, tuple(new if x.e == e else x for x in self.pattern.edges))
        if e in self.parked or upper == old.upper:
            if e not in self.parked:
                self.index.edges[e] = new
            self.trace.append(("bounds", e, 0.0))
            return 0.0
        if upper < old.upper:
            self.index.tighten(new)
            self.trace.append(("tighten", e, 0.0))
            return 0.0
        return self._redo(old, keep=new)

    def run(self) -> DataFrame:
        """Processes what is parked, cheapest first, and returns the upper-bound matches."""
        self.pattern.check()
        self.before_run = [e for kind, e, _ in self.trace if kind == "process"]
        self.pairs_at_run = sum(self.index.counts.values())
        self.waited = self.clock.wait()
        held = self._closing() if self.late else []
        self.parked = [e for e in self.parked if e not in held]
        while self.parked:
            e = self._cheapest()
            if self.holds and self._is_wide(e) and self._joined_without((*held, e)):
                self.parked.remove(e)
                held.append(e)
            else:
                self._process(e, "drain")
        self.done = True
        return self._tested(held) if held else self.matches()

    def _closing(self) -> list[int]:
        """Parked far edges without which the pattern stays in one piece."""
        held: list[int] = []
        for e in self.parked:
            if self.pattern.edge(e).upper >= 3 and self._joined_without((*held, e)):
                held.append(e)
        return held

    def _joined_without(self, held: tuple[int, ...]) -> bool:
        return len(self.pattern.components([x for x in self.pattern.edges if x.e not in held])) == 1

    def _is_wide(self, e: int) -> bool:
        edge, sizes = self.pattern.edge(e), self.index.level_sizes()
        return edge.upper >= 3 and sizes[edge.qi] * sizes[edge.qj] > WIDE_PAIRS

    def _tested(self, held: list[int]) -> DataFrame:
        """Matches of the other edges whose ends also pass the held ones."""
        whole = self.pattern
        rest = tuple(x for x in whole.edges if x.e not in held)
        self.pattern = replace(whole, edges=rest)
        rows = self.matches()
        self.pattern = whole
        asked = [x for x in (whole.edge(e) for e in held) if not implied(x, rest)]
        rows = self.store.save(rows, "partial") if asked else rows
        for x in asked:
            ends = self.store.save(rows.select(F.col(f"q{x.qi}").alias("vi"), F.col(f"q{x.qj}").alias("vj")).where("vi <> vj").distinct(), "ends")
            self.trace.append(("test", x.e, round(ends.rows * self.params.t_avg, 6)))
            good = test_pairs(self.graph, ends, x.upper, self.provider)
            rows = rows.join(good.select(F.col("vi").alias(f"q{x.qi}"), F.col("vj").alias(f"q{x.qj}")), [f"q{x.qi}", f"q{x.qj}"], "left_semi")
        return rows.select([f"q{q}" for q in sorted(whole.labels)])

    def work_off(self) -> None:
        """Processes all parked edges, cheapest first."""
        while self.parked:
            self._process(self._cheapest(), "drain")

    def matches(self, limit: int | None = None, by_levels: bool = False) -> DataFrame:
        """All upper-bound matches; by_levels: vertices by increasing number of candidates instead of pairs."""
        if by_levels:
            order = join_order(self.pattern, self.index.level_sizes())
        elif self.holds:
            order = order_by_growth(self.pattern, self.index.counts, self.index.level_sizes())
        else:
            order = order_by_pairs(self.pattern, self.index.counts)
        sizes = self.index.level_sizes() if self.holds else None
        return matches(self.pattern, self.index.tables, order, self.index.level, limit=limit, counts=self.index.counts, sizes=sizes)

    # when its work is done

    def estimate(self, e: int) -> float:
        """Seconds to test all candidate pairs of an edge, from the levels as they are now."""
        edge, sizes = self.pattern.edge(e), self.index.level_sizes()
        return sizes[edge.qi] * sizes[edge.qj] * self.params.t_avg

    def is_expensive(self, e: int) -> bool:
        return self.pattern.edge(e).upper >= 3 and self.estimate(e) > self.params.t_e

    def _arrive(self, edge: PatternEdge) -> float:
        wait = self.policy == "all_at_run" or (self.holds and self._is_wide(edge.e)) or (self.policy in ("park_run", "park_idle") and self.is_expensive(edge.e))
        if wait:
            self.parked.append(edge.e)
            self.trace.append(("park", edge.e, round(self.estimate(edge.e), 6)))
            return 0.0
        return self._process(edge.e, "process")

    def _process(self, e: int, kind: str) -> float:
        edge = self.pattern.edge(e)
        cost = self.estimate(e) if edge.upper >= 3 else 0.0
        if e in self.parked:
            self.parked.remove(e)
        spent = self.clock.charge(self.index, edge, cost, lambda: self.index.process_edge(edge))
        self.trace.append((kind, e, round(cost, 6)))
        return spent

    def _cheapest(self) -> int:
        """Near edges cost nothing and go in drawing order, before far ones by their estimates."""
        drawn = [x.e for x in self.pattern.edges]
        return min(self.parked, key=lambda e: (self.estimate(e) if self.pattern.edge(e).upper >= 3 else 0.0, drawn.index(e)))

    def _probe(self, idle: float) -> None:
        """Takes up parked edges while the cheapest one fits the idle time that is left and no action comes in."""
        while self.parked and idle > 0 and not self.pending():
            e = self._cheapest()
            if self.pattern.edge(e).upper >= 3 and (self.estimate(e) > idle or (self.holds and self._is_wide(e))):
                break
            idle -= self._process(e, "process")

    def _redo(self, edge: PatternEdge, keep: PatternEdge | None) -> float:
        group = next(c for c in self.index.components() if edge.qi in c)
        gone = {x.e for x in self.index.reset(group)} - {edge.e} | ({keep.e} if keep else set())
        self.trace.append(("reset", edge.e, 0.0))
        spent = 0.0
        for e in [x.e for x in self.pattern.edges if x.e in gone]:
            if self.policy == "eager" and not (self.holds and self._is_wide(e)):
                spent += self._process(e, "process")
            elif self.policy in ("eager", "all_at_run") or self.is_expensive(e) or self.policy == "park_idle":
                self.parked.append(e)
                self.trace.append(("park", e, round(self.estimate(e), 6)))
            else:
                spent += self._process(e, "process")
        return spent

    def schedule(self) -> DataFrame:
        """(step, kind, e, estimate) of everything that was done."""
        rows = [(i, *t) for i, t in enumerate(self.trace)]
        return self.graph.spark.createDataFrame(rows, "step int, kind string, e int, estimate double")
