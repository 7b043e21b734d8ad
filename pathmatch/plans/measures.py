"""What the experiments measure, as rows."""

from __future__ import annotations

import threading
import time
import uuid
from collections.abc import Callable, Iterator
from dataclasses import asdict, dataclass, field

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.stats import calibrate
from ..model import Action, Pattern, PatternEdge, drawing
from ..operators.counting import LEAF_EDGES, MOST_WALKS, TASK_EDGES, count_within, find_hubs, held_counts, hub_masks, two_step_walks, without_leaves
from ..operators.distance import distances
from ..operators.lower import explain, first_rows
from ..sources.graphs import DataGraph, graph
from ..sources.tables import table
from ..store import Store
from . import workloads as w
from .index import PairIndex
from .session import Session, WallClock


@dataclass(frozen=True)
class Measure:
    run: str
    policy: str
    template: str
    graph: str
    name: str
    value: float
    unit: str


class CutOff(Exception):
    """Work that was stopped because its time was up."""


def cut_after(spark: SparkSession, seconds: float | None, work: Callable):
    """Runs work; when its time is up, the running Spark jobs are cancelled and CutOff is raised."""
    if seconds is None:
        return work()
    group, late = f"cut-{uuid.uuid4().hex}", threading.Event()

    def stop() -> None:
        late.set()
        spark.sparkContext.cancelJobGroup(group)

    spark.sparkContext.setJobGroup(group, "work with a time limit", True)
    timer = threading.Timer(seconds, stop)
    timer.start()
    try:
        out = work()
    except Exception as e:
        if late.is_set():
            raise CutOff from e
        raise
    finally:
        timer.cancel()
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    if late.is_set():
        raise CutOff
    return out


@dataclass
class Recorder:
    """Collects measures of runs: wait after Run, building time, sizes, changes, and runs cut off."""

    spark: SparkSession | None = None
    limit_s: float | None = None
    rows: list[Measure] = field(default_factory=list)

    def add(self, run: str, policy: str, template: str, graph_name: str, name: str, value: float, unit: str) -> None:
        self.rows.append(Measure(run, policy, template, graph_name, name, float(value), unit))

    def timed(self, run: str, policy: str, template: str, graph_name: str, name: str, work: Callable, extra: Callable[[], float] = lambda: 0.0):
        """Runs work within the limit and records its seconds; one that is cut off is recorded as not finished."""
        start = time.perf_counter()
        try:
            out = cut_after(self.spark, self.limit_s, work) if self.spark else work()
        except CutOff:
            self.add(run, policy, template, graph_name, "dnf", time.perf_counter() - start, "sec")
            return None
        self.add(run, policy, template, graph_name, name, time.perf_counter() - start + extra(), "sec")
        return out

    def session(self, run: str, spark: SparkSession, sf_dir: str, graph_name: str, name: str, policy: str, pattern: Pattern | None = None, **how) -> Session:
        """Draws and runs a template on a wall clock: the wait after Run, building time and sizes.

        The wait is what is undone of the work begun while drawing, the work done after Run,
        and the count of all matches.  policy late: park_run whose closing edges are tested late.
        """
        pattern = pattern or w.template(name, graph_name)
        how = {**how, "late": True} if policy == "late" else how
        s = w.session(spark, sf_dir, graph_name, "park_run" if policy == "late" else policy, **how)
        s.clock = WallClock(s.params)
        if self.timed(run, policy, name, graph_name, "draw_time", lambda: s.draw(pattern)) is None:
            return s
        rows = self.timed(run, policy, name, graph_name, "run_wait", lambda: s.run().count(), lambda: s.waited)
        if rows is not None:
            self.add(run, policy, name, graph_name, "result_size", rows, "rows")
            self.add(run, policy, name, graph_name, "pairs_at_run", s.pairs_at_run, "pairs")
            self.add(run, policy, name, graph_name, "pairs_peak", s.index.counters["peak"], "pairs")
            self.add(run, policy, name, graph_name, "size_final", s.index.size()["total"], "entries")
        self.add(run, policy, name, graph_name, "populated", s.index.counters["populated"], "pairs")
        self.add(run, policy, name, graph_name, "parked", sum(k == "park" for k, _, _ in s.trace), "edges")
        return s

    def lower_check(self, run: str, spark: SparkSession, sf_dir: str, graph_name: str, name: str, pattern: Pattern, n: int = 10) -> None:
        """Mean seconds to find the paths of an opened match, over the first n matches, one by one as a user opens them."""
        store, g = Store(spark), graph(spark, sf_dir, graph_name)
        page = store.save(first_rows(w.match(spark, sf_dir, graph_name, pattern), n), "page")
        start = time.perf_counter()
        for i in range(page.rows):
            explain(page.where(F.col("match_id") == i), pattern, g).collect()
        self.add(run, "jit", name, graph_name, "lower_check", (time.perf_counter() - start) / max(1, page.rows), "sec")
        self.timed(run, "jit", name, graph_name, "lower_check_page", lambda: explain(page, pattern, g).collect())

    def changes(self, run: str, spark: SparkSession, sf_dir: str, graph_name: str, name: str, pattern: Pattern, policy: str = "park_idle") -> None:
        """Seconds of a deletion, and of tightening and loosening single bounds, each on a drawing of its own."""
        def fresh() -> Session:
            return w.session(spark, sf_dir, graph_name, policy).draw(pattern)

        wanted = [("delete_e1", Action("delete", e=1))]
        for x in pattern.edges:
            if x.e >= 3:
                wanted += [(f"tighten_e{x.e}", Action("bounds", e=x.e, upper=max(1, x.upper - 1))), (f"loosen_e{x.e}", Action("bounds", e=x.e, upper=x.upper + 1))]
        for key, action in wanted:
            s = fresh()
            self.timed(run, policy, name, graph_name, key, lambda s=s, a=action: s.apply(a))

    def vertex_step(self, run: str, spark: SparkSession, sf_dir: str, graph_name: str, label: str, n: int = 5) -> None:
        """Mean seconds to take up a new pattern vertex."""
        s = w.session(spark, sf_dir, graph_name)
        start = time.perf_counter()
        for q in range(1, n + 1):
            s.apply(Action("vertex", q=q, label=label))
        self.add(run, "eager", "vertex", graph_name, "vertex_step", (time.perf_counter() - start) / n, "sec")

    def preprocessing(self, run: str, spark: SparkSession, sf_dir: str, graph_name: str, queries: int = 1_000_000) -> None:
        """Seconds to label a graph, the labels' number, and the calibrated mean time of a distance query."""
        labels = self.timed(run, "labels", "-", graph_name, "labelling", lambda: w.hub_labels(spark, sf_dir, graph_name))
        if labels is None:
            return
        self.add(run, "labels", "-", graph_name, "label_entries", labels.rows, "rows")
        _, found = calibrate(graph(spark, sf_dir, graph_name), lambda pairs: distances(pairs, labels), queries)
        for key, unit in (("t_avg", "sec"), ("pairs_per_second", "pairs/s")):
            self.add(run, "labels", "-", graph_name, key, found[key], unit)

    def to_df(self, spark: SparkSession) -> DataFrame:
        schema = "run string, policy string, template string, graph string, name string, value double, unit string"
        return spark.createDataFrame([tuple(asdict(r).values()) for r in self.rows], schema)


def level_table(index: PairIndex) -> DataFrame:
    """(q, before, after): label class and candidates left."""
    found = index.level_sizes()
    rows = [(q, index.graph.candidates(label).count(), found[q]) for q, label in index.labels.items()]
    return index.graph.spark.createDataFrame(rows, "q int, before long, after long")


def prune_steps(spark: SparkSession, sf_dir: str, graph_name: str, pattern: Pattern) -> DataFrame:
    """(q, removed, most): candidates removed, and the label class that bounds them."""
    table = level_table(w.drawn(spark, sf_dir, graph_name, pattern).index)
    return table.select("q", (F.col("before") - F.col("after")).alias("removed"), F.col("before").alias("most"))


def result_sizes(spark: SparkSession, sf_dir: str, graphs: tuple, templates: tuple) -> DataFrame:
    out = None
    for g in graphs:
        for t in templates:
            row = w.match(spark, sf_dir, g, w.template(t, g)).agg(F.count(F.lit(1)).alias("n")).select(F.lit(g).alias("graph"), F.lit(t).alias("template"), "n")
            out = row if out is None else out.unionByName(row)
    return out


def level_pair_counts(spark: SparkSession, sf_dir: str, graph_name: str, pattern: Pattern, provider=None) -> DataFrame:
    """(e, upper, pairs) of every edge between whole label classes.

    Pairs of a wide edge, or of a two-hop one between ends that very many walks join, are counted
    without being made, unless a provider is to find them.
    """
    out, g = None, graph(spark, sf_dir, graph_name)
    wide = [x for x in pattern.edges if provider is None and is_wide(g, pattern, x)]
    counts = {x.e: n for x, n in zip(wide, wide_counts(g, pattern, wide), strict=True)}
    for x in pattern.edges:
        if x.e in counts:
            row = spark.range(1).select(F.lit(counts[x.e]).cast("long").alias("pairs"))
        else:
            row = w.lazy_pairs(g, Pattern(pattern.labels, (x,)), provider)[x.e].agg(F.count(F.lit(1)).alias("pairs"))
        row = row.select(F.lit(x.e).alias("e"), F.lit(x.upper).alias("upper"), "pairs")
        out = row if out is None else out.unionByName(row)
    return out


def is_wide(g: DataGraph, pattern: Pattern, edge: PatternEdge) -> bool:
    """Whether pairs of an edge between whole label classes are too many walks to be made one by one."""
    if edge.upper != 2:
        return edge.upper > 2
    return two_step_walks(g, g.candidates(pattern.labels[edge.qi]), g.candidates(pattern.labels[edge.qj])) > MOST_WALKS


def wide_counts(g: DataGraph, pattern: Pattern, wide: list[PatternEdge]) -> list[int]:
    """How many pairs of whole label classes each of the given edges has."""
    if not wide:
        return []
    side = lambda q: g.candidates(pattern.labels[q])
    store, edges, size = Store(g.spark), g.edges(), g.edges().count()
    if size > LEAF_EDGES:
        edges = store.save(without_leaves(g, {pattern.labels[q] for x in wide for q in (x.qi, x.qj)}), "edges")
        size = edges.rows
    if size <= TASK_EDGES:
        return held_counts(edges, [(side(x.qi), side(x.qj), x.upper) for x in wide], g.total or g.vertices.count())
    hubs = find_hubs(g, store)
    masks = hub_masks(g, hubs, max(x.upper for x in wide), store) if hubs is not None else None
    return [count_within(g, side(x.qi), side(x.qj), x.upper, store, hubs, masks) for x in wide]


def strategy_counts(spark: SparkSession, sf_dir: str, graph_name: str, pattern: Pattern) -> DataFrame:
    """(strategies, e, pairs): three strategies and the distance test alone find the same pairs.

    Both leave a wide edge to the distance test, so its pairs are counted once, without being made.
    Each other count is a job of its own, on an index as deep as the longest of their bounds.
    """
    g = graph(spark, sf_dir, graph_name)
    wide = [x for x in pattern.edges if is_wide(g, pattern, x)]
    counts = {x.e: n for x, n in zip(wide, wide_counts(g, pattern, wide), strict=True)}
    near = [x for x in pattern.edges if x.e not in counts]
    depth = max((x.upper for x in near), default=0)
    provider = w.distance_index(spark, sf_dir, graph_name, depth, depth) if near else None
    rows = []
    for s in (1, 3):
        for x in pattern.edges:
            n = counts[x.e] if x.e in counts else w.lazy_pairs(g, Pattern(pattern.labels, (x,)), provider, s)[x.e].count()
            rows.append((s, x.e, n))
    return spark.createDataFrame(rows, "strategies int, e int, pairs long")


def prune_sizes(spark: SparkSession, sf_dir: str, graph_name: str, pattern: Pattern) -> DataFrame:
    """(e, unpruned, pruned) pairs of every edge."""
    raw = level_pair_counts(spark, sf_dir, graph_name, pattern).select("e", F.col("pairs").alias("unpruned"))
    left = w.pruned(spark, sf_dir, graph_name, pattern).groupBy("e").agg(F.count(F.lit(1)).alias("pruned"))
    return raw.join(left, "e", "left").select("e", "unpruned", F.coalesce("pruned", F.lit(0)).alias("pruned"))


def customer_pattern(nation: int) -> Pattern:
    """What a customer draws: one of the templates on the co-purchase graph, its labels moved on by the nation's number."""
    p = w.template(w.TEMPLATES[nation % len(w.TEMPLATES)])
    return Pattern({q: f"N{(int(label[1:]) + nation) % 25}" for q, label in p.labels.items()}, p.edges)


def per_customer(spark: SparkSession, sf_dir: str, found: Callable[[int, Pattern], list[tuple]], schema: str) -> DataFrame:
    """(custkey, ...): the rows that found gives for each customer's nation and pattern."""
    names = [part.split()[0] for part in schema.split(", ")]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for nation, own in batch.groupby("nation"):
                rows = pd.DataFrame(found(int(nation), customer_pattern(int(nation))), columns=names)
                yield own[["custkey"]].merge(rows, how="cross")

    users = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("custkey"), F.col("c_nationkey").alias("nation"))
    return users.mapInPandas(run, f"custkey long, {schema}")


def customer_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(custkey, e, qi, qj, lower, upper) of every customer's pattern."""
    return per_customer(spark, sf_dir, lambda _, p: [(x.e, x.qi, x.qj, x.lower, x.upper) for x in p.edges], "e int, qi int, qj int, lower int, upper int")


def customer_actions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(custkey, seq, kind): the actions by which every customer draws the pattern."""
    return per_customer(spark, sf_dir, lambda _, p: [(i, a.kind) for i, a in enumerate(drawing(p))], "seq long, kind string")


def component_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(custkey, component, q) of every customer's drawing, in which each third edge is not processed yet."""

    def found(nation: int, p: Pattern) -> list[tuple]:
        groups = p.components([x for x in p.edges if (x.e + nation) % 3])
        return [(i, q) for i, group in enumerate(groups, 1) for q in sorted(group)]

    return per_customer(spark, sf_dir, found, "component int, q int")


def change_counters(s: Session) -> DataFrame:
    """(change, populated, kept): pairs tested anew, and pairs left, as a drawing is tightened, loosened and cut.

    What the drawing or a change parks is worked off before the pairs are counted.
    """
    rows = []
    s.work_off()
    for name, action in (("tighten", Action("bounds", e=3, upper=2)), ("loosen", Action("bounds", e=3, upper=3)), ("delete", Action("delete", e=3))):
        before = s.index.counters["populated"]
        s.apply(action)
        s.work_off()
        rows.append((name, s.index.counters["populated"] - before, sum(s.index.counts.values())))
    return s.graph.spark.createDataFrame(rows, "change string, populated long, kept long")


def replay_policies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(policy, parked, tested_before, tested_after) of the drawing order that narrows late.

    parked: far edges put off; tested: their candidate pairs when they were taken up, before
    and after Run.
    """
    rows = []
    for policy in ("eager", "park_run", "park_idle"):
        s = w.drawn(spark, sf_dir, "copurchase", w.template("T1").ordered((3, 2, 1)), policy)
        tested = lambda kind: round(sum(t for k, _, t in s.trace if k == kind) / s.params.t_avg)
        rows.append((policy, sum(k == "park" for k, _, _ in s.trace), tested("process"), tested("drain")))
    return spark.createDataFrame(rows, "policy string, parked long, tested_before long, tested_after long")
