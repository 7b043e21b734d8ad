"""Isolated candidates removed until every one has a partner on each processed edge at its vertex."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import PatternEdge
from ..store import Store


def _by_edge(edges: Iterable[PatternEdge]) -> tuple[Column, Column]:
    """The pattern vertices at both ends, looked up by the column e."""
    edges = list(edges)
    return tuple(F.element_at(F.create_map(*[F.lit(y) for x in edges for y in (x.e, getattr(x, end))]), F.col("e")) for end in ("qi", "qj"))


def ends(pairs: DataFrame, edges: Iterable[PatternEdge]) -> DataFrame:
    """(q, v, e): which candidates have a partner on which processed edge; one pass over the pairs."""
    qi, qj = _by_edge(edges)
    both = F.array(F.struct(qi.alias("q"), F.col("vi").alias("v")), F.struct(qj.alias("q"), F.col("vj").alias("v")))
    return pairs.select("e", F.explode(both).alias("end")).select("end.q", "end.v", "e").distinct()


def survivors(pairs: DataFrame, edges: tuple[PatternEdge, ...]) -> DataFrame:
    """(q, v) with partners on all processed edges at q."""
    need: dict[int, int] = {}
    for x in edges:
        for q in (x.qi, x.qj):
            need[q] = need.get(q, 0) + 1
    want = F.create_map(*[F.lit(y) for pair in need.items() for y in pair])
    counts = ends(pairs, edges).groupBy("q", "v").agg(F.count(F.lit(1)).alias("n"))
    return counts.where(F.col("n") == F.element_at(want, F.col("q"))).select("q", "v")


def one_round(pairs: DataFrame, edges: tuple[PatternEdge, ...]) -> DataFrame:
    """Pairs both of whose ends survive."""
    alive = survivors(pairs, edges)
    qi, qj = _by_edge(edges)
    keyed = pairs.withColumns({"qi": qi, "qj": qj})
    left, right = alive.select(F.col("q").alias("qi"), F.col("v").alias("vi")), alive.select(F.col("q").alias("qj"), F.col("v").alias("vj"))
    return keyed.join(left, ["qi", "vi"], "left_semi").join(right, ["qj", "vj"], "left_semi").select("e", "vi", "vj", "d")


def per_edge(edges: Iterable[PatternEdge]) -> dict[str, Column]:
    """Aggregates that count the pairs of each edge while a table is written."""
    return {f"e{x.e}": F.count(F.when(F.col("e") == x.e, 1)) for x in edges}


#: Pairs that one task may prune to the end; more are pruned by distributed rounds.
SMALL_PAIRS = 16_000_000


def _settled(edges: tuple[PatternEdge, ...]):
    """Prunes a whole small table inside a task."""
    sides = [(x.e, x.qi, "vi") for x in edges] + [(x.e, x.qj, "vj") for x in edges]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        if not held:
            return
        table = pa.Table.from_batches(held)
        column = {n: table.column(n).to_numpy() for n in ("e", "vi", "vj")}
        before = -1
        own = {x.e: np.flatnonzero(column["e"] == x.e) for x in edges}
        while before != (before := sum(map(len, own.values()))):
            level: dict[int, np.ndarray] = {}
            for e, q, end in sides:
                found = np.unique(column[end][own[e]])
                level[q] = np.intersect1d(level[q], found, assume_unique=True) if q in level else found
            for e, q, end in sides:
                v = column[end][own[e]]
                at = np.minimum(np.searchsorted(level[q], v), max(0, len(level[q]) - 1))
                own[e] = own[e][level[q][at] == v] if len(level[q]) else own[e][:0]
        alive = np.zeros(table.num_rows, bool)
        for kept in own.values():
            alive[kept] = True
        yield from table.filter(pa.array(alive)).to_batches()

    return run


def fixpoint(pairs: DataFrame, edges: tuple[PatternEdge, ...], store: Store, most: int | None = None) -> tuple[DataFrame, int]:
    """The greatest set of pairs in which nobody is isolated, and how many jobs that took.

    A table of at most SMALL_PAIRS rows is pruned by one task.  Beyond that every job runs two rounds over the flat pair table; row counts come with its write.  A
    job that is not the last removes a pair at least, so the loop ends.  most: jobs after
    which to stop early, for joins that need not start from the fixpoint.
    """
    size, rounds = getattr(pairs, "rows", None), 0
    size = pairs.count() if size is None else size
    if 0 < size <= SMALL_PAIRS:
        one_task = pairs.select("e", "vi", "vj", "d").coalesce(1).mapInArrow(_settled(edges), "e int, vi long, vj long, d int")
        return store.save(one_task, "pairs", totals=per_edge(edges)), 1
    while size and (most is None or rounds < most):
        nxt = store.save(one_round(one_round(pairs, edges), edges), "pairs", totals=per_edge(edges))
        rounds += 1
        store.drop(pairs)
        pairs, before, size = nxt, size, nxt.rows
        if size == before:
            break
    return pairs, rounds
