"""Upper-bound matches from pair tables, as a left-deep chain of equi-joins."""

from __future__ import annotations

from collections.abc import Iterable, Mapping

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Pattern, PatternEdge
from ..store import BROADCAST_ROWS

#: Matches that one task may make of few rows by a join; where more are expected, the rows are dealt out before.
TASK_ROWS = 8_000_000


def join_order(pattern: Pattern, sizes: Mapping[int, int], connected: bool = True) -> list[int]:
    """Vertices by increasing number of candidates; connected takes those next to earlier ones first."""
    left, out = sorted(pattern.labels, key=lambda q: (sizes.get(q, 0), q)), []
    while left:
        near = {x.other(q) for x in pattern.edges for q in (x.qi, x.qj) if q in out}
        pick = next((q for q in left if q in near), left[0]) if connected and out else left[0]
        left.remove(pick)
        out.append(pick)
    return out


def order_by_pairs(pattern: Pattern, counts: Mapping[int, int]) -> list[int]:
    """Vertices from the ends of the edge with fewest pairs on, each next one over the edge with fewest."""
    if not pattern.edges:
        return sorted(pattern.labels)
    first = min(pattern.edges, key=lambda x: (counts[x.e], x.e))
    out = [first.qi, first.qj]
    while len(out) < len(pattern.labels):
        links = [x for x in pattern.edges if (x.qi in out) != (x.qj in out)]
        if not links:
            return out + [q for q in sorted(pattern.labels) if q not in out]
        x = min(links, key=lambda x: (counts[x.e], x.e))
        out.append(x.qj if x.qi in out else x.qi)
    return out


def order_by_growth(pattern: Pattern, counts: Mapping[int, int], sizes: Mapping[int, int]) -> list[int]:
    """The connected order whose partial matches are fewest by estimate: each link multiplies by the partners
    that a vertex has on it, each further one leaves its share of all pairs.  Patterns are small, so all are tried."""
    best: tuple[float, list[int]] | None = None
    size = lambda q: max(1, sizes.get(q, 0))

    def go(order: list[int], rows: float, cost: float) -> None:
        nonlocal best
        if best is not None and cost >= best[0]:
            return
        if len(order) == len(pattern.labels):
            best = cost, order
            return
        for q in sorted(set(pattern.labels) - set(order)):
            links = sorted((x for x in pattern.edges if q in (x.qi, x.qj) and x.other(q) in order), key=lambda x: counts[x.e])
            if order and not links:
                continue
            grown = rows * size(q) if not links else rows * counts[links[0].e] / size(links[0].other(q))
            for x in links[1:]:
                grown *= min(1.0, counts[x.e] / (size(x.qi) * size(x.qj)))
            go([*order, q], grown, cost + grown)

    go([], 1.0, 0.0)
    return best[1] if best else order_by_pairs(pattern, counts)


def implied(edge: PatternEdge, others: Iterable[PatternEdge]) -> bool:
    """Whether other edges join the ends of an edge by upper bounds whose sum is no more than its own: by the
    triangle inequality every match of them then keeps its bound."""
    near, others = {edge.qi: 0}, [x for x in others if x.e != edge.e]
    for _ in others:
        for x in others:
            for q in (x.qi, x.qj):
                if q in near and near[q] + x.upper < near.get(x.other(q), edge.upper + 1):
                    near[x.other(q)] = near[q] + x.upper
    return edge.qj in near


def oriented(pairs: DataFrame, edge: PatternEdge, known: int) -> DataFrame:
    """The pairs of an edge as (q of the known end, q of the other end)."""
    here, there = ("vi", "vj") if edge.qi == known else ("vj", "vi")
    return pairs.select(F.col(here).alias(f"q{known}"), F.col(there).alias(f"q{edge.other(known)}"))


def dealt(rows: DataFrame, now: float, grown: float, by: Iterable[str] = ()) -> DataFrame:
    """Rows (so many now) that a join without an exchange makes grow, dealt to as many tasks as the result asks for.

    In order of the columns `by` first: rows that meet the same partners then follow each other, and what repeats in the
    written result is near, where compression finds it.
    """
    tasks, columns = min(10_000, int(grown / TASK_ROWS) + 1), [*by, *(c for c in rows.columns if c not in by)]
    if grown <= max(now, TASK_ROWS):
        return rows
    if not by:
        return rows.repartition(tasks, *columns)
    # the condition always holds; without it Spark takes a sort before a join away
    return rows.repartitionByRange(tasks, *columns).sortWithinPartitions(*columns).where(F.spark_partition_id() >= 0)


def merged(few: DataFrame, many: DataFrame, key: str, grown: float, keys: float) -> DataFrame:
    """few joined with many rows by merging, in as many tasks as the result (grown) asks for and its keys allow: each of the
    many rows in order of the key meets the same short list of the few, so that what repeats is near."""
    tasks = int(max(1, min(10_000, grown / TASK_ROWS + 1, keys)))
    return many.repartition(tasks, key).join(few.repartition(tasks, key).hint("merge"), key)


def matches(pattern: Pattern, pairs: Mapping[int, DataFrame], order: list[int], candidates=None, injective: bool = True, limit: int | None = None, counts: Mapping[int, int] | None = None, sizes: Mapping[int, int] | None = None) -> DataFrame:
    """q1, ..., qk of every match; pairs: edge -> (vi, vj).

    Each next vertex comes in by an equi-join with the pairs of one edge to a matched
    vertex, that with fewest by counts; edges that close a cycle are semi-joins on both ends.  candidates(q) gives (v)
    for vertices without an edge to earlier ones.  counts and sizes (candidates): tables of few pairs are broadcast, and
    rows that such a join makes many are dealt out before it.
    """
    rows, done, now = None, [], 1.0
    fewer = lambda table, e: F.broadcast(table) if (counts or {}).get(e, BROADCAST_ROWS + 1) <= BROADCAST_ROWS else table
    size = lambda q: max(1, (sizes or {}).get(q, 1))
    for q in order:
        links = [x for x in pattern.edges if q in (x.qi, x.qj) and x.other(q) in done]
        if not links:
            alone = [x for x in pattern.edges if q in (x.qi, x.qj)]
            column = F.col(f"q{q}")
            found = oriented(pairs[alone[0].e], alone[0], q).select(column).distinct() if alone else candidates(q).select(F.col("v").alias(f"q{q}"))
            rows = found if rows is None else rows.crossJoin(found)
            now *= size(q)
        else:
            first, *rest = sorted(links, key=lambda x: (counts or {}).get(x.e, 0))
            key, found, grown = f"q{first.other(q)}", oriented(pairs[first.e], first, first.other(q)), 0.0
            if sizes and counts:
                grown = now * counts[first.e] / size(first.other(q))
            if grown > TASK_ROWS and counts[first.e] > max(now, BROADCAST_ROWS):
                rows = merged(rows, found, key, grown, size(first.other(q)))
            else:
                rows = dealt(rows, now, grown, [key]) if grown and counts[first.e] <= BROADCAST_ROWS else rows
                rows = rows.join(fewer(found, first.e), key)
            now = grown or now
            for x in rest:
                rows = rows.join(fewer(oriented(pairs[x.e], x, x.other(q)), x.e), [f"q{x.other(q)}", f"q{q}"], "left_semi")
        if injective:
            for r in pattern.same_label(q):
                if r in done:
                    rows = rows.where(F.col(f"q{r}") != F.col(f"q{q}"))
        done.append(q)
    rows = rows.select([f"q{q}" for q in sorted(pattern.labels)])
    return rows.limit(limit) if limit else rows


def as_sets(rows: DataFrame) -> DataFrame:
    """Vertex sets instead of mappings: symmetric matches fall together."""
    return rows.select(F.array_sort(F.array(*rows.columns)).alias("vertices")).distinct()


#: Pairs that one task of the depth-first search may be given.
SEARCH_PAIRS = 2_000_000


def matches_by_search(pattern: Pattern, pairs: Mapping[int, DataFrame], order: list[int], blocks: int = 16) -> DataFrame:
    """The same rows by depth-first search, one Python task for each block of start vertices.

    Every block gets the whole pair table; one of more than SEARCH_PAIRS rows is refused,
    since joins do that work.
    """
    first = order[0]
    table = None
    for x in pattern.edges:
        own = pairs[x.e].select(F.lit(x.e).alias("e"), "vi", "vj")
        table = own if table is None else table.unionByName(own)
    if table.limit(SEARCH_PAIRS + 1).count() > SEARCH_PAIRS:
        raise ValueError(f"more than {SEARCH_PAIRS} pairs: use matches")
    spread = table.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))

    def search(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        partners: dict[tuple[int, int], dict[int, set]] = {}
        for x in pattern.edges:
            own = rows[rows["e"] == x.e]
            for q, here, there in ((x.qi, "vi", "vj"), (x.qj, "vj", "vi")):
                lists = partners.setdefault((x.e, q), {})
                for a, b in zip(own[here], own[there], strict=True):
                    lists.setdefault(a, set()).add(b)
        starts = set.intersection(*[set(partners[x.e, first]) for x in pattern.edges if first in (x.qi, x.qj)])
        out: list[tuple] = []

        def go(depth: int, chosen: dict[int, int]) -> None:
            if depth == len(order):
                out.append(tuple(chosen[q] for q in sorted(chosen)))
                return
            q = order[depth]
            links = [x for x in pattern.edges if q in (x.qi, x.qj) and x.other(q) in chosen]
            found = set.intersection(*[partners[x.e, x.other(q)].get(chosen[x.other(q)], set()) for x in links])
            for v in found - set(chosen.values()):
                go(depth + 1, chosen | {q: v})

        for v in starts:
            if v % blocks == key[0]:
                go(1, {first: v})
        return pd.DataFrame(out, columns=[f"q{q}" for q in sorted(order)])

    return spread.groupBy("block").applyInPandas(search, ", ".join(f"q{q} long" for q in sorted(order)))
