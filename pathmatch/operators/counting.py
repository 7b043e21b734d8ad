"""Numbers of pairs within a bound, counted on sets of starts as bits, without making the pairs."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.stats import degrees
from ..sources.graphs import DataGraph
from ..store import Store, numbered

#: Starts of a block are the bits of so many numbers.
WORDS = 8
BLOCK = WORDS * 64
#: Vertices with more partners than this, and than a thousandth of all vertices, are hubs; at most so many.
HUB_DEGREE, MOST_HUBS = 100, 32
#: Undirected edges that one task of the search may hold, and tasks that hold them; bigger graphs are searched by joins.
#: In DEALT partitions the numbers of all tasks come apart.
TASK_EDGES, TASKS, DEALT = 40_000_000, 6, 61
#: Edges or vertices of one packed row, and vertices that a task merges or whose partners it looks at at once.
PACKED, MERGED, LOOKED = 500_000, 2_000_000, 500_000
#: Bytes of the bits of one block of starts in a task; a graph of more vertices gets narrower blocks.
STATE_BYTES = 256_000_000
#: Edges beyond which vertices of one edge that no pair asks for are left out, since no shortest walk leads through them.
LEAF_EDGES = 4_000_000
#: Walks of two edges between two sides beyond which pairs are counted without being made.
MOST_WALKS = 20_000_000
#: Parts in which the ends of a block are compared with the hubs of its starts, and classes of starts compared at once.
PARTS, CLASSES = 16, 2048

_BITS = [f"b{i}" for i in range(WORDS)]


def hub_masks(graph: DataGraph, hubs: DataFrame, depth: int, store: Store) -> DataFrame:
    """(v, m0, ..., m<depth>): as bits, the hubs within so many hops of each vertex that is near any."""
    number = F.row_number().over(Window.orderBy(F.desc("deg"), "v")) - 1
    found = hubs.withColumn("n", number).select(F.col("v").alias("src"), F.expr("shiftleft(1L, n)").alias("m0"))
    steps = graph.steps()
    for k in range(1, depth + 1):
        own = [F.max(F.when(F.col("w") == 0, F.col(f"m{i}"))).alias(f"m{i}") for i in range(k)]
        found = graph.through(found, steps, "src", "dst").groupBy(F.col("dst").alias("src")).agg(*own, F.bit_or(f"m{k - 1}").alias(f"m{k}"))
        found = found.select("src", *[F.coalesce(f"m{i}", F.lit(0).cast("long")).alias(f"m{i}") for i in range(k + 1)])
    return store.save(found.withColumnRenamed("src", "v"), "hub-masks")


def find_hubs(graph: DataGraph, store: Store) -> DataFrame | None:
    """(v, deg) of vertices that so many paths lead through that pairs are better counted by them; None without any."""
    total = graph.total or graph.vertices.count()
    busy = degrees(graph).where(F.col("deg") > max(HUB_DEGREE, total // 1000)).orderBy(F.desc("deg"), "v").limit(MOST_HUBS)
    found = store.save(busy.select("v", "deg"), "hubs")
    return found if found.rows else None


def two_step_walks(graph: DataGraph, left: DataFrame, right: DataFrame) -> int:
    """How many walks of two edges lead from left (v) to right (v): the rows from which two-hop pairs are made."""
    sides = left.select("v", F.lit(1).alias("a"), F.lit(0).alias("b")).unionByName(right.select("v", F.lit(0).alias("a"), F.lit(1).alias("b")))
    ends = sides.groupBy(F.col("v").alias("src")).agg(F.max("a").alias("a"), F.max("b").alias("b"))
    met = graph.adj.join(ends, "src").groupBy("dst").agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
    return met.agg(F.sum(F.col("a") * F.col("b"))).first()[0] or 0


def _covered(near: list[np.ndarray], far: list[np.ndarray], upper: int) -> np.ndarray:
    """A matrix of far x near: whether any hub lies on a walk of at most upper hops between the two."""
    out = np.zeros((len(far[0]), len(near[0])), bool)
    for k in range(upper + 1):
        out |= (far[upper - k][:, None] & near[k][None, :]) != 0
    return out


def _numbers(rows: pd.DataFrame, upper: int) -> list[np.ndarray]:
    return [rows[f"m{k}"].to_numpy(np.int64) for k in range(upper + 1)]


def through_hubs(starts: DataFrame, ends: DataFrame, upper: int) -> DataFrame:
    """(v, covered, open): for each end how many starts reach it through a hub, and whether any does not.

    starts, ends: (v, m0, ..., m<upper>).  Starts with equal masks are one class.
    """
    masks = [f"m{k}" for k in range(upper + 1)]
    classes = starts.groupBy(*masks).agg(F.count(F.lit(1)).alias("n"))
    blocks = -(-classes.count() // CLASSES) or 1
    dealt = classes.withColumn("cb", F.pmod(F.xxhash64(*masks), F.lit(blocks)).cast("int")).withColumn("part", F.explode(F.sequence(F.lit(0), F.lit(PARTS - 1))))
    spread = ends.withColumn("part", F.pmod(F.xxhash64("v"), F.lit(PARTS)).cast("int")).withColumn("cb", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))

    def compare(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        near, weight, whole = _numbers(left, upper), left["n"].to_numpy(np.int64), _numbers(right, upper)
        covered, rest = np.zeros(len(right), np.int64), np.zeros(len(right), bool)
        for at in range(0, len(right), 2048):
            hit = _covered(near, [m[at : at + 2048] for m in whole], upper)
            covered[at : at + 2048] = hit @ weight
            rest[at : at + 2048] = ~hit.all(axis=1)
        return pd.DataFrame({"v": right["v"], "covered": covered, "open": rest})

    found = dealt.groupBy("cb", "part").cogroup(spread.groupBy("cb", "part")).applyInPandas(compare, "v long, covered long, open boolean")
    return found.groupBy("v").agg(F.sum("covered").alias("covered"), F.max("open").alias("open"))


def _pack(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """(kind, ids): rows (kind, src, dst) as compressed columns of numbers, so that a graph that goes to every task stays small."""
    kept: dict[int, list[pd.DataFrame]] = {}

    def packed(kind: int) -> pd.DataFrame:
        own = pd.concat(kept.pop(kind))
        src, dst = own["src"].to_numpy(np.int64), own["dst"].to_numpy(np.int64)
        order = np.lexsort((dst, src))
        both = np.concatenate([np.diff(src[order], prepend=0), dst[order]])
        return pd.DataFrame({"kind": np.array([kind], np.int32), "ids": [SORTED + zlib.compress(both.view(np.uint8).reshape(-1, 8).T.tobytes(), 1)]})

    for batch in batches:
        for kind, own in batch.groupby("kind"):
            kept.setdefault(kind, []).append(own)
            if sum(map(len, kept[kind])) >= PACKED:
                yield packed(kind)
    for kind in list(kept):
        yield packed(kind)


#: First byte of a packed row that is sorted: steps of the first column and the second, by places of their bytes.
SORTED = b"s"


def _unpacked(ids: bytes) -> np.ndarray:
    """The two columns of a packed row."""
    if ids[:1] != SORTED:
        return np.frombuffer(zlib.decompress(ids), np.int64).reshape(2, -1)
    both = np.ascontiguousarray(np.frombuffer(zlib.decompress(ids[1:]), np.uint8).reshape(8, -1).T).view(np.int64).reshape(2, -1)
    np.cumsum(both[0], out=both[0])
    return both


def _counted(packed: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The distinct ids of packed edges in order, and how many ends each has, merged a bounded number at a time."""
    ids, deg = np.zeros(0, np.int64), np.zeros(0, np.int64)
    parts: list[tuple[np.ndarray, np.ndarray]] = []

    def merged() -> tuple[np.ndarray, np.ndarray]:
        every = np.concatenate([ids, *[u for u, _ in parts]])
        order = np.argsort(every, kind="stable")
        every, n = every[order], np.concatenate([deg, *[n for _, n in parts]])[order]
        first = np.flatnonzero(np.diff(every, prepend=every[:1] - 1)) if len(every) else np.zeros(0, np.int64)
        return every[first], np.add.reduceat(n, first) if len(first) else n

    for x in packed:
        parts.append(np.unique(_unpacked(x), return_counts=True))
        if sum(len(u) for u, _ in parts) > max(MERGED, len(ids)):
            ids, deg = merged()
            parts.clear()
    return merged()


def _classes(masks: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """The first row of each class of equal masks, and the class of each row."""
    code = np.zeros(len(masks[0]), np.int64)
    for m in masks:
        own = np.unique(m, return_inverse=True)[1]
        code = np.unique(code * (own.max(initial=0) + 1) + own, return_inverse=True)[1]
    return np.unique(code, return_index=True)[1], code


class _Held:
    """A graph in the memory of one task: partners in a row by vertex, and the hubs within so many hops of each vertex as bits."""

    def __init__(self, packed: list[bytes], hub_degree: int, depth: int):
        self.ids, deg = _counted(packed)
        self.first = np.concatenate([[0], np.cumsum(deg)])
        self.tails = np.zeros(self.first[-1], np.int32)
        self.words = int(max(1, min(WORDS, STATE_BYTES // (8 * max(1, len(self.ids))))))
        free = self.first[:-1].copy()
        while packed:
            a, b = (self._places(column) for column in _unpacked(packed.pop()))
            for heads, tails in ((a, b), (b, a)):
                order = np.argsort(heads, kind="stable")
                own, at, n = np.unique(heads[order], return_index=True, return_counts=True)
                self.tails[np.repeat(free[own] - at, n) + np.arange(len(heads))] = tails[order]
                free[own] += n
        del free
        busy = np.flatnonzero(deg > hub_degree)
        busy = busy[np.argsort(-deg[busy], kind="stable")][:MOST_HUBS]
        self.hub = np.zeros(len(self.ids), bool)
        self.hub[busy] = True
        self.depth, self.masks = depth, []
        if len(busy):
            near = np.zeros(len(self.ids), np.uint32)
            near[busy] = np.left_shift(np.uint32(1), np.arange(len(busy), dtype=np.uint32))
            self.masks.append(near)

    def _places(self, column: np.ndarray) -> np.ndarray:
        own, inverse = np.unique(column, return_inverse=True)
        return np.searchsorted(self.ids, own).astype(np.int32)[inverse]

    def hubs_near(self, upper: int, *sides: np.ndarray) -> list[list[np.ndarray]]:
        """For each of the given sides, as bits, the hubs within 0, ..., upper hops of its vertices."""
        near, out = self.masks[0], [[self.masks[0][at]] for at in sides]
        for _ in range(upper):
            grown = near.copy()
            for i in range(0, len(near), LOOKED):
                j = min(i + LOOKED, len(near))
                grown[i:j] |= np.bitwise_or.reduceat(near[self.tails[self.first[i] : self.first[j]]], self.first[i:j] - self.first[i])
            near = grown
            for own, at in zip(out, sides, strict=True):
                own.append(near[at])
        return out

    def known(self, v: np.ndarray) -> np.ndarray:
        """The places of those vertices that have partners."""
        v = np.unique(v)
        at = np.searchsorted(self.ids, v)
        at[at == len(self.ids)] = 0
        return at[self.ids[at] == v] if len(self.ids) else at[:0]

    def around(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The partners of the given vertices in a row, and where each one's begin."""
        size = self.first[rows + 1] - self.first[rows]
        begin = np.cumsum(size) - size
        return self.tails[np.arange(size.sum()) - np.repeat(begin - self.first[rows], size)], begin

    def reached(self, starts: np.ndarray, wanted: np.ndarray, upper: int) -> tuple[np.ndarray, np.ndarray]:
        """The wanted vertices that a walk without hubs joins to a start, and which starts as bits; only what is reached is touched."""
        state = np.zeros((len(self.ids), self.words), np.int64)
        n = np.arange(len(starts))
        state[starts, n // 64] = np.left_shift(np.int64(1), n % 64)
        seen = changed = starts
        for k in range(upper):
            touched = np.unique(self.around(changed)[0])
            touched = touched[wanted[touched] if k == upper - 1 else ~self.hub[touched]]
            parts = []
            for i in range(0, len(touched), 65536):
                some = touched[i : i + 65536]
                partners, begin = self.around(some)
                parts.append(state[some] | np.bitwise_or.reduceat(state[partners], begin, axis=0))
            if not parts:
                break
            grown = np.concatenate(parts)
            changed = touched[(grown != state[touched]).any(axis=1)]
            state[touched] = grown
            seen = np.union1d(seen, touched)
            if not len(changed):
                break
        hit = seen[wanted[seen]]
        return hit, state[hit]

    def count(self, left: np.ndarray, right: np.ndarray, upper: int, part: int, parts: int) -> int:
        """Pairs (one of left, another of right) within upper hops, for every parts-th block of the starts on the smaller side.

        Pairs that a walk through a hub joins are counted by classes of ends with the same hubs at the
        same distances, where only hubs at distances that the other side can make up for count; the
        pairs that only other walks join are searched.
        """
        starts, ends = sorted((self.known(left), self.known(right)), key=len)
        size = 64 * self.words
        blocks = [starts[i : i + size] for i in range(0, len(starts), size)][part::parts]
        if not blocks or not len(ends):
            return 0
        own, total = np.concatenate(blocks), 0
        wanted = np.zeros(len(self.ids), bool)
        if not self.masks:
            wanted[ends] = True
            for block in blocks:
                total += int(np.bitwise_count(self.reached(block, wanted, upper)[1].view(np.uint64)).sum())
            return total - int(wanted[own].sum())
        both = np.intersect1d(own, ends)
        of_own, of_ends, of_both = self.hubs_near(upper, own, ends, both)
        fresh = lambda masks, k: masks[k] & ~masks[k - 1] if k else masks[0]
        union = [[np.bitwise_or.reduce(m) for m in masks] for masks in (of_own, of_ends)]
        near = [fresh(of_own, k) & union[1][upper - k] for k in range(upper + 1)]
        far = [fresh(of_ends, k) & union[0][upper - k] for k in range(upper + 1)]
        del of_own, of_ends
        (first, of_start), (last, of_end) = _classes(near), _classes(far)
        near, far = [m[first] for m in near], list(np.bitwise_or.accumulate([m[last] for m in far]))
        used = [k for k in range(upper + 1) if near[k].any()]

        def covered(x: np.ndarray, y: np.ndarray) -> np.ndarray:
            """A matrix of classes of ends x classes of starts: whether any hub lies on a walk that is short enough."""
            out = np.zeros((len(x), len(y)), bool)
            for k in used:
                out |= (far[upper - k][x][:, None] & near[k][y][None, :]) != 0
            return out

        heavy, weight = np.bincount(of_end, minlength=len(last)), np.bincount(of_start, minlength=len(first))
        is_open = np.zeros(len(last), bool)
        for i in range(0, len(last), CLASSES):
            for j in range(0, len(first), CLASSES):
                x, y = np.arange(i, min(i + CLASSES, len(last))), np.arange(j, min(j + CLASSES, len(first)))
                hit = covered(x, y)
                total += int(heavy[x] @ (hit @ weight[y]))
                is_open[x] |= ~hit.all(axis=1)
        itself = np.zeros(len(both), bool)
        for k in range(upper + 1):
            itself |= (of_both[k] & of_both[upper - k]) != 0
        total -= int(itself.sum())
        wanted[ends[is_open[of_end]]] = True
        wanted &= ~self.hub
        class_of = np.zeros(len(self.ids), np.int32)
        class_of[ends] = of_end
        at = 0
        for block in blocks:
            mine, at = of_start[at : at + len(block)], at + len(block)
            mine, block = mine[~self.hub[block]], block[~self.hub[block]]
            hit, bits = self.reached(block, wanted, upper)
            for i in range(0, len(hit), CLASSES):
                rows = hit[i : i + CLASSES]
                found = np.unpackbits(np.ascontiguousarray(bits[i : i + CLASSES], "<i8").view(np.uint8), axis=1, bitorder="little", count=len(block)).astype(bool)
                found &= rows[:, None] != block[None, :]
                total += int((found & ~covered(class_of[rows], mine)).sum())
        return total


def without_leaves(graph: DataGraph, labels: set[str]) -> DataFrame:
    """The undirected edges without those of vertices that have no other and none of the given labels."""
    kept = degrees(graph).select("v", "deg").join(graph.vertices, "v").where((F.col("deg") > 1) | F.col("label").isin(*labels))
    rows = graph.edges()
    for end in ("src", "dst"):
        rows = rows.join(kept.select(F.col("v").alias(end)), end, "left_semi")
    return rows.select("src", "dst")


def held_counts(edges: DataFrame, asked: list[tuple[DataFrame, DataFrame, int]], total: int) -> list[int]:
    """The numbers of pairs of count_within for each asked (left, right, upper), in one job whose tasks hold the undirected edges
    of a graph with so many vertices; each task takes its share of the starts."""
    rows = edges.select(F.lit(0).alias("kind"), "src", "dst")
    for i, (left, right, _) in enumerate(asked):
        for kind, side in ((2 * i + 1, left), (2 * i + 2, right)):
            rows = rows.unionByName(side.select(F.lit(kind).alias("kind"), F.col("v").alias("src"), F.col("v").alias("dst")))
    packed = rows.mapInPandas(_pack, "kind int, ids binary").withColumn("task", F.explode(F.sequence(F.lit(0), F.lit(TASKS - 1))))
    uppers, tasks, hub_degree = [upper for *_, upper in asked], TASKS, max(HUB_DEGREE, total // 1000)

    def run(key: tuple, own: pd.DataFrame) -> pd.DataFrame:
        kinds: dict[int, list[bytes]] = {}
        for kind, ids in zip(own["kind"], own["ids"], strict=True):
            kinds.setdefault(kind, []).append(ids)
        side = lambda kind: np.concatenate([np.zeros(0, np.int64), *[_unpacked(x)[0] for x in kinds.get(kind, [])]])
        held = _Held(kinds.get(0, []), hub_degree, max(uppers))
        found = [held.count(side(2 * i + 1), side(2 * i + 2), upper, key[0], tasks) if len(held.ids) else 0 for i, upper in enumerate(uppers)]
        return pd.DataFrame({"i": range(len(uppers)), "n": found})

    found = packed.repartition(DEALT, "task").groupBy("task").applyInPandas(run, "i int, n long")
    counts = {r["i"]: r["n"] for r in found.groupBy("i").agg(F.sum("n").alias("n")).collect()}
    return [counts.get(i, 0) for i in range(len(asked))]


def reached_bits(graph: DataGraph, starts: DataFrame, ends: DataFrame, upper: int, avoid: DataFrame | None = None) -> DataFrame:
    """(t, block, b0, ...): which starts (v, block, n) lie within upper hops of each end, itself included.

    avoid: vertices (v) that may not be passed.
    """
    leave = lambda rows, *names: rows if avoid is None else _without(rows, avoid, names)
    bits = [F.when(F.floor(F.col("n") / 64) == i, F.expr("shiftleft(1L, cast(n % 64 as int))")).otherwise(F.lit(0).cast("long")).alias(f"b{i}") for i in range(WORDS)]
    found = leave(starts, "v").select(F.col("v").alias("src"), "block", *bits)
    steps = leave(graph.steps(), "dst").drop("w")
    for k in range(upper):
        here = steps if k < upper - 1 else steps.join(ends.select(F.col("v").alias("dst")), "dst", "left_semi").select("src", "dst")
        found = graph.through(found, here, "src", "dst").groupBy(F.col("dst").alias("src"), "block").agg(*[F.bit_or(b).alias(b) for b in _BITS])
    return found.select(F.col("src").alias("t"), "block", *_BITS)


def _without(rows: DataFrame, avoid: DataFrame, names: tuple[str, ...]) -> DataFrame:
    columns = rows.columns
    for name in names:
        rows = rows.join(F.broadcast(avoid.select(F.col("v").alias(name))), name, "left_anti")
    return rows.select(*columns)


def _apart(reached: DataFrame, starts: DataFrame, upper: int) -> DataFrame:
    """(n): pairs among the reached whose ends no hub joins; reached: (t, block, bits, masks), starts: (v, block, n, masks)."""
    part = F.explode(F.sequence(F.lit(0), F.lit(PARTS - 1)))

    def compare(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        near, names, total = [np.zeros(BLOCK, np.int64) for _ in range(upper + 1)], np.full(BLOCK, -1, np.int64), 0
        at = left["n"].to_numpy(np.int64)
        names[at] = left["v"]
        for k, own in enumerate(_numbers(left, upper)):
            near[k][at] = own
        whole, words, ends = _numbers(right, upper), right[_BITS].to_numpy(np.int64), right["t"].to_numpy()
        for i in range(0, len(right), 2048):
            hit = np.unpackbits(np.ascontiguousarray(words[i : i + 2048], "<i8").view(np.uint8).reshape(-1, BLOCK // 8), axis=1, bitorder="little").astype(bool)
            hit &= ends[i : i + 2048, None] != names[None, :]
            total += int((hit & ~_covered(near, [m[i : i + 2048] for m in whole], upper)).sum())
        return pd.DataFrame({"n": [total]})

    left = starts.withColumn("part", part).groupBy("block", "part")
    right = reached.withColumn("part", F.pmod(F.xxhash64("t"), F.lit(PARTS)).cast("int")).groupBy("block", "part")
    return left.cogroup(right).applyInPandas(compare, "n long")


def _blocked(starts: DataFrame, store: Store) -> DataFrame:
    rows = numbered(starts.select("v"), ["v"], store, "n")
    return store.save(rows.select("v", F.floor(F.col("n") / BLOCK).cast("int").alias("block"), (F.col("n") % BLOCK).cast("int").alias("n")), "starts")


def count_within(graph: DataGraph, left: DataFrame, right: DataFrame, upper: int, store: Store, hubs: DataFrame | None = None, masks: DataFrame | None = None, edges: int | None = None) -> int:
    """How many pairs (vi of left, vj of right, vi <> vj) of an undirected graph lie within upper hops.

    Starts are searched in blocks as bits, by joins or in tasks.  Where hubs are given with the masks of all vertices, pairs that
    a walk through a hub joins are counted by the masks of their ends, and the search, which leaves hubs
    out, adds the pairs that only other walks join.  edges: undirected edges of the graph, where tasks may hold them all.
    """
    if edges is not None and edges <= TASK_EDGES:
        return held_counts(graph.edges(), [(left, right, upper)], graph.total or graph.vertices.count())[0]
    small, large = sorted((store.save(x.select("v").distinct(), "side") for x in (left, right)), key=lambda x: x.rows)
    both = small.join(large, "v", "left_semi")
    if not small.rows:
        return 0
    if hubs is None:
        found = reached_bits(graph, _blocked(small, store), large, upper)
        total = found.select(sum((F.bit_count(b) for b in _BITS[1:]), F.bit_count(_BITS[0])).cast("long").alias("n")).agg(F.sum("n")).first()[0]
        return (total or 0) - both.count()
    names = [f"m{k}" for k in range(upper + 1)]
    masked = lambda rows: rows.join(masks.select("v", *names), "v", "left").select(*rows.columns, *[F.coalesce(m, F.lit(0).cast("long")).alias(m) for m in names])
    starts, ends = masked(small), store.save(masked(large), "ends")
    judged = store.save(through_hubs(starts, ends, upper), "covered", totals={"n": F.sum("covered"), "open": F.count(F.when(F.col("open"), 1))})
    # an end that is also a start reaches itself by a hub nearby, which is no pair
    itself = " or ".join(f"(m{k} & m{upper - k}) <> 0" for k in range(upper + 1))
    total = (judged.totals["n"] or 0) - masked(both).where(itself).count()
    lively = graph.adj.join(F.broadcast(hubs.select(F.col("v").alias("dst"))), "dst", "left_anti").select(F.col("src").alias("v")).distinct()
    rest = store.save(judged.where("open").select("v").join(lively, "v", "left_semi"), "open")
    if not rest.rows:
        return total
    begin, other = (rest, small) if rest.rows < small.rows else (small, rest)
    begin = _blocked(begin, store)
    found = store.save(reached_bits(graph, begin, other, upper, hubs), "reached")
    more = _apart(masked(found.withColumnRenamed("t", "v")).withColumnRenamed("v", "t"), masked(begin), upper)
    return total + (more.agg(F.sum("n")).first()[0] or 0)
