"""Documents packed into sequences by a grouping genetic algorithm on islands.

Pieces of one length are alike, so a packing is a table of bin patterns (how many pieces of
which lengths share a sequence) with their numbers of copies.  Its size depends on the
sequence length, not on the corpus; only the histogram of lengths and such tables ever
reach the driver or an island.
"""

from __future__ import annotations

import pickle
import random
import zlib
from bisect import bisect_left, insort
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Scratch, bounded
from .tokens import default_path, tokenizer

CAPACITY, END_ID = 4096, 1
#: Islands, their populations, generations between migrations, and migrations.
ISLANDS, POPULATION, GENERATIONS, EPOCHS = 4, 6, 10, 2
#: A bin is well filled, and may be inherited whole, if it leaves at most so many places.
SPARE = 2
#: Different lengths up to which displaced pieces are tried in threes, a search whose cost grows with their square.
TRIPLED = 400

Pattern = tuple  # ((length, how many), ...), longest first
Packing = dict  # Pattern -> copies


def room(pattern: Pattern, capacity: int) -> int:
    return capacity - sum(n * k for n, k in pattern)


def best_fit(loose: dict, capacity: int, start: Packing | None = None, order: list | None = None) -> Packing:
    """Puts pieces {length: count} into the tightest bins they fit, longest first, into those of `start` too.

    All alike bins and pieces move together: a step uses up a length or a class of bins.
    """
    out: Packing = {}
    classes: dict[int, dict[Pattern, int]] = {}
    rooms: list[int] = []

    def put(pattern: Pattern, copies: int) -> None:
        left = room(pattern, capacity)
        if not left:
            out[pattern] = out.get(pattern, 0) + copies
            return
        if not classes.get(left):
            classes[left] = {}
            insort(rooms, left)
        classes[left][pattern] = classes[left].get(pattern, 0) + copies

    for pattern, copies in (start or {}).items():
        put(pattern, copies)
    for length in order or sorted(loose, reverse=True):
        count = loose[length]
        while count > 0:
            i = bisect_left(rooms, length)
            if i == len(rooms):
                pattern, copies, left = (), count, capacity
            else:
                left = rooms[i]
                pattern, copies = classes[left].popitem()
                if not classes[left]:
                    del classes[left], rooms[i]
            each = left // length
            full, some = min(copies, count // each), 0
            if full:
                put(_with(pattern, length, each), full)
                count -= full * each
            if full < copies and count:
                some = min(count, each)
                put(_with(pattern, length, some), 1)
                count -= some
            if pattern and copies > full + bool(some):
                put(pattern, copies - full - bool(some))
    for found in classes.values():
        for pattern, copies in found.items():
            out[pattern] = out.get(pattern, 0) + copies
    return out


def _with(pattern: Pattern, length: int, k: int) -> Pattern:
    have = dict(pattern)
    have[length] = have.get(length, 0) + k
    return tuple(sorted(have.items(), reverse=True))


def score(packing: Packing, capacity: int) -> tuple:
    """Fewer sequences first; among equals, those with fuller bins."""
    return sum(packing.values()), -sum(m * (1 - room(p, capacity) / capacity) ** 2 for p, m in packing.items())


def crossover(mother: Packing, father: Packing, pieces: dict, capacity: int, rng: random.Random) -> Packing:
    """Well-filled bins of the father go whole into a copy of the mother; her bins that would
    then hold a piece twice are emptied, and what they lose is put back by best fit."""
    left, child = Counter(pieces), {}
    for source, chosen in ((father, True), (mother, False)):
        items = list(source.items())
        rng.shuffle(items)
        if not chosen:
            items.sort(key=lambda x: room(x[0], capacity))
        for pattern, copies in items:
            if chosen and (room(pattern, capacity) > SPARE or rng.random() < 0.5):
                continue
            most = min(copies, *(left[n] // k for n, k in pattern))
            if most:
                child[pattern] = child.get(pattern, 0) + most
                for n, k in pattern:
                    left[n] -= k * most
    return best_fit({n: k for n, k in left.items() if k}, capacity, child)


def triples(loose: dict, capacity: int) -> Packing:
    """Well-filled bins of three pieces, from the longest piece down; takes them out of `loose`."""
    out: Packing = {}
    for first in sorted(loose, reverse=True):
        while loose[first] > 0:
            left = loose.copy()
            left[first] -= 1
            lengths = sorted(n for n, k in left.items() if k and n <= capacity - first)
            low, high, best = 0, len(lengths) - 1, None
            while low <= high:
                a, b = lengths[low], lengths[high]
                total = a + b
                if total > capacity - first or (low == high and left[a] < 2):
                    high -= 1
                    continue
                if best is None or total > best[0]:
                    best = (total, a, b)
                low += 1
            if best is None or capacity - first - best[0] > SPARE:
                break
            need = Counter([first, best[1], best[2]])
            copies = min(loose[n] // k for n, k in need.items())
            for n, k in need.items():
                loose[n] -= k * copies
            pattern = tuple(sorted(need.items(), reverse=True))
            out[pattern] = out.get(pattern, 0) + copies
    return out


def mutate(packing: Packing, capacity: int, rng: random.Random) -> Packing:
    """Empties the worst bins and a few others, and puts their pieces back, at times as triples
    first, by best fit in a perturbed order."""
    items = sorted(packing.items(), key=lambda x: -room(x[0], capacity))
    worst, share = max(1, len(items) // 10), rng.choice((0.05, 0.3))
    out, loose = {}, Counter()
    for i, (pattern, copies) in enumerate(items):
        gone = copies if i < worst and room(pattern, capacity) > 0 else (1 if rng.random() < share else 0)
        if copies > gone:
            out[pattern] = copies - gone
        for n, k in pattern:
            loose[n] += k * gone
    loose = {n: k for n, k in loose.items() if k}
    if len(loose) <= TRIPLED and rng.random() < 0.7:
        for pattern, copies in triples(loose, capacity).items():
            out[pattern] = out.get(pattern, 0) + copies
        loose = {n: k for n, k in loose.items() if k}
    order = sorted(loose, key=lambda n: -n * (1 + 0.1 * rng.random()))
    return best_fit(loose, capacity, out, order)


def evolve(pieces: dict, capacity: int, seed: int, elites: list, generations: int, population: int) -> Packing:
    """One island: all its generations, from the elites that came to it and packings of perturbed order."""
    rng = random.Random(seed)
    people = list(elites)[:population]
    while len(people) < population:
        order = sorted(pieces, key=lambda n: -n * (1 + 0.05 * (len(people) + 1) * rng.random()))
        people.append(best_fit(pieces, capacity, None, order))
    for _ in range(generations):
        people.sort(key=lambda p: score(p, capacity))
        mother, father = people[0], people[rng.randrange(1, len(people))] if len(people) > 1 else people[0]
        if rng.random() < 0.5:
            mother, father = father, mother
        child = mutate(crossover(mother, father, pieces, capacity, rng), capacity, rng)
        if child not in people:
            people[-1] = min(people[-1], child, key=lambda p: score(p, capacity))
    return min(people, key=lambda p: score(p, capacity))


def plan_bins(spark: SparkSession, pieces: dict, capacity: int, islands: int = ISLANDS, epochs: int = EPOCHS, generations: int = GENERATIONS, population: int = POPULATION) -> Packing:
    """Islands evolve as tasks; after each epoch every island's best goes on to the next one in the ring.

    Best fit, longest first, is one elite of the first island.  Every epoch runs, also where
    the number of sequences cannot fall any more: what then improves is how full most are.
    """
    if not pieces:
        return {}
    best = best_fit(pieces, capacity)
    ring: list[list] = [[best] if not i else [] for i in range(islands)]
    for epoch in range(epochs):
        state = pickle.dumps((pieces, ring))

        def island(batches: Iterator[pa.RecordBatch], state: bytes = state, epoch: int = epoch) -> Iterator[pa.RecordBatch]:
            own, all_elites = pickle.loads(state)
            for batch in batches:
                for i in batch.column(0).to_pylist():
                    found = evolve(own, capacity, 1000 * epoch + i, all_elites[i], generations, population)
                    yield pa.RecordBatch.from_arrays([pa.array([i], pa.int64()), pa.array([pickle.dumps(found)], pa.binary())], names=["island", "packing"])

        rows = spark.range(0, islands, 1, islands).mapInArrow(island, "island long, packing binary").collect()  # bounded by the capacity
        found = {r["island"]: pickle.loads(bytes(r["packing"])) for r in rows}
        best = min([best, *found.values()], key=lambda p: score(p, capacity))
        ring = [[found[i], found[(i - 1) % islands]] for i in range(islands)]
    return best


def _pieces(path: str, capacity: int, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, task = tokenizer(path).ids, TaskContext.get().partitionId()
        seen: dict[int, int] = {}
        end = int(end_id).to_bytes(4, "little")
        for batch in (whole.slice(i, 500) for whole in batches for i in range(0, whole.num_rows, 500)):
            out: list[list] = [[] for _ in range(6)]
            source = []
            for i, text in enumerate(batch.column(1).to_pylist()):
                ids = encode(text) + end
                for piece, at in enumerate(range(0, len(ids), 4 * capacity)):
                    part = ids[at : at + 4 * capacity]
                    length = len(part) // 4
                    nth = seen.get(length, 0)
                    seen[length] = nth + 1
                    source.append(i)
                    for column, value in zip(out, (piece, at // 4, length, zlib.crc32(part), task, nth), strict=True):
                        column.append(value)
            kinds = (pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(source, pa.int64())), *[pa.array(c, k) for c, k in zip(out, kinds, strict=True)]], names=["doc_id", "piece", "start", "length", "ids_crc32", "task", "nth"])

    return run


def _places(packing: Packing) -> dict[str, np.ndarray]:
    """For each length and pattern, the ranks of the length's pieces that the pattern takes."""
    taken: Counter = Counter()
    rows, sequence = [], 0
    for pattern, copies in sorted(packing.items()):
        offset = 0
        for length, k in pattern:
            rows.append((length, taken[length], sequence, k, offset))
            taken[length] += k * copies
            offset += k * length
        sequence += copies
    table = np.array(sorted(rows), np.int64).reshape(-1, 5)
    return dict(zip(("length", "rank", "sequence", "k", "offset"), table.T, strict=True))


def _place(places: dict[str, np.ndarray]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        starts = np.flatnonzero(np.diff(places["length"], prepend=-1))
        first, last = places["length"][starts], np.append(starts[1:], len(places["length"]))
        for batch in batches:
            length, rank = (batch.column(i).to_numpy() for i in (3, 5))
            row = np.empty(len(length), np.int64)
            order = np.argsort(length, kind="stable")
            bounds = np.flatnonzero(np.diff(length[order], prepend=-1))
            for at, to in zip(bounds, np.append(bounds[1:], len(order)), strict=True):
                j = np.searchsorted(first, length[order[at]])
                low, high = starts[j], last[j]
                row[order[at:to]] = low + np.searchsorted(places["rank"][low:high], rank[order[at:to]], side="right") - 1
            within, k = rank - places["rank"][row], places["k"][row]
            sequence = places["sequence"][row] + within // k
            offset = places["offset"][row] + within % k * length
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(sequence), pa.array(offset)], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return run


def pack(docs: DataFrame, capacity: int = CAPACITY, path: str | None = None, end_id: int = END_ID) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset of every piece of every document.

    A document is its ids and `end_id`; only one longer than `capacity` is cut.  Pieces are
    ranked within their length by task and place in the task, so no length is ever gathered,
    and the plan's patterns take ranks.  A null text is empty (one piece, the end id); ids
    may be null or repeat, each row is packed; no rows give no rows.
    """
    spark, scratch = docs.sparkSession, Scratch(docs.sparkSession)
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, task int, nth long"
    pieces = scratch.save(docs.select("doc_id", "text").mapInArrow(_pieces(path or default_path(), capacity, end_id), schema), "pieces")
    counts = pieces.groupBy("length", "task").agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    bases = scratch.save(counts.select("length", "task", "n", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base")), "bases")
    histogram = {r[0]: r[1] for r in bases.groupBy("length").agg(F.sum("n")).collect()}  # at most `capacity` rows
    places = _places(plan_bins(spark, histogram, capacity))
    # lengths x tasks grow with the corpus: sent to all only below a counted size, else both sides are shuffled
    ranked = pieces.join(bounded(bases.drop("n"), 24), ["length", "task"]).select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("base") + F.col("nth")).alias("rank"))
    return ranked.mapInArrow(_place(places), "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
