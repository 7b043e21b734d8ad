"""Pruning goes on for as many jobs as it takes."""

import random

from pathmatch.model import Pattern
from pathmatch.operators import prune
from pathmatch.store import Store


class Rows:
    """Stands for a pair table of n rows."""

    def __init__(self, n):
        self.n = n

    @property
    def rows(self):
        return self.n


class Kept:
    """A store that writes nothing."""

    def save(self, rows, name, totals):
        return rows

    def drop(self, rows):
        pass


def test_fixpoint_after_many_jobs(monkeypatch):
    monkeypatch.setattr(prune, "SMALL_PAIRS", 0)
    monkeypatch.setattr(prune, "one_round", lambda pairs, edges: Rows(max(3, pairs.n - 1)))
    rows, rounds = prune.fixpoint(Rows(403), (), Kept())
    assert (rows.n, rounds) == (3, 201)


def test_one_task_and_rounds_prune_alike(spark, monkeypatch):
    edges = Pattern.of("ABC", [(1, 2), (2, 3), (1, 3)]).edges
    rng, store = random.Random(3), Store(spark)
    rows = sorted({(e, rng.randrange(30), rng.randrange(30), 1) for _ in range(150) for e in (1, 2, 3)})
    pairs = store.save(spark.createDataFrame(rows, "e int, vi long, vj long, d int"))
    found = []
    for small in (0, 10**6):
        monkeypatch.setattr(prune, "SMALL_PAIRS", small)
        again = store.save(pairs)
        kept, _ = prune.fixpoint(again, edges, store)
        found.append(sorted(tuple(r) for r in kept.collect()))
        assert kept.totals == {f"e{x.e}": sum(r[0] == x.e for r in found[-1]) for x in edges}
    assert found[0] == found[1] != rows
