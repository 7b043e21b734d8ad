"""Least lengths of detours with pairs through busy middles made apart, against brute force."""

import random

import pytest

from pathmatch.operators import lower as detours
from pathmatch.sources.graphs import DataGraph
from pathmatch.store import Store

from .brute import neighbours, paths


@pytest.mark.parametrize("most", [0, 2, 62])
@pytest.mark.parametrize("broadcast", [0, 1000])
def test_busy_middles_give_each_pair_once(spark, monkeypatch, most, broadcast):
    monkeypatch.setattr(detours, "BUSY_PAIRS", 20)
    monkeypatch.setattr(detours, "MOST_BUSY", most)
    monkeypatch.setattr(detours, "BROADCAST_ROWS", broadcast)
    rnd = random.Random(2)
    edges = {(a, b) for a, b in ((rnd.randrange(50), rnd.randrange(50)) for _ in range(70)) if a < b}
    edges |= {(50 + k, v) for k in range(3) for v in range(k, 50, k + 2)}
    labels = {v: "ABC"[v % 3] for v in range(53)}
    g = DataGraph.from_edges("d", spark.createDataFrame(sorted(labels.items()), "v long, label string"), spark.createDataFrame(sorted(edges), "a long, b long")).stored(Store(spark))
    adj = neighbours(sorted(edges))
    for b in "BA":
        got = [tuple(r) for r in detours.detour_lengths(g.candidates("A"), g.candidates(b), g, 2, 3).collect()]
        want = {}
        for i in (v for v in labels if labels[v] == "A" and v in adj):
            for j in (v for v in labels if labels[v] == b and v != i and v in adj):
                found = [len(p) - 1 for p in paths(adj, i, j, 3) if len(p) > 2]
                if found:
                    want[i, j] = min(found)
        assert sorted(got) == sorted((i, j, n) for (i, j), n in want.items())
