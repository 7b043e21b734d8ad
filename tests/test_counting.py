"""Pairs counted as bits, with and without hubs, in tasks and by joins, against brute force."""

import random
import zlib

import duckdb
import numpy as np
import pandas as pd
import pytest

from pathmatch import registry
from pathmatch.model import Pattern
from pathmatch.operators import counting
from pathmatch.plans import measures
from pathmatch.plans import workloads as w
from pathmatch.sources.graphs import DataGraph, graph
from pathmatch.store import Store

from .brute import distances, neighbours

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def star(spark):
    """Sparse edges between 90 vertices, two of which have many partners; some have none."""
    rnd = random.Random(5)
    edges = {(a, b) for a, b in ((rnd.randrange(80), rnd.randrange(80)) for _ in range(70)) if a < b}
    edges |= {(80, v) for v in range(0, 80, 5)} | {(81, v) for v in range(0, 80, 7)}
    vertices = spark.createDataFrame([(v, "ABC"[v % 3]) for v in range(90)], "v long, label string")
    g = DataGraph.from_edges("star", vertices, spark.createDataFrame(sorted(edges), "a long, b long"))
    return g.stored(Store(spark)), edges


@pytest.mark.parametrize("in_tasks", [True, False])
@pytest.mark.parametrize("hub_degree", [5, 1000])
def test_counts_equal_brute_force(spark, star, monkeypatch, in_tasks, hub_degree):
    g, edges = star
    monkeypatch.setattr(counting, "HUB_DEGREE", hub_degree)
    store, adj = Store(spark), neighbours(sorted(edges))
    hubs = counting.find_hubs(g, store)
    assert (hubs is not None) == (hub_degree == 5)
    masks = counting.hub_masks(g, hubs, 4, store) if hubs is not None else None
    for a, b, upper in (("A", "B", 3), ("A", "A", 4)):
        want = sum(b == "ABC"[v % 3] and v != s and d <= upper for s in range(90) if a == "ABC"[s % 3] and s in adj for v, d in distances(adj, s).items())
        got = counting.count_within(g, g.candidates(a), g.candidates(b), upper, store, hubs, masks, 10 if in_tasks else None)
        assert got == want > 0


def test_wide_counts_make_no_pairs(spark, monkeypatch):
    made = []
    find = w.MeetInMiddle.within
    monkeypatch.setattr(w.MeetInMiddle, "within", lambda *a: made.append(a) or find(*a))
    p = Pattern.of(["N0", "N1"], [(1, 2, 3)])
    got = [tuple(r) for r in measures.level_pair_counts(spark, SF, "copurchase", p).collect()]
    assert not made
    g = graph(spark, SF, "copurchase")
    assert got == [(1, 3, find(w.MeetInMiddle(g), g.candidates("N0"), g.candidates("N1"), 3).count())]


@pytest.mark.parametrize("hub_degree", [5, 1000])
def test_one_job_counts_all_without_leaves(spark, star, monkeypatch, hub_degree):
    g, edges = star
    monkeypatch.setattr(counting, "HUB_DEGREE", hub_degree)
    monkeypatch.setattr(measures, "LEAF_EDGES", 0)
    monkeypatch.setattr(measures, "count_within", None)
    adj, sent = neighbours(sorted(edges)), []
    held = measures.held_counts
    monkeypatch.setattr(measures, "held_counts", lambda rows, *a: sent.append({tuple(r) for r in rows.collect()}) or held(rows, *a))
    p = Pattern.of("ABB", [(1, 2, 3), (2, 3, 4)])
    far = lambda a, b, upper: sum(b == "ABC"[v % 3] and v != s and d <= upper for s in range(90) if a == "ABC"[s % 3] and s in adj for v, d in distances(adj, s).items())
    assert measures.wide_counts(g, p, list(p.edges)) == [far("A", "B", 3), far("B", "B", 4)]
    kept = {(min(x), max(x)) for x in edges if not any(len(adj[v]) == 1 and v % 3 == 2 for v in x)}
    assert len(kept) < len(edges) and sent == [kept]


@pytest.mark.parametrize("hub_degree", [8, 10**6])
def test_task_counts_many_starts_in_parts(hub_degree):
    rnd = random.Random(3)
    edges = sorted({(min(x), max(x)) for x in ((rnd.randrange(900), rnd.randrange(900) // (1 + 5 * (i % 3))) for i in range(1800)) if x[0] != x[1]})
    packed = [zlib.compress(np.array(part, np.int64).T.tobytes()) for part in (edges[:500], edges[500:])]
    held = counting._Held(packed, hub_degree, 5)
    assert bool(held.masks) == (hub_degree == 8)
    adj = neighbours(edges)
    reach = {s: distances(adj, s) for s in range(900) if s in adj}
    for left, right, upper in ((range(0, 900), range(0, 800), 2), (range(0, 600), range(100, 900), 4), (range(0, 900, 7), range(0, 900, 2), 5)):
        want = sum(v != s and v in right and d <= upper for s in left if s in adj for v, d in reach[s].items())
        assert sum(held.count(np.array(left), np.array(right), upper, part, 3) for part in range(3)) == want > 0


def test_two_hop_pairs_of_many_walks_are_counted(spark, star, monkeypatch):
    g, edges = star
    adj = neighbours(sorted(edges))
    walks = lambda a, b: sum(v % 3 == b for s in range(90) if s % 3 == a and s in adj for m in adj[s] for v in adj[m])
    assert counting.two_step_walks(g, g.candidates("A"), g.candidates("B")) == walks(0, 1) > 0
    assert counting.two_step_walks(g, g.candidates("A"), g.candidates("A")) == walks(0, 0)
    monkeypatch.setattr(measures, "graph", lambda *_: g)
    monkeypatch.setattr(measures, "MOST_WALKS", walks(0, 1) - 1)
    made = []
    find = w.lazy_pairs
    monkeypatch.setattr(w, "lazy_pairs", lambda g, p, *a: made.extend(x.e for x in p.edges) or find(g, p, *a))
    p = Pattern.of("ABC", [(1, 2, 2), (2, 3, 1)])
    want = [(1, 2, find(g, p)[1].count()), (2, 1, find(g, p)[2].count())]
    assert [tuple(r) for r in measures.level_pair_counts(spark, SF, "star", p).collect()] == want
    assert made == [2]


@pytest.mark.parametrize("most_walks", [0, 10**9])
def test_strategies_make_no_wide_pairs(spark, monkeypatch, most_walks):
    monkeypatch.setattr(measures, "MOST_WALKS", most_walks)
    asked = []
    for kind in (w.HubLabels, w.HubsAndMiddle):
        monkeypatch.setattr(kind, "within", lambda self, left, right, upper, find=kind.within: asked.append(upper) or find(self, left, right, upper))
    p = Pattern.of(["nation", "supplier", "customer"], [(1, 2, 1), (2, 3, 2), (1, 3, 3)])
    got = {(s, e): n for s, e, n in measures.strategy_counts(spark, SF, "trade", p).collect()}
    assert set(asked) == ({1} if not most_walks else {1, 2})
    g = graph(spark, SF, "trade")
    want = {x.e: w.MeetInMiddle(g).within(g.candidates(p.labels[x.qi]), g.candidates(p.labels[x.qj]), x.upper).count() for x in p.edges}
    assert got == {(s, e): n for s in (1, 3) for e, n in want.items()}


@pytest.mark.parametrize("name", ["e3_counts_T2_trade", "e3_counts_T6_trade"])
def test_counts_on_trade_see_every_returned_line(spark, name):
    con = duckdb.connect()
    for t in ("nation", "supplier", "customer", "part", "orders", "lineitem"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = {e: n for e, _, n in registry.queries()[name](spark, SF).collect()}
    assert got == {e: n for e, _, n in con.sql(registry.oracle_sql()[name]).fetchall()}
    edge, ends = {"e3_counts_T2_trade": (2, "l_partkey, l_orderkey"), "e3_counts_T6_trade": (4, "l_partkey, l_suppkey")}[name]
    assert got[edge] == con.sql(f"SELECT count(*) FROM (SELECT DISTINCT {ends} FROM lineitem WHERE l_returnflag = 'R')").fetchall()[0][0]


def test_task_holds_packed_rows_in_narrow_blocks(monkeypatch):
    """Rows packed by Spark's side, ids merged a few at a time, and blocks of one word instead of all."""
    for name, n in (("PACKED", 70), ("MERGED", 100), ("LOOKED", 64), ("STATE_BYTES", 1)):
        monkeypatch.setattr(counting, name, n)
    rnd = random.Random(7)
    edges = sorted({(min(x), max(x)) for x in ((rnd.randrange(400) * 8 - 900, rnd.randrange(400) // (1 + 3 * (i % 2)) * 8 - 900) for i in range(900)) if x[0] != x[1]})
    rnd.shuffle(edges)
    batches = [pd.DataFrame({"kind": 0, "src": [a for a, _ in part], "dst": [b for _, b in part]}) for part in (edges[:200], edges[200:400], edges[400:])]
    packed = [x for out in counting._pack(iter(batches)) for x in out["ids"]]
    assert len(packed) > 2
    held, adj = counting._Held(packed, 12, 4), neighbours(edges)
    assert held.words == 1 and held.masks and not packed
    assert {int(v): {int(held.ids[t]) for t in held.tails[held.first[i] : held.first[i + 1]]} for i, v in enumerate(held.ids)} == {v: set(near) for v, near in adj.items()}
    ids = np.array(sorted(adj))
    want = sum(v != s and d <= 4 for s in adj for v, d in distances(adj, s).items())
    assert sum(held.count(ids, ids, 4, part, 3) for part in range(3)) == want > 0
