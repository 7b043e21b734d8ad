"""Wide edges that sessions leave to Run, the edges that others imply, and orders by growth."""

import pytest
from pyspark.sql import functions as F

from pathmatch.model import Pattern, PatternEdge
from pathmatch.operators import enumerate as joins
from pathmatch.operators.enumerate import implied, order_by_growth
from pathmatch.plans import session as sessions
from pathmatch.plans import workloads as w
from pathmatch.plans.session import POLICIES, Session
from pathmatch.sources.graphs import DataGraph
from pathmatch.store import Store

from . import brute

LABELS = {v: "ABC"[v % 3] for v in range(24)}
EDGES = [(v, (v * 7 + 1) % 24) for v in range(24)] + [(v, (v * 5 + 2) % 24) for v in range(0, 24, 3)] + [(0, 9), (2, 16)]
#: The first edge follows from the other two; in the second pattern it does not; the third is a bridge.
IMPLIED = Pattern.of("ABC", [(1, 2, 4), (2, 3, 1), (1, 3, 2)])
ASKED = Pattern.of("ABC", [(1, 2, 3), (2, 3, 2), (1, 3, 2)])
BRIDGE = Pattern.of("ABA", [(1, 2, 3), (2, 3, 1)])


@pytest.fixture(scope="module")
def small(spark):
    vertices = spark.createDataFrame(sorted(LABELS.items()), "v long, label string")
    return DataGraph.from_edges("small", vertices, spark.createDataFrame(EDGES, "a long, b long")).stored(Store(spark))


def rows(df):
    return {tuple(r) for r in df.collect()}


@pytest.mark.parametrize("policy", POLICIES)
def test_wide_edges_are_held_under_every_policy(spark, small, monkeypatch, policy):
    monkeypatch.setattr(sessions, "WIDE_PAIRS", 0)
    for pattern, populated in ((IMPLIED, {2, 3}), (ASKED, {2, 3}), (BRIDGE, {1, 2})):
        s = Session(small, Store(spark), policy, holds=True).draw(pattern)
        assert rows(s.run()) == brute.matches(LABELS, EDGES, pattern)
        assert set(s.index.tables) == populated
        assert [e for k, e, _ in s.trace if k == "test"] == ([1] if pattern is ASKED else [])


@pytest.mark.parametrize("pattern", [IMPLIED, ASKED, BRIDGE])
def test_no_index_skips_what_is_implied(spark, small, monkeypatch, pattern):
    tested = []
    find = w.populate
    monkeypatch.setattr(w, "populate", lambda *a, **k: tested.append(a[2]) or find(*a, **k))
    monkeypatch.setattr(w, "distance_index", lambda *a: w.MeetInMiddle(small))
    for kept in (w._sizes, w._links):
        for key in [k for k in kept if k[2] == "small"]:
            del kept[key]
    monkeypatch.setattr(w, "graph", lambda *a: small)
    assert rows(w.no_index(spark, "small", "small", pattern)) == brute.matches(LABELS, EDGES, pattern)
    assert (4 in tested) == (pattern is not IMPLIED and 4 in [x.upper for x in pattern.edges])


def test_implied_needs_a_path_that_is_short_enough():
    path = [PatternEdge(2, 1, 3, 1, 2), PatternEdge(3, 3, 2, 1, 2)]
    assert implied(PatternEdge(1, 1, 2, 1, 4), path)
    assert not implied(PatternEdge(1, 1, 2, 1, 3), path)
    assert not implied(PatternEdge(1, 1, 2, 1, 9), path[:1])


def test_order_leaves_the_fan_to_the_end():
    p = Pattern.of("SNCO", [(1, 2), (2, 3), (3, 4)])
    order = order_by_growth(p, {1: 6_000, 2: 90_000, 3: 900_000}, {1: 6_000, 2: 25, 3: 90_000, 4: 900_000})
    assert order[-1] == 1


def test_growing_joins_are_broadcast_and_dealt_out(spark, small, monkeypatch):
    monkeypatch.setattr(joins, "TASK_ROWS", 8)
    monkeypatch.setattr(sessions, "WIDE_PAIRS", 0)
    found = Session(small, Store(spark), "park_run", holds=True).draw(IMPLIED).run()
    assert rows(found) == brute.matches(LABELS, EDGES, IMPLIED)
    plan = found._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan and "REPARTITION_BY_NUM" in plan


def test_no_index_searches_no_deeper_than_what_it_asks(spark, small, monkeypatch):
    asked = []
    monkeypatch.setattr(w, "distance_index", lambda *a: asked.append(a[3:]) or w.MeetInMiddle(small))
    for kept in (w._sizes, w._links):
        for key in [k for k in kept if k[2] == "small"]:
            del kept[key]
    monkeypatch.setattr(w, "graph", lambda *a: small)
    assert rows(w.no_index(spark, "small", "small", IMPLIED)) == brute.matches(LABELS, EDGES, IMPLIED)
    assert set(asked) == {(2, 2)}


@pytest.mark.parametrize("merge", [True, False])
def test_rows_of_growing_joins_follow_their_key(spark, monkeypatch, merge):
    """Rows that meet the same partners lie side by side in the written result, by merging as by broadcast."""
    monkeypatch.setattr(joins, "TASK_ROWS", 50)
    many, few = [(a, a % 7) for a in range(70)], [(b, 100 + c) for b in range(7) for c in range(3 + b)]
    pairs = {1: spark.createDataFrame(many, "vi long, vj long").repartition(5), 2: spark.createDataFrame(few, "vi long, vj long").repartition(3)}
    counts = {1: len(many), 2: len(few)}
    monkeypatch.setattr(joins, "BROADCAST_ROWS", len(few) if merge else 1000)
    p = Pattern.of("ABC", [(1, 2), (2, 3)])
    found = joins.matches(p, pairs, [3, 2, 1] if merge else [1, 2, 3], counts=counts, sizes={1: 70, 2: 7, 3: len(few)})
    assert rows(found) == {(a, b, c) for a, b in many for x, c in few if x == b}
    placed = [(r["part"], r["q2"], r["q1"]) for r in found.select(F.spark_partition_id().alias("part"), "q1", "q2").collect()]
    apart = [x for i, x in enumerate(placed) if i == 0 or placed[i - 1] != x]
    assert len(apart) == len(many)
    keys = [x for i, x in enumerate(placed) if i == 0 or placed[i - 1][:2] != x[:2]]
    assert len(keys) == len({x[:2] for x in placed}) < len(many)
