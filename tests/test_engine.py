"""The worked example, and properties on small random graphs, against brute force."""

import random

import pytest
from pyspark.sql import functions as F

from pathmatch.model import Action, CostParams, Pattern
from pathmatch.operators.distance import FrontierBFS, HubLabels, HubPlusFrontier, HubsAndMiddle, MeetInMiddle, build_hub_labels, distances
from pathmatch.operators.enumerate import as_sets, join_order, matches, matches_by_search
from pathmatch.operators.lower import detour_lengths, explain, find_paths, lower_filter
from pathmatch.operators.populate import neighbour_pairs, two_hop_pairs
from pathmatch.plans.measures import change_counters
from pathmatch.plans.session import Session
from pathmatch.plans.variants import component_ids, directed_reach, k_label_filter, p_hom
from pathmatch.sources.graphs import TINY_EDGES, TINY_LABELS, DataGraph, tiny
from pathmatch.functions import stats
from pathmatch.store import Store
from tests import brute

EXAMPLE = Pattern.of("ABC", [(1, 2), (2, 3, 2), (1, 3, 3)])
FOUND = {(2, 5, 12), (3, 6, 12), (3, 8, 12)}
LABELS = dict(enumerate(TINY_LABELS, 1))


def rows(df):
    return {tuple(r) for r in df.collect()}


@pytest.fixture(scope="module")
def store(spark):
    return Store(spark)


@pytest.fixture(scope="module")
def example(spark, store):
    return tiny(spark).stored(store)


@pytest.fixture(scope="module")
def noise(spark, store):
    rng = random.Random(11)
    labels = {v: rng.choice("ABC") for v in range(40)}
    edges = [(rng.randrange(40), rng.randrange(40)) for _ in range(55)]
    g = DataGraph.from_edges("noise", spark.createDataFrame(list(labels.items()), "v long, label string"), spark.createDataFrame(edges, "a long, b long"))
    return g.stored(store), labels, edges


def test_graph_is_simple_and_symmetric(noise):
    g, _, edges = noise
    assert rows(g.adj) == {(a, b) for v, near in brute.neighbours(edges).items() for a, b in ((v, u) for u in near)}


def test_example_levels_step_by_step(spark, example, store):
    s = Session(example, store)
    seen = []
    for a in [Action("vertex", q=1, label="A"), Action("vertex", q=2, label="B"), Action("edge", e=1, qi=1, qj=2), Action("vertex", q=3, label="C"), Action("edge", e=2, qi=2, qj=3, upper=2), Action("edge", e=3, qi=1, qj=3, upper=3)]:
        s.apply(a)
        seen.append({q: {r["v"] for r in s.index.level(q).collect()} for q in s.index.labels})
    assert seen[2] == {1: {2, 3, 4}, 2: {5, 6, 7, 8}}
    assert seen[4] == {1: {2, 3}, 2: {5, 6, 8}, 3: {12}} == seen[5]
    assert {r["v"]: r["partners"] for r in s.index.partners(3, 1).collect()} == {2: [12], 3: [12]}
    assert rows(s.run()) == FOUND
    assert s.index.size()["vertices"] == 6


@pytest.mark.parametrize("policy", ["eager", "park_run", "park_idle", "all_at_run"])
@pytest.mark.parametrize("order", [(1, 2, 3), (3, 2, 1)])
def test_policies_and_orders_agree(example, store, policy, order):
    s = Session(example, store, policy, CostParams(t_avg=1.0)).draw(EXAMPLE.ordered(order))
    assert rows(s.run()) == FOUND
    assert rows(s.index.pairs().select("e", "vi", "vj")) == {(1, 2, 5), (1, 3, 6), (1, 3, 8), (2, 5, 12), (2, 6, 12), (2, 8, 12), (3, 2, 12), (3, 3, 12)}


def test_deferral_follows_the_estimate(example, store):
    # 4 A x 1 C candidates at 0.9 s each are over 2 s; after the other edges 2 x 1 fit
    late, params = EXAMPLE.ordered((3, 2, 1)), CostParams(t_avg=0.9)
    idle = Session(example, store, "park_idle", params).draw(late)
    assert [t[:2] for t in idle.trace] == [("park", 3), ("process", 2), ("process", 1), ("process", 3)] and not idle.parked
    run = Session(example, store, "park_run", params).draw(late)
    run.run()
    assert [t[:2] for t in run.trace] == [("park", 3), ("process", 2), ("process", 1), ("drain", 3)]
    assert not Session(example, store, "park_run", CostParams(t_avg=0.5)).draw(late).parked  # equal is not expensive


def test_changes_start_from_work_that_is_done(example, store):
    """A far edge that the drawing leaves parked is no work of the change; near edges are taken up anew before far ones."""
    s = Session(example, store, "park_idle", CostParams(t_avg=10.0)).draw(EXAMPLE)
    assert s.parked == [3]
    found = {r["change"]: r["populated"] for r in change_counters(s).collect()}
    assert found["tighten"] == 0
    again = [e for kind, e, _ in s.trace[s.trace.index(("reset", 3, 0.0)) :] if kind in ("process", "drain")]
    assert again == [1, 2, 3, 1, 2]


@pytest.mark.parametrize(("lower", "upper"), [(1, 1), (1, 2), (2, 2), (2, 3), (3, 3)])
def test_lengths_of_detours(noise, lower, upper):
    g, labels, edges = noise
    adj = brute.neighbours(edges)
    want = set()
    for a in (v for v in labels if labels[v] == "A"):
        for b in (v for v in labels if labels[v] == "B"):
            found = [len(p) - 1 for p in brute.paths(adj, a, b, upper) if len(p) > lower]
            want |= {(a, b, min(found))} if found else set()
    assert want and rows(detour_lengths(g.candidates("A"), g.candidates("B"), g, lower, upper)) == want


def test_late_tests_give_the_same_matches(example, store):
    """Parked closing edges are tested on the ends of matches, with and without a distance index."""
    full = build_hub_labels(example, store, first=3)
    part = build_hub_labels(example, store, first=3, budget=1)
    assert full.hubs is None and part.hubs is not None
    for provider in (None, HubLabels(full), HubsAndMiddle(example, part, part.hubs)):
        s = Session(example, store, "park_run", CostParams(t_avg=10.0), provider=provider, late=True).draw(EXAMPLE.ordered((3, 2, 1)))
        assert s.parked == [3] and rows(s.run()) == FOUND and s.trace[-1][:2] == ("test", 3)
    every = Session(example, store, "all_at_run", late=True).draw(EXAMPLE)
    assert rows(every.run()) == FOUND


def test_changes_equal_a_new_drawing(example, store):
    changes = {
        "delete": ([Action("delete", e=1)], EXAMPLE.without(1)),
        "tighten": ([Action("bounds", e=2, lower=1, upper=1)], EXAMPLE.bounds({2: (1, 1)})),
        "loosen": ([Action("bounds", e=1, lower=1, upper=2)], EXAMPLE.bounds({1: (1, 2)})),
        "both": ([Action("bounds", e=1, lower=1, upper=3), Action("bounds", e=3, lower=1, upper=2)], EXAMPLE.bounds({1: (1, 3), 3: (1, 2)})),
    }
    for policy in ("eager", "park_idle"):
        for actions, end in changes.values():
            s = Session(example, store, policy).draw(EXAMPLE)
            for a in actions:
                s.apply(a)
            assert rows(s.run()) == brute.matches(LABELS, TINY_EDGES, end)
    tightened = Session(example, store).draw(EXAMPLE)
    tightened.set_bounds(2, 1, 1)
    assert rows(tightened.run()) == {(2, 5, 12), (3, 8, 12)}


def test_run_needs_a_connected_pattern(example, store):
    s = Session(example, store).draw(Pattern.of("AB", []))
    with pytest.raises(ValueError):
        s.run()
    with pytest.raises(ValueError):
        Session(example, store, "sometimes")


def test_single_vertex_and_absent_label(example, store):
    assert rows(Session(example, store).draw(Pattern.of("C", [])).run()) == {(12,)}
    assert rows(Session(example, store).draw(Pattern.of("AZ", [(1, 2, 3)])).run()) == set()


def test_lower_bounds_give_detours(spark, example):
    p = EXAMPLE.bounds({3: (3, 3)})
    numbered = spark.createDataFrame([(i, *m) for i, m in enumerate(sorted(FOUND))], "match_id long, q1 long, q2 long, q3 long")
    found = {(r["match_id"], r["e"]): r["path"] for r in explain(numbered, p, example).collect()}
    assert found[1, 3] == [3, 6, 9, 12] == found[2, 3] and 0 not in {k[0] for k in found}
    plain = numbered.drop("match_id")
    assert rows(lower_filter(plain, p, example)) == {(3, 6, 12), (3, 8, 12)}
    assert rows(lower_filter(plain, EXAMPLE, example)) == FOUND


def test_paths_are_simple_and_least(spark, noise):
    g, labels, edges = noise
    adj = brute.neighbours(edges)
    ends = [(a, b) for a in range(0, 40, 3) for b in range(1, 40, 5) if a != b]
    pairs = spark.createDataFrame(ends, "vi long, vj long")
    for lower, upper in ((1, 3), (2, 3), (3, 4), (4, 4)):
        want = {}
        for a, b in ends:
            found = [p for p in brute.paths(adj, a, b, upper) if lower <= len(p) - 1]
            if found:
                want[a, b] = min(found, key=lambda p: (len(p), p))
        assert {(r["vi"], r["vj"]): r["path"] for r in find_paths(pairs, g, lower, upper).collect()} == want


@pytest.mark.parametrize("upper", [1, 2, 3, 5])
def test_providers_and_strategies_find_the_same_pairs(noise, store, upper):
    g, labels, edges = noise
    adj = brute.neighbours(edges)
    want = {(a, b, d) for a in labels if labels[a] == "A" for b, d in brute.distances(adj, a).items() if labels[b] in "A" and 0 < d <= upper}
    level = g.candidates("A")
    hubs = HubLabels(build_hub_labels(g, store, first=4))
    for provider in (FrontierBFS(g), MeetInMiddle(g), HubPlusFrontier(g, 5), hubs):
        assert rows(provider.within(level, level, upper)) == want
    assert rows(hubs.exists(level, level, upper)) == {(a,) for a, _, _ in want}
    for scan in ("out", "in", "cost"):
        if upper == 1:
            assert rows(neighbour_pairs(level, level, g, scan)) == want
        if upper == 2:
            assert rows(two_hop_pairs(level, level, g, scan)) == want


def test_hub_labels_are_exact(spark, noise, store):
    g, labels, edges = noise
    adj = brute.neighbours(edges)
    cover = build_hub_labels(g, store, first=2, growth=3)
    every = spark.createDataFrame([(a, b) for a in labels for b in labels if a != b], "vi long, vj long")
    assert {(r["vi"], r["vj"]): r["d"] for r in distances(every, cover).collect()} == {(a, b): d for a in labels for b, d in brute.distances(adj, a).items() if d}


SHAPES = [Pattern.of("ABC", [(1, 2), (2, 3, 2), (1, 3, 3)]), Pattern.of("ABAB", [(1, 2, 2), (2, 3), (3, 4, 2), (4, 1)]), Pattern.of("CABA", [(1, 2, 2), (1, 3), (1, 4, 3)])]


@pytest.mark.parametrize("pattern", SHAPES)
def test_random_graph_matches(noise, store, pattern):
    g, labels, edges = noise
    want = brute.matches(labels, edges, pattern)
    s = Session(g, store).draw(pattern)
    assert rows(s.run()) == want
    kept = {x.e: set() for x in pattern.edges}
    for r in s.index.pairs().collect():
        kept[r["e"]].add((r["vi"], r["vj"]))
    raw = Session(g, store, prunes=False).draw(pattern)
    assert rows(raw.run()) == want
    loose = {x.e: {(r["vi"], r["vj"]) for r in raw.index.tables[x.e].collect()} for x in pattern.edges}
    assert kept == brute.fixpoint(pattern, loose)
    order = join_order(pattern, s.index.level_sizes(), connected=True)
    assert rows(matches_by_search(pattern, s.index.tables, order, blocks=3)) == want
    assert rows(matches(pattern, s.index.tables, order, injective=False)) == brute.matches(labels, edges, pattern, injective=False)
    assert {tuple(r[0]) for r in as_sets(s.matches()).collect()} == {tuple(sorted(m)) for m in want}
    assert rows(Session(g, store, strategies=1).draw(pattern).run()) == want


def test_reachability_and_labels_around(spark, noise, store):
    g, labels, edges = noise
    adj = brute.neighbours(edges)
    got = {r["v"]: r["c"] for r in component_ids(g, store).collect()}
    assert got == {v: min(brute.distances(adj, v)) for v in labels}
    want = {(a, b) for a in labels if labels[a] == "A" for b in brute.distances(adj, a) if labels[b] == "B"}
    assert rows(p_hom(g, Pattern.of("AB", [(1, 2)]))) == want
    sim = spark.createDataFrame([(1, 0, 0.9), (1, 1, 0.2), (2, 2, 0.8)], "q int, v long, score double")
    assert rows(p_hom(g, Pattern.of("AB", [(1, 2)]), sim, 0.5)) == ({(0, 2)} if 2 in brute.distances(adj, 0) else set())
    near = {v: {labels[u] for u in adj.get(v, ())} for v in labels}
    assert rows(k_label_filter(g, g.candidates("A"), {"B", "C"}, 1)) == {(v,) for v in labels if labels[v] == "A" and {"B", "C"} <= near[v]}
    down = {(a, b) for a, b in ((v, u) for v in adj for u in adj[v]) if a < b}
    reach = set(down)
    while True:
        more = reach | {(a, d) for a, b in reach for c, d in down if b == c}
        if more == reach:
            break
        reach = more
    assert rows(directed_reach(g, "A", "B")) == {(a, b) for a, b in reach if labels[a] == "A" and labels[b] == "B"}


def test_statistics(noise):
    g, labels, edges = noise
    adj = brute.neighbours(edges)
    assert {r["v"]: r["deg"] for r in stats.degrees(g).collect()} == {v: len(adj.get(v, ())) for v in labels}
    two = {v: len({u for u, d in brute.distances(adj, v).items() if 0 < d <= 2}) for v in labels}
    assert {r["v"]: r["two_hop"] for r in stats.two_hop_counts(g).collect()} == two
    sketch = {r["v"]: r["two_hop"] for r in stats.two_hop_counts(g, "hll").collect()}
    assert all(abs(sketch[v] - n) <= 1 + 0.1 * n for v, n in two.items() if n)
    assert stats.label_stats(g).agg(F.sum("p")).first()[0] == pytest.approx(1)


def test_no_cartesian_product_in_match_plans(noise):
    g, *_ = noise
    from pathmatch.plans.workloads import lazy_pairs

    plan = matches(SHAPES[0], lazy_pairs(g, SHAPES[0]), [1, 2, 3])._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
