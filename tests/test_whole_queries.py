"""Queries over all of their input against brute force and their SQL on the smallest tables."""

import duckdb
import pytest

from pathmatch import registry
from pathmatch.plans import workloads as w
from pathmatch.sources.graphs import graph

from .brute import distances, neighbours, paths

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in ("customer", "orders", "lineitem"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


@pytest.fixture(scope="module")
def shop(spark):
    """Labels by vertex, partners by vertex."""
    g = graph(spark, SF, "copurchase")
    return {r["v"]: r["label"] for r in g.vertices.collect()}, neighbours([(r["src"], r["dst"]) for r in g.edges().collect()])


def rows(spark, duck, name):
    df = registry.queries()[name](spark, SF)
    got = sorted(tuple(r) for r in df.collect())
    found = duck.sql(registry.oracle_sql()[name])
    at = [found.columns.index(c) for c in df.columns]
    assert got == sorted(tuple(r[i] for i in at) for r in found.fetchall())
    return got


@pytest.mark.parametrize(("name", "lower", "upper"), [("detour_paths_1_2", 1, 2), ("detour_paths_2_2", 2, 2), ("detour_paths_3_3", 3, 3), ("shortest_paths_copurchase", 1, 2)])
def test_every_near_pair_is_searched(spark, duck, shop, name, lower, upper):
    labels, adj = shop
    want = []
    for a in (v for v in labels if labels[v] == "N0"):
        for b in (v for v, d in distances(adj, a).items() if labels[v] == "N1" and d <= 2):
            found = [p for p in paths(adj, a, b, upper) if len(p) > lower]
            if found:
                best = min(found, key=lambda p: (len(p), p))
                want.append((a, b, *(["-".join(map(str, best))] if "detour" in name else []), len(best) - 1))
    assert any(a % 5 for a, *_ in want)
    assert rows(spark, duck, name) == sorted(want)


def test_every_path_of_two_hops(spark, duck, shop):
    labels, adj = shop
    want = [f"{a}-{b}-{c}" for a in adj if labels[a] == "N0" for b in adj[a] for c in adj[b] if c != a]
    assert any(int(p.split("-")[2]) % 50 for p in want)
    assert rows(spark, duck, "arr_path_expand") == sorted((p,) for p in want)


def test_every_place_of_every_list(spark, duck, shop):
    want = [(a, i, b) for a, near in shop[1].items() for i, b in enumerate(sorted(near))]
    assert any(i >= 3 for _, i, _ in want)
    assert rows(spark, duck, "arr_posexplode") == sorted(want)


@pytest.mark.parametrize("name", ["components", "pattern_views", "drawing_actions", "udtf_pattern"])
def test_every_customer_draws(spark, duck, name):
    got = rows(spark, duck, name)
    assert len({r[0] for r in got}) == spark.read.parquet(f"{SF}/customer.parquet").count()


def test_join_order_counts_the_labels_again(spark, duck, monkeypatch):
    first = rows(spark, duck, "join_order_T3")
    counted, labels = [], type(graph(spark, SF, "copurchase")).labels
    monkeypatch.setattr(type(graph(spark, SF, "copurchase")), "labels", lambda g: counted.append(g.name) or labels(g))
    assert rows(spark, duck, "join_order_T3") == first and counted == ["copurchase"]


@pytest.mark.parametrize("name", ["distance_sample", "calibrate"])
def test_no_index_without_a_limit(spark, duck, monkeypatch, name):
    """Bounded distances come from the sessions' index, which has a budget; labels of every vertex are never written."""
    limits, build = [], w.build_hub_labels
    monkeypatch.setattr(w, "_indexes", {})
    monkeypatch.setattr(w, "build_hub_labels", lambda g, store, depth, budget: limits.append((depth, budget)) or build(g, store, depth, budget=budget))
    rows(spark, duck, name)
    assert limits == [(w.INDEX_DEPTH, w.INDEX_BUDGET)]
