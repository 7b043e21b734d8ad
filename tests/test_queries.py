"""Registered queries against their SQL twins on the smallest tables, and streams against their batch."""

import math

import duckdb
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry_points
from pathmatch import registry
from pathmatch.plans.session import Session
from pathmatch.plans import measures
from pathmatch.plans import workloads as w
from pathmatch.operators.distance import FrontierBFS, HubsAndMiddle, MeetInMiddle, build_hub_labels
from pathmatch.operators.populate import two_hop_pairs
from pathmatch.sources.graphs import DataGraph, graph
from pathmatch.store import Store
from pathmatch.streaming import actions

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = ["match_T1_copurchase", "match_T4_coorder", "match_T5_trade", "pruned_pairs_T6_copurchase", "e2_sizes_T3", "eager_T2_copurchase", "parkidle_T1_copurchase", "noindex_T2_coorder", "index_size_trade", "e6_mod_loosen_T5_e3", "match_lower_T1", "detour_paths_3_3", "phom11_dialogue", "graph_sites_edges", "graph_docsim_edges", "bounded_sim", "te_from_events", "join_asof", "win_range_1h", "stream_session", "udaf_degree_gini", "text_match", "io_bucketed", "recursive_reach"]


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def same(a, b):
    return all(math.isclose(x, y, rel_tol=1e-9, abs_tol=1e-6) if isinstance(x, float) and isinstance(y, float) else x == y for x, y in zip(a, b, strict=True))


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, duck, name):
    df = registry.queries()[name](spark, SF)
    columns = sorted(df.columns)
    got = sorted((tuple(r[c] for c in columns) for r in df.collect()), key=repr)
    found = duck.sql(registry.oracle_sql()[name])
    assert sorted(found.columns) == columns
    at = [found.columns.index(c) for c in columns]
    want = sorted((tuple(r[i] for i in at) for r in found.fetchall()), key=repr)
    assert len(got) == len(want) and all(map(same, got, want))


def test_registries():
    names = entry_points.queries()
    assert set(entry_points.oracle_sql()) <= set(names)
    assert len(registry.queries()) > 300


def test_entry(spark):
    assert entry_points.entry(spark).columns == ["q1", "q2", "q3"]


def test_sketch_estimates_are_near(spark):
    exact = {r[0]: r[1] for r in spark.read.parquet(f"{SF}/lineitem.parquet").groupBy("l_returnflag").agg(F.countDistinct("l_partkey")).collect()}
    for r in registry.queries()["agg_approx_distinct"](spark, SF).collect():
        assert abs(r["estimate"] - exact[r["l_returnflag"]]) <= 0.1 * exact[r["l_returnflag"]] + 1
        assert abs(r["sketch"] - exact[r["l_returnflag"]]) <= 0.1 * exact[r["l_returnflag"]] + 1


def test_late_events_leave_closed_days_alone(spark, duck):
    want = dict(duck.sql("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d'), count(*) FROM events GROUP BY 1").fetchall())
    got = {r["day"]: r["n"] for r in actions.stream_late(spark, SF).collect()}
    assert got and all(want[d] == n for d, n in got.items()) and max(want) not in got


def test_replayed_user_draws_and_runs(spark):
    users = [r[0] for r in spark.read.parquet(f"{SF}/events.parquet").select("user_id").distinct().orderBy("user_id").collect()]
    g = graph(spark, SF, "copurchase")
    done = 0
    every = actions.user_actions(actions.action_rows(spark.read.parquet(f"{SF}/events.parquet")), ("N0", "N1"), 3).orderBy("user_id", "seq").collect()
    for user in users[:4]:
        steps = actions.as_actions([r for r in every if r["user_id"] == user])
        if steps and steps[-1].kind == "run":
            counts = set()
            for policy in ("eager", "park_idle"):
                s = Session(g, Store(spark), policy)
                out = None
                for a in steps:
                    out = s.apply(a)
                counts.add(out.count())
            assert len(counts) == 1
            done += 1
    assert done


def test_recorder(spark):
    rec = measures.Recorder()
    late = measures.Recorder(spark, 0.5)
    late.timed("r", "none", "T1", "copurchase", "run_wait", lambda: spark.range(10**12).selectExpr("sum(id % 7)").collect())
    assert late.rows[0].name == "dnf" and spark.range(10).count() == 10
    rec.session("r", spark, SF, "copurchase", "T1", "park_run", w.template("T1"))
    found = {(r["policy"], r["name"]): r["value"] for r in rec.to_df(spark).collect()}
    assert found["park_run", "result_size"] == w.match(spark, SF, "copurchase", w.template("T1")).count()
    rec.preprocessing("p", spark, SF, "copurchase", 1000)
    rec.changes("c", spark, SF, "copurchase", "T1", w.template("T1"))
    rec.lower_check("l", spark, SF, "copurchase", "T1", w.template("T1").bounds({2: (2, 2)}), 2)
    rec.vertex_step("v", spark, SF, "copurchase", "N0")
    names = {r.name for r in rec.rows}
    assert {"labelling", "t_avg", "label_entries", "delete_e1", "tighten_e3", "loosen_e3", "lower_check", "vertex_step"} <= names


def drawing_brute(kinds, labels, most):
    """What a user's kinds of event draw, step by step."""
    n, edges, out = 0, [], []
    for kind in kinds:
        if kind == "vertex" and n < most:
            n += 1
            out.append(("vertex", n, labels[(n - 1) % len(labels)]))
        elif kind == "edge" and n >= 2:
            free = [(i, j) for i in range(1, n + 1) for j in range(i + 1, n + 1) if (i, j) not in edges]
            if free:
                edges.append(free[0])
                out.append(("edge", len(edges), free[0]))
        elif kind == "bounds" and edges:
            out.append(("bounds", len(edges), None))
        elif kind == "run" and edges:
            seen = {1}
            for _ in range(n):
                seen |= {q for e in edges if set(e) & seen for q in e}
            if len(seen) == n:
                return [*out, ("run", None, None)]
    return out


def test_every_users_events_are_read(spark):
    rows = actions.action_rows(spark.read.parquet(f"{SF}/events.parquet"))
    by: dict = {}
    for r in rows.orderBy("user_id", "ts", "event_id").collect():
        by.setdefault(r["user_id"], []).append(r["kind"])
    want = {u: found for u, kinds in by.items() if (found := drawing_brute(kinds, ("N0", "N1", "N2"), 4))}
    got: dict = {}
    for r in actions.user_actions(rows.repartition(5)).orderBy("user_id", "seq").collect():
        got.setdefault(r["user_id"], []).append((r["kind"], r["q"] if r["kind"] == "vertex" else r["e"], r["label"] if r["kind"] == "vertex" else ((r["qi"], r["qj"]) if r["kind"] == "edge" else None)))
    assert got == want


def joins(df):
    return df._jdf.queryExecution().optimizedPlan().toString().count("Join ")


@pytest.mark.parametrize("name", ["noindex_T6_agree", "e5_paths_l3_T6_copurchase", "match_T6_coorder", "match_lower_T1", "far_trade_u5"])
def test_plans_stay_small(spark, name):
    assert joins(registry.queries()[name](spark, SF)) < 100


def test_hot_middle_is_salted(spark):
    edges = [(0, i) for i in range(1, 300)] + [(i, i + 1000) for i in range(1, 40)]
    vertices = sorted({v for e in edges for v in e})
    plain = DataGraph.from_edges("star", spark.createDataFrame([(v, "A") for v in vertices], "v long, label string"), spark.createDataFrame(edges, "a long, b long"))
    level = plain.candidates("A")
    hot = plain.stored(Store(spark), hot=50)
    assert hot.hot.rows == 1 and plain.stored(Store(spark)).hot is None
    for scan in ("out", "in"):
        assert sorted(map(tuple, two_hop_pairs(level, level, hot, scan).collect())) == sorted(map(tuple, two_hop_pairs(level, level, plain, scan).collect()))
    assert sorted(map(tuple, MeetInMiddle(hot).within(level, level, 4).collect())) == sorted(map(tuple, FrontierBFS(plain).within(level, level, 4).collect()))


def test_partial_index_is_exact(spark):
    g = graph(spark, SF, "trade")
    labels = build_hub_labels(g, Store(spark), 5, first=8, budget=1)
    assert labels.hubs is not None
    left, right = g.candidates("supplier"), g.candidates("customer")
    want = sorted(map(tuple, FrontierBFS(g).within(left, right, 5).collect()))
    assert sorted(map(tuple, HubsAndMiddle(g, labels, labels.hubs).within(left, right, 5).collect())) == want


@pytest.mark.slow
@pytest.mark.parametrize("name", sorted(set(registry.oracle_sql()) - set(NAMES)))
def test_every_query_equals_sql(spark, duck, name):
    test_query_equals_sql(spark, duck, name)
