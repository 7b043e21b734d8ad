"""Every query of the engine with its SQL twin, by name."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import stats
from .functions.udf import UDF_CASES
from .model import Action, Pattern
from .operators.distance import FrontierBFS, HubLabels, HubPlusFrontier, MeetInMiddle, test_pairs
from .operators.enumerate import as_sets, join_order, matches_by_search
from .operators.lower import detour_lengths, explain, find_paths, first_rows, lower_filter, region
from .operators.populate import far_pairs, neighbour_pairs, two_hop_pairs
from .operators.relational import CASES, agg_approx_distinct
from .plans import measures, variants
from .plans import oracles as sql
from .plans import workloads as w
from .plans.index import PairIndex
from .sources import io
from .sources.graphs import catalog, graph
from .sources.tables import table
from .store import Store
from .streaming.actions import STREAM_CASES

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}


def add(name: str, f: Query, oracle: str | None = None) -> None:
    if name in _QUERIES:
        raise ValueError(f"{name} is registered twice")
    _QUERIES[name] = f
    if oracle:
        _SQL[name] = oracle


def _join(*parts: str) -> str:
    return "_".join(parts)


T1 = w.template("T1")


def _pairs_sql(graph_name: str, left: str, right: str, upper: int) -> str:
    return f"WITH {sql.graph_ctes(graph_name)}, {sql.pair_cte('p', sql.label_class(left), sql.label_class(right), upper)} SELECT vi, vj, d FROM p"


# graphs, labels, statistics

ALL_GRAPHS = ("copurchase", "coorder", "trade", "vecnn", "sites", "docsim", "dialogue", "sessions")
for _g in (*ALL_GRAPHS, "trade_full", "coorder_dense"):
    add(_join("graph", _g, "edges"), lambda spark, d, g=_g: graph(spark, d, g).edges().select("src", "dst"), f"WITH {sql.graph_ctes(_g)} SELECT src, dst FROM adj WHERE src < dst")
    add(_join("labels", _g), lambda spark, d, g=_g: graph(spark, d, g).labels(), f"WITH {sql.graph_ctes(_g)} SELECT label, count(*) AS n FROM v GROUP BY label")


def _catalog_sql() -> str:
    rows = []
    for g in ALL_GRAPHS:
        rows.append(f"SELECT * FROM (WITH {sql.graph_ctes(g)} SELECT '{g}' AS graph, (SELECT count(*) FROM v) AS vertices, (SELECT count(*) FROM adj WHERE src < dst) AS edges, (SELECT count(DISTINCT label) FROM v) AS labels) t")
    return " UNION ALL ".join(rows)


add("graph_catalog", catalog, _catalog_sql())
for _g in w.GRAPHS:
    _ctes = sql.graph_ctes(_g)
    add(_join("degree", _g), lambda spark, d, g=_g: stats.degrees(graph(spark, d, g)), f"WITH {_ctes} SELECT v.v AS v, count(dst) AS deg FROM v LEFT JOIN adj ON src = v.v GROUP BY v.v")
    add(_join("two_hop", _g), lambda spark, d, g=_g: stats.two_hop_counts(graph(spark, d, g)), f"WITH {_ctes}, r AS (SELECT src AS v, dst AS w FROM adj UNION SELECT a.src, b.dst FROM adj a JOIN adj b ON a.dst = b.src WHERE a.src <> b.dst) SELECT v.v AS v, count(w) AS two_hop FROM v LEFT JOIN r ON r.v = v.v GROUP BY v.v")
    add(_join("label_prob", _g), lambda spark, d, g=_g: stats.label_stats(graph(spark, d, g)).select("label", "n", F.round("p", 9).alias("p")), f"WITH {_ctes} SELECT label, count(*) AS n, round(count(*) / CAST((SELECT count(*) FROM v) AS DOUBLE), 9) AS p FROM v GROUP BY label")
add("two_hop_sketch", lambda spark, d: stats.two_hop_counts(graph(spark, d, "copurchase"), "hll"))
add("te_from_events", lambda spark, d: stats.te_from_events(table(spark, d, "events")), "SELECT count(DISTINCT user_id) AS users, count(*) AS gaps, round(avg(gap) / 19150.0, 6) AS t_e FROM (SELECT user_id, (epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id)) / 1e6 AS gap FROM events) WHERE gap IS NOT NULL")

# distances


hub_labels = w.hub_labels


def distance_lookup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distances, by the index of sessions, of all N0-N2 pairs that another method finds within three hops."""
    g = graph(spark, sf_dir, "copurchase")
    pairs = MeetInMiddle(g).within(g.candidates("N0"), g.candidates("N2"), 3).select("vi", "vj")
    return test_pairs(g, Store(spark).save(pairs, "pairs"), 3, w.distance_index(spark, sf_dir, "copurchase", 3))


def cover_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distances from N0 to every vertex within 8 hops by the index; its twin searches breadth first."""
    g = graph(spark, sf_dir, "copurchase")
    return HubLabels(hub_labels(spark, sf_dir, "copurchase")).within(g.candidates("N0"), g.vertices.select("v"), 8)


add("distance_sample", distance_lookup, _pairs_sql("copurchase", "N0", "N2", 3))
add("hub_label_cover_check", cover_check, f"WITH {sql.graph_ctes('copurchase')}, {sql.pair_cte('p', sql.label_class('N0'), 'SELECT v FROM v', 8)} SELECT vi, vj, d FROM p")
add("hub_label_exists", lambda spark, d: HubLabels(hub_labels(spark, d, "copurchase")).exists(graph(spark, d, "copurchase").candidates("N0"), graph(spark, d, "copurchase").candidates("N1"), 2), f"WITH {sql.graph_ctes('copurchase')}, {sql.pair_cte('p', sql.label_class('N0'), sql.label_class('N1'), 2)} SELECT DISTINCT vi AS v FROM p")


def _provider(spark: SparkSession, sf_dir: str, kind: str, graph_name: str = "copurchase"):
    g = graph(spark, sf_dir, graph_name)
    return {"hubs": lambda: HubLabels(hub_labels(spark, sf_dir, graph_name)), "frontier": lambda: FrontierBFS(g), "middle": lambda: MeetInMiddle(g), "hybrid": lambda: HubPlusFrontier(g)}[kind]()


for _kind in ("hubs", "frontier", "middle", "hybrid"):
    add(_join("within_3", _kind), lambda spark, d, k=_kind: _provider(spark, d, k).within(graph(spark, d, "copurchase").candidates("N0"), graph(spark, d, "copurchase").candidates("N2"), 3), _pairs_sql("copurchase", "N0", "N2", 3))


def within_providers_agree(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "copurchase")
    out = None
    for kind in ("hubs", "frontier", "middle", "hybrid"):
        found = _provider(spark, sf_dir, kind).within(g.candidates("N0"), g.candidates("N1"), 3)
        row = found.agg(F.count(F.lit(1)).alias("pairs"), F.sum("d").alias("total")).select(F.lit(kind).alias("provider"), "pairs", "total")
        out = row if out is None else out.unionByName(row)
    return out


add("within_providers_agree", within_providers_agree, f"WITH {sql.graph_ctes('copurchase')}, {sql.pair_cte('p', sql.label_class('N0'), sql.label_class('N1'), 3)}, s AS (SELECT count(*) AS pairs, CAST(sum(d) AS BIGINT) AS total FROM p) SELECT k AS provider, pairs, total FROM s, (VALUES ('hubs'), ('frontier'), ('middle'), ('hybrid')) t(k)")
add("calib_pairs", lambda spark, d: stats.drawn_pairs(graph(spark, d, "copurchase"), 10_000), f"WITH {sql.graph_ctes('copurchase')}, r AS (SELECT v, row_number() OVER (ORDER BY v) - 1 AS r FROM v), n AS (SELECT count(*) AS n FROM v) SELECT DISTINCT a.v AS vi, b.v AS vj FROM range(10000) t(id), n, r a, r b WHERE a.r = (id * 7919 + 7) % n AND b.r = (id * 104729 + 217) % n AND a.v <> b.v")



def calibrated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many drawn pairs were timed on the index of sessions, and whether their mean time became t_avg."""
    g, index = graph(spark, sf_dir, "copurchase"), w.distance_index(spark, sf_dir, "copurchase")
    params, found = stats.calibrate(g, lambda pairs: test_pairs(g, pairs, w.INDEX_DEPTH, index), 10_000)
    return spark.createDataFrame([(found["pairs"], params.t_avg > 0 and params.t_avg == found["t_avg"])], "pairs long, timed boolean")


add("calibrate", calibrated, f"WITH {sql.graph_ctes('copurchase')}, n AS (SELECT count(*) AS n FROM v) SELECT count(DISTINCT ((id * 7919 + 7) % n, (id * 104729 + 217) % n)) AS pairs, true AS timed FROM range(10000) t(id), n WHERE (id * 7919 + 7) % n <> (id * 104729 + 217) % n")

# populating an edge

_ENDS = {"copurchase": ("N0", "N1"), "coorder": ("Brand#1", "Brand#2"), "trade": ("order", "part")}
for _g, (_a, _b) in _ENDS.items():
    for _scan in ("out", "in", "cost"):
        add(_join("nbr", _scan, _g), lambda spark, d, g=_g, a=_a, b=_b, s=_scan: neighbour_pairs(graph(spark, d, g).candidates(a), graph(spark, d, g).candidates(b), graph(spark, d, g), s), _pairs_sql(_g, _a, _b, 1))
        add(_join("twohop", _scan, _g), lambda spark, d, g=_g, a=_a, b=_b, s=_scan: two_hop_pairs(graph(spark, d, g).candidates(a), graph(spark, d, g).candidates(b), graph(spark, d, g), s), _pairs_sql(_g, _a, _b, 2))
    add(_join("level", _g), lambda spark, d, g=_g, a=_a: graph(spark, d, g).candidates(a), f"WITH {sql.graph_ctes(_g)} SELECT v FROM v WHERE label = '{_a}'")
add("scan_choice", lambda spark, d: stats.scan_costs(graph(spark, d, "copurchase"), "N0", "N1").select("v", "choice"), f"WITH {sql.graph_ctes('copurchase')}, deg AS (SELECT v.v, count(dst) AS deg FROM v LEFT JOIN adj ON src = v.v WHERE label = 'N0' GROUP BY v.v), n AS (SELECT CAST(count(*) AS DOUBLE) AS m FROM v WHERE label = 'N1'), t AS (SELECT CAST(count(*) AS DOUBLE) AS total FROM v) SELECT v, CASE WHEN deg + deg * (m / total) * greatest(1.0, log2(m)) < m * greatest(1.0, log2(greatest(deg, 1))) THEN 'out' ELSE 'in' END AS choice FROM deg, n, t")
for _g, _a, _b in (("copurchase", "N0", "N2"), ("coorder", "Brand#1", "Brand#3"), ("trade", "supplier", "nation")):
    for _u in (3, 4, 5):
        add(_join("far", _g, f"u{_u}"), lambda spark, d, g=_g, a=_a, b=_b, u=_u: far_pairs(graph(spark, d, g).candidates(a), graph(spark, d, g).candidates(b), u, w.distance_index(spark, d, g, u)), _pairs_sql(_g, _a, _b, _u))
        add(_join("far_middle", _g, f"u{_u}"), lambda spark, d, g=_g, a=_a, b=_b, u=_u: far_pairs(graph(spark, d, g).candidates(a), graph(spark, d, g).candidates(b), u, MeetInMiddle(graph(spark, d, g))), _pairs_sql(_g, _a, _b, _u))

# matches of all templates, and their special cases

for _g in w.GRAPHS:
    for _t in w.TEMPLATES:
        _p = w.template(_t, _g)
        add(_join("match", _t, _g), lambda spark, d, g=_g, p=_p: w.match(spark, d, g, p), sql.match_sql(_g, _p))
        _one = w.template(_t, _g, ones=True)
        add(_join("subiso", _t, _g), lambda spark, d, g=_g, p=_one: variants.subgraph_iso(spark, d, g, p), sql.match_sql(_g, _one))
        add(_join("pruned_pairs", _t, _g), lambda spark, d, g=_g, p=_p: w.pruned(spark, d, g, p), sql.pruned_pairs_sql(_g, _p))
    for _t in ("T5", "T6"):
        _p = w.template(_t, _g)
        add(_join("hom", _t, _g), lambda spark, d, g=_g, p=_p: w.match(spark, d, g, p, injective=False), sql.match_sql(_g, _p, injective=False))
    for _t in ("T1", "T4"):
        _p = w.template(_t, _g)
        add(_join("pruned_levels", _t, _g), lambda spark, d, g=_g, p=_p: w.pruned_levels(w.pruned(spark, d, g, p), p), sql.pruned_levels_sql(_g, _p))
    _p = w.template("T2", _g)
    add(_join("noindex", "T2", _g), lambda spark, d, g=_g, p=_p: w.no_index(spark, d, g, p), sql.match_sql(_g, _p))
    _p = w.template("T1", _g)
    add(_join("single_strategy", _g), lambda spark, d, g=_g, p=_p: w.match(spark, d, g, p, strategies=1), sql.match_sql(_g, _p))
for _t in w.TEMPLATES:
    _p = w.template(_t)
    add(_join("noindex", _t, "agree"), lambda spark, d, p=_p: w.no_index(spark, d, "copurchase", p), sql.match_sql("copurchase", _p))
    add(_join("lazy_match", _t), lambda spark, d, p=_p: w.lazy_match(spark, d, "copurchase", p), sql.match_sql("copurchase", _p))
for _g in w.GRAPHS:
    for _t in ("T1", "T4", "T6"):
        _p = w.template(_t, _g, ones=True)
        add(_join("subiso_eager", _t, _g), lambda spark, d, g=_g, p=_p: w.drawn(spark, d, g, p, "eager").matches(), sql.match_sql(_g, _p))
    for _scan in ("in", "cost"):
        _p = w.template("T1", _g)
        add(_join("eager_scan", _scan, _g), lambda spark, d, g=_g, p=_p, s=_scan: w.drawn(spark, d, g, p, "eager", scan=s).matches(), sql.match_sql(_g, _p))

# the index


def _index(spark: SparkSession, sf_dir: str, graph_name: str, pattern: Pattern, **how) -> PairIndex:
    return w.drawn(spark, sf_dir, graph_name, pattern, **how).index


for _g in w.GRAPHS:
    _p = w.template("T1", _g)
    add(_join("index_size", _g), lambda spark, d, g=_g, p=_p: _index(spark, d, g, p).size_table(), sql.index_size_sql(_g, _p))
    add(_join("noprune_size", _g), lambda spark, d, g=_g, p=_p: _index(spark, d, g, p, prunes=False).size_table(), sql.index_size_sql(_g, _p, pruned=False))
add("noprune_matches", lambda spark, d: w.drawn(spark, d, "copurchase", w.template("T3"), prunes=False).matches(), sql.match_sql("copurchase", w.template("T3")))
add("partner_sets", lambda spark, d: _index(spark, d, "copurchase", T1).partners(1, 1).select("v", F.array_join(F.transform("partners", lambda x: x.cast("string")), "-").alias("partners")), f"WITH {sql.pruned_ctes('copurchase', T1)} SELECT vi AS v, string_agg(CAST(vj AS VARCHAR), '-' ORDER BY vj) AS partners FROM r9_1 GROUP BY vi")
_DRAWN = sql.customer_ctes(list(w.SHAPES.values()))
add("components", measures.component_table, f"WITH RECURSIVE {_DRAWN}, k AS (SELECT DISTINCT nation, e, qi, qj FROM d), n AS (SELECT nation, qi AS q FROM k UNION SELECT nation, qj FROM k), b AS (SELECT nation, qi AS a, qj AS z FROM k WHERE (e + nation) % 3 <> 0 UNION SELECT nation, qj, qi FROM k WHERE (e + nation) % 3 <> 0), r(nation, q, c) AS (SELECT nation, q, q FROM n UNION SELECT r.nation, r.q, b.z FROM r JOIN b ON r.nation = b.nation AND r.c = b.a), m AS (SELECT nation, q, min(c) AS least FROM r GROUP BY nation, q), g AS (SELECT nation, q, CAST(dense_rank() OVER (PARTITION BY nation ORDER BY least) AS INTEGER) AS component FROM m) SELECT c_custkey AS custkey, component, q FROM customer JOIN g ON nation = c_nationkey")

# policies

for _t, _g in (("T1", "copurchase"), ("T2", "copurchase"), ("T3", "copurchase"), ("T4", "copurchase"), ("T5", "copurchase"), ("T6", "copurchase"), ("T1", "coorder"), ("T6", "coorder"), ("T1", "trade"), ("T4", "trade")):
    _p = w.template(_t, _g)
    add(_join("eager", _t, _g), lambda spark, d, g=_g, p=_p: w.drawn(spark, d, g, p, "eager").matches(), sql.match_sql(_g, _p))
for _policy, _key in (("park_run", "parkrun"), ("park_idle", "parkidle"), ("all_at_run", "allatrun")):
    for _t, _g in (("T1", "copurchase"), ("T6", "copurchase"), ("T2", "coorder"), ("T5", "trade")):
        _p = w.template(_t, _g)
        add(_join(_key, _t, _g), lambda spark, d, g=_g, p=_p, policy=_policy: w.drawn(spark, d, g, p, policy).matches(), sql.match_sql(_g, _p))


def policies_agree(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for policy in ("eager", "park_run", "park_idle", "all_at_run"):
        row = w.drawn(spark, sf_dir, "copurchase", T1, policy).matches().agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("q1") * 31 + F.col("q2") * 7 + F.col("q3")).alias("mark")).select(F.lit(policy).alias("policy"), "n", "mark")
        out = row if out is None else out.unionByName(row)
    return out


add("policies_agree", policies_agree, f"WITH {sql.pattern_ctes('copurchase', T1)}, m AS ({sql.match_select(T1)}), s AS (SELECT count(*) AS n, CAST(sum(q1 * 31 + q2 * 7 + q3) AS BIGINT) AS mark FROM m) SELECT k AS policy, n, mark FROM s, (VALUES ('eager'), ('park_run'), ('park_idle'), ('all_at_run')) t(k)")


def edge_estimates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Estimates of all edges of T6 before any is processed, and which are expensive."""
    s = w.session(spark, sf_dir, "copurchase", "all_at_run").draw(w.template("T6", uppers={2: 3, 5: 5}))
    rows = [(x.e, round(s.estimate(x.e), 6), s.is_expensive(x.e)) for x in s.pattern.edges]
    return spark.createDataFrame(rows, "e int, estimate double, expensive boolean")


_T6W = w.template("T6", uppers={2: 3, 5: 5})
_EST = " UNION ALL ".join(f"SELECT {x.e} AS e, round((SELECT count(*) FROM v WHERE label = '{_T6W.labels[x.qi]}') * (SELECT count(*) FROM v WHERE label = '{_T6W.labels[x.qj]}') * 0.001, 6) AS estimate, {x.upper} AS upper" for x in _T6W.edges)
add("edge_estimates", lambda spark, d: edge_estimates(spark, d).select("e", "estimate"), f"WITH {sql.graph_ctes('copurchase')}, s AS ({_EST}) SELECT e, CAST(estimate AS DOUBLE) AS estimate FROM s")
add("expensive_edges", lambda spark, d: edge_estimates(spark, d).where("expensive").select("e"), f"WITH {sql.graph_ctes('copurchase')}, s AS ({_EST}) SELECT e FROM s WHERE upper >= 3 AND estimate > 2")


def _late(spark: SparkSession, sf_dir: str, policy: str):
    return w.drawn(spark, sf_dir, "copurchase", T1.ordered((3, 2, 1)), policy)


def _late_sql(tail: str) -> str:
    """Levels of the late-narrowing order after each of its steps: n1, n3 classes, b3 after edge 2, c1 and c3 after edges 2 and 1,
    and what the deferral rules make of them.  Estimates are candidate pairs x 1 ms, the limit and an idle step 2 s."""
    ctes = sql.pruned_ctes("copurchase", T1.without(3), 3)
    sizes = (
        "z AS (SELECT (SELECT count(*) FROM v WHERE label = 'N0') AS n1, (SELECT count(*) FROM v WHERE label = 'N1') AS n2, (SELECT count(*) FROM v WHERE label = 'N2') AS n3, "
        "(SELECT count(DISTINCT vi) FROM p2) AS b2, (SELECT count(DISTINCT vj) FROM p2) AS b3, (SELECT count(DISTINCT v) FROM l3_1) AS c1, (SELECT count(DISTINCT v) FROM l3_3) AS c3), "
        "y AS (SELECT *, n1 * n3 AS t0, n1 * b3 AS t1, c1 * c3 AS t2, n1 * n3 * 0.001 > 2 AS parks, n1 * b3 * 0.001 <= 2 - (n2 + n3) * 0.000001 AS fits1, c1 * c3 * 0.001 <= 2 - (n1 + b2) * 0.000001 AS fits2 FROM z)"
    )
    return f"WITH {ctes}, {sizes} {tail}"


def _replay_sql() -> str:
    idle_before = "CASE WHEN NOT parks THEN t0 WHEN fits1 THEN t1 WHEN fits2 THEN t2 ELSE 0 END"
    idle_after = "CASE WHEN parks AND NOT fits1 AND NOT fits2 THEN t2 ELSE 0 END"
    return _late_sql(
        "SELECT 'eager' AS policy, 0 AS parked, t0 AS tested_before, 0 AS tested_after FROM y UNION ALL "
        "SELECT 'park_run', CASE WHEN parks THEN 1 ELSE 0 END, CASE WHEN parks THEN 0 ELSE t0 END, CASE WHEN parks THEN t2 ELSE 0 END FROM y UNION ALL "
        f"SELECT 'park_idle', CASE WHEN parks THEN 1 ELSE 0 END, {idle_before}, {idle_after} FROM y"
    )


def _trace_sql() -> str:
    """step, kind, e, estimate: edges 3, 2, 1 drawn; the far edge 3 is processed when the rules say so."""
    steps = {
        "NOT parks": [("process", 3, "t0"), ("process", 2, "0"), ("process", 1, "0")],
        "parks AND fits1": [("park", 3, "t0"), ("process", 2, "0"), ("process", 3, "t1"), ("process", 1, "0")],
        "parks AND NOT fits1 AND fits2": [("park", 3, "t0"), ("process", 2, "0"), ("process", 1, "0"), ("process", 3, "t2")],
        "parks AND NOT fits1 AND NOT fits2": [("park", 3, "t0"), ("process", 2, "0"), ("process", 1, "0"), ("drain", 3, "t2")],
    }
    rows = [f"SELECT {i} AS step, '{kind}' AS kind, {e} AS e, round({t} * 0.001, 6) AS estimate FROM y WHERE {when}" for when, found in steps.items() for i, (kind, e, t) in enumerate(found)]
    return _late_sql("SELECT step, kind, e, CAST(estimate AS DOUBLE) AS estimate FROM (" + " UNION ALL ".join(rows) + ") s")


add("schedule_trace", lambda spark, d: _late(spark, d, "park_idle").schedule(), _trace_sql())


for _g in w.GRAPHS:
    for _t, _orders in w.ORDERS.items():
        for _i, _o in enumerate(_orders, 1):
            _p = w.template(_t, _g)
            _key = _join("order", _t, f"s{_i}") if _g == "copurchase" else _join("order", _t, f"s{_i}", _g)
            add(_key, lambda spark, d, g=_g, p=_p, o=_o: w.drawn(spark, d, g, p.ordered(o), "park_idle").matches(), sql.match_sql(_g, _p))

# results

for _t in w.TEMPLATES:
    _p = w.template(_t)

    def _join_order(spark: SparkSession, sf_dir: str, p: Pattern = _p) -> DataFrame:
        sizes = {r["label"]: r["n"] for r in graph(spark, sf_dir, "copurchase").labels().collect()}
        order = join_order(p, {q: sizes[label] for q, label in p.labels.items()}, connected=False)
        return spark.createDataFrame([(i, q) for i, q in enumerate(order, 1)], "place long, q int")

    _rows = ", ".join(f"({q}, '{label}')" for q, label in _p.labels.items())
    add(_join("join_order", _t), _join_order, f"WITH {sql.graph_ctes('copurchase')}, s AS (SELECT q, (SELECT count(*) FROM v WHERE v.label = t.label) AS n FROM (VALUES {_rows}) t(q, label)) SELECT row_number() OVER (ORDER BY n, q) AS place, q FROM s")
add("dfs_equals_join", lambda spark, d: matches_by_search(T1, w.lazy_pairs(graph(spark, d, "copurchase"), T1), [1, 2, 3]), sql.match_sql("copurchase", T1))
add("match_sets", lambda spark, d: as_sets(w.match(spark, d, "copurchase", w.template("T5"))).select(F.array_join(F.transform("vertices", lambda x: x.cast("string")), "-").alias("vertices")), f"WITH {sql.pattern_ctes('copurchase', w.template('T5'))}, m AS ({sql.match_select(w.template('T5'))}) SELECT DISTINCT {sql.ends_of('list_sort([q1, q2, q3, q4, q5])')} AS vertices FROM m")
add("upper_limit_zero_rest", lambda spark, d: w.match(spark, d, "copurchase", Pattern.of(["N0", "none"], [(1, 2, 2)])), f"WITH {sql.graph_ctes('copurchase')} SELECT v AS q1, v AS q2 FROM v WHERE label = 'none'")
add("page_T1", lambda spark, d: first_rows(w.match(spark, d, "copurchase", T1), 10, 20).select(F.col("match_id").cast("long").alias("match_id"), "q1", "q2", "q3"), f"WITH {sql.pattern_ctes('copurchase', T1)}, m AS ({sql.match_select(T1)}) SELECT row_number() OVER (ORDER BY q1, q2, q3) + 19 AS match_id, q1, q2, q3 FROM (SELECT * FROM m ORDER BY q1, q2, q3 LIMIT 10 OFFSET 20)")
add("sort_matches", lambda spark, d: w.match(spark, d, "copurchase", T1).orderBy("q1", "q2", "q3").limit(25), f"WITH {sql.pattern_ctes('copurchase', T1)} SELECT * FROM ({sql.match_select(T1)}) m ORDER BY q1, q2, q3 LIMIT 25")


def region_copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    row = first_rows(w.match(spark, sf_dir, "copurchase", T1), 1).first()
    return region({q: row[f"q{q}"] for q in T1.labels}, graph(spark, sf_dir, "copurchase"))


add("region_copurchase", region_copurchase, f"WITH {sql.pattern_ctes('copurchase', T1)}, m AS (SELECT * FROM ({sql.match_select(T1)}) x ORDER BY q1, q2, q3 LIMIT 1), s AS (SELECT unnest([q1, q2, q3]) AS v FROM m), b AS (SELECT v FROM s UNION SELECT dst FROM adj JOIN s ON src = s.v) SELECT src, dst FROM adj WHERE src < dst AND src IN (SELECT v FROM b) AND dst IN (SELECT v FROM b)")
add("max_match_T1", lambda spark, d: w.pruned_levels(w.pruned(spark, d, "copurchase", T1), T1).select("v").distinct(), f"WITH {sql.pruned_ctes('copurchase', T1)} " + " UNION ".join(f"SELECT v FROM l9_{q}" for q in T1.labels))

# lower bounds


def _path(column: str) -> F.Column:
    return F.array_join(F.transform(column, lambda x: x.cast("string")), "-")


_N01 = "SELECT p.vi, p.vj FROM p"


def _near_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All pairs of N0 and N1 within two hops."""
    g = graph(spark, sf_dir, "copurchase")
    return two_hop_pairs(g.candidates("N0"), g.candidates("N1"), g).select("vi", "vj")


for _l, _u in ((1, 2), (2, 2), (3, 3)):
    add(f"detour_paths_{_l}_{_u}", lambda spark, d, lo=_l, up=_u: find_paths(_near_pairs(spark, d), graph(spark, d, "copurchase"), lo, up).select("vi", "vj", _path("path").alias("path"), "len"), f"WITH RECURSIVE {sql.graph_ctes('copurchase')}, {sql.pair_cte('p', sql.label_class('N0'), sql.label_class('N1'), 2)}, {sql.path_ctes('b', _N01, _l, _u)} SELECT vi, vj, {sql.ends_of('path')} AS path, len FROM b")
add("shortest_paths_copurchase", lambda spark, d: find_paths(_near_pairs(spark, d), graph(spark, d, "copurchase"), 1, 2).select("vi", "vj", "len"), f"WITH {sql.graph_ctes('copurchase')}, {sql.pair_cte('p', sql.label_class('N0'), sql.label_class('N1'), 2)} SELECT vi, vj, d AS len FROM p")


def _bounded(name: str, graph_name: str, lower: int) -> Pattern:
    """A template whose edges 2 and 3 have the lower bound; their uppers are raised to it where they are less."""
    p = w.template(name, graph_name)
    return p.bounds({x.e: (lower, max(x.upper, lower)) for x in p.edges if x.e in (2, 3)})


def _jit(spark: SparkSession, sf_dir: str, graph_name: str, p: Pattern, n: int = 10) -> DataFrame:
    rows = Store(spark).save(first_rows(w.match(spark, sf_dir, graph_name, p), n), "page")
    return explain(rows, p, graph(spark, sf_dir, graph_name)).select(F.col("match_id").cast("long").alias("match_id"), "e", _path("path").alias("path"), "len")


def _jit_sql(graph_name: str, p: Pattern, n: int = 10) -> str:
    columns = ", ".join(f"q{q}" for q in sorted(p.labels))
    paths = ", ".join(sql.path_ctes(f"b{x.e}", sql.closing(x, "m"), x.lower, x.upper) for x in p.edges)
    rows = " UNION ALL ".join(f"SELECT match_id, {x.e} AS e, path, len FROM m JOIN b{x.e} ON vi = q{x.qi} AND vj = q{x.qj}" for x in p.edges)
    return f"WITH RECURSIVE {sql.pattern_ctes(graph_name, p)}, m AS MATERIALIZED (SELECT row_number() OVER (ORDER BY {columns}) - 1 AS match_id, * FROM (SELECT * FROM ({sql.match_select(p)}) x ORDER BY {columns} LIMIT {n}) y), {paths}, r AS ({rows}), ok AS (SELECT match_id FROM r GROUP BY match_id HAVING count(*) = {len(p.edges)}) SELECT match_id, e, {sql.ends_of('path')} AS path, len FROM r WHERE match_id IN (SELECT match_id FROM ok)"


for _l in (1, 2, 3):
    for _t in ("T2", "T5", "T6"):
        for _g in w.GRAPHS:
            _p = _bounded(_t, _g, _l)
            add(f"e5_paths_l{_l}_{_t}_{_g}", lambda spark, d, g=_g, p=_p: _jit(spark, d, g, p), _jit_sql(_g, _p))
_LOW = T1.bounds({1: (1, 1), 2: (2, 2), 3: (3, 3)})
add("match_lower_T1", lambda spark, d: w.match(spark, d, "copurchase", _LOW, lower="all"), f"WITH RECURSIVE {sql.pattern_ctes('copurchase', _LOW)}, m AS MATERIALIZED ({sql.match_select(_LOW)}), {sql.path_ctes('b2', 'SELECT DISTINCT q2 AS vi, q3 AS vj FROM m', 2, 2)}, {sql.path_ctes('b3', 'SELECT DISTINCT q1 AS vi, q3 AS vj FROM m', 3, 3)} SELECT q1, q2, q3 FROM m WHERE EXISTS (SELECT 1 FROM b2 WHERE vi = q2 AND vj = q3) AND EXISTS (SELECT 1 FROM b3 WHERE vi = q1 AND vj = q3)")
add("lower1_skip", lambda spark, d: lower_filter(w.match(spark, d, "copurchase", T1), T1, graph(spark, d, "copurchase")), sql.match_sql("copurchase", T1))


def _detour(spark: SparkSession, sf_dir: str, graph_name: str, a: str, b: str, lower: int, upper: int) -> DataFrame:
    """q1, q2, len: pairs joined by a simple path of lower..upper edges, near ones too, and its length."""
    g = graph(spark, sf_dir, graph_name)
    return detour_lengths(g.candidates(a), g.candidates(b), g, lower, upper).select(F.col("vi").alias("q1"), F.col("vj").alias("q2"), "len")


def _detour_sql(graph_name: str, a: str, b: str, lower: int, upper: int) -> str:
    walk = f"walk(vi, head, path, len) AS (SELECT v, v, [v], 0 FROM v WHERE label = '{a}' UNION ALL SELECT vi, dst, list_append(path, dst), len + 1 FROM walk JOIN adj ON src = head WHERE len < {upper} AND NOT list_contains(path, dst))"
    return f"WITH RECURSIVE {sql.graph_ctes(graph_name)}, {walk} SELECT vi AS q1, head AS q2, min(len) AS len FROM walk JOIN v ON v.v = head WHERE label = '{b}' AND len BETWEEN {lower} AND {upper} GROUP BY vi, head"


add("e10_fof", lambda spark, d: _detour(spark, d, "copurchase", "N0", "N1", 2, 3), _detour_sql("copurchase", "N0", "N1", 2, 3))
add("e10_drug_target", lambda spark, d: _detour(spark, d, "trade", "supplier", "customer", 2, 3), _detour_sql("trade", "supplier", "customer", 2, 3))
_REGION = Pattern.of(["N0", "N1", "N0"], [(1, 2, 2), (2, 3, 2)])
add("e10_sub_network", lambda spark, d: w.match(spark, d, "copurchase", _REGION), sql.match_sql("copurchase", _REGION))


# modification while drawing


def _changed(spark: SparkSession, sf_dir: str, start: Pattern, changes: list[Action], policy: str = "park_idle", graph_name: str = "copurchase", order: tuple | None = None) -> DataFrame:
    s = w.session(spark, sf_dir, graph_name, policy).draw(start.ordered(order) if order else start)
    for action in changes:
        s.apply(action)
    return s.run()


def _bounds(e: int, upper: int, lower: int = 1) -> Action:
    return Action("bounds", e=e, lower=lower, upper=upper)


def add_change(name: str, start: Pattern, changes: list[Action], end: Pattern, policy: str = "park_idle", graph_name: str = "copurchase", order: tuple | None = None) -> None:
    add(name, lambda spark, d: _changed(spark, d, start, changes, policy, graph_name, order), sql.match_sql(graph_name, end))




def _deleted_star(spark: SparkSession, sf_dir: str, graph_name: str, p: Pattern) -> DataFrame:
    """The index after the star's first edge went and what that parked was worked off; Run would refuse the loose vertex."""
    s = w.session(spark, sf_dir, graph_name, "park_idle").draw(p)
    s.apply(Action("delete", e=1))
    s.work_off()
    return s.index.pairs()


for _g in w.GRAPHS:
    for _t in ("T4", "T5", "T6"):
        _p = w.template(_t, _g)
        _tail = [] if _g == "copurchase" else [_g]
        if _t == "T5":
            _rest = Pattern({q: label for q, label in _p.labels.items() if q != 2}, _p.without(1).edges)
            add(_join("e6_mod_delete", _t, *_tail), lambda spark, d, g=_g, p=_p: _deleted_star(spark, d, g, p), sql.pruned_pairs_sql(_g, _rest))
        else:
            add_change(_join("e6_mod_delete", _t, *_tail), _p, [Action("delete", e=1)], _p.without(1), graph_name=_g)
        for _e in [x.e for x in _p.edges if x.e >= 3]:
            _u = _p.edge(_e).upper
            add_change(_join("e6_mod_tighten", _t, f"e{_e}", *_tail), _p, [_bounds(_e, max(1, _u - 1))], _p.bounds({_e: (1, max(1, _u - 1))}), graph_name=_g)
            add_change(_join("e6_mod_loosen", _t, f"e{_e}", *_tail), _p, [_bounds(_e, _u + 1)], _p.bounds({_e: (1, _u + 1)}), graph_name=_g)
add_change("mod_delete_parked", w.template("T3"), [Action("edge", e=5, qi=3, qj=4, upper=3), Action("delete", e=5)], w.template("T3"), "all_at_run")
add_change("mod_lower", T1, [_bounds(3, 3, lower=2)], T1)
add_change("mod_upper_parked", T1, [_bounds(3, 2)], T1.bounds({3: (1, 2)}), "all_at_run")
for _policy in ("eager", "park_run", "park_idle", "all_at_run"):
    add_change(_join("mod_policies", _policy), w.template("T3"), [_bounds(2, 1), Action("delete", e=3)], w.template("T3").bounds({2: (1, 1)}).without(3), _policy)


def _counters_sql() -> str:
    """Pairs tested anew and left after: e3 tightened to 2, loosened to 3 again (the component starts anew), deleted."""
    tight = T1.bounds({3: (1, 2)})
    sum_of = lambda p: " + ".join(f"(SELECT count(*) FROM r9_{x.e})" for x in p.edges)
    part = lambda name, p, populated: f"SELECT * FROM (WITH {sql.pruned_ctes('copurchase', p)} SELECT '{name}' AS change, {populated} AS populated, {sum_of(p)} AS kept) t_{name}"
    two = T1.without(3)
    # edges of a component are taken up anew in drawing order, each between the levels that the ones before have left
    again = "(SELECT count(*) FROM p1) + (SELECT count(*) FROM p2 WHERE vi IN (SELECT vj FROM p1))"
    last = " + (SELECT count(*) FROM p3 WHERE vi IN (SELECT x.vi FROM p1 x WHERE x.vj IN (SELECT vi FROM p2)) AND vj IN (SELECT y.vj FROM p2 y WHERE y.vi IN (SELECT vj FROM p1)))"
    return " UNION ALL ".join([part("tighten", tight, "0"), part("loosen", T1, again + last), part("delete", two, again)])


add("mod_counters", lambda spark, d: measures.change_counters(w.session(spark, d, "copurchase", "park_idle").draw(T1)), _counters_sql())

# baselines and variants

for _k in (1, 2):
    add(f"klabel_size_k{_k}", lambda spark, d, k=_k: variants.label_neighbourhoods(graph(spark, d, "copurchase"), k).groupBy("label").agg(F.count(F.lit(1)).alias("n")), f"WITH {sql.graph_ctes('copurchase')}, r AS (SELECT src AS v, dst AS w FROM adj" + (" UNION SELECT a.src, b.dst FROM adj a JOIN adj b ON a.dst = b.src" if _k == 2 else "") + "), s AS (SELECT DISTINCT r.v, label FROM r JOIN v ON v.v = w WHERE r.v <> w) SELECT label, count(*) AS n FROM s GROUP BY label")
_COMP = f"WITH RECURSIVE {sql.graph_ctes('dialogue')}, c AS (SELECT v.v, min(w.v) AS c FROM v JOIN v w ON v.v // 64 = w.v // 64 GROUP BY v.v), live AS (SELECT v.v, label, c FROM v JOIN c USING (v) WHERE v.v IN (SELECT src FROM adj))"
for _inj, _key in ((False, "phom_dialogue"), (True, "phom11_dialogue")):
    add(_key, lambda spark, d, i=_inj: variants.p_hom(graph(spark, d, "dialogue"), Pattern.of(["user", "assistant", "user"], [(1, 2), (2, 3)]), injective=i), f"{_COMP} SELECT a.v AS q1, b.v AS q2, x.v AS q3 FROM live a JOIN live b ON a.c = b.c JOIN live x ON x.c = b.c WHERE a.label = 'user' AND b.label = 'assistant' AND x.label = 'user'" + (" AND a.v <> x.v" if _inj else ""))
_CHAIN = Pattern.of(["user", "assistant", "user"], [(1, 2), (2, 3)])
add("phom_directed", lambda spark, d: variants.p_hom(graph(spark, d, "dialogue_directed"), _CHAIN, directed=True), f"WITH {sql.graph_ctes('dialogue')} SELECT a.v AS q1, b.v AS q2, x.v AS q3 FROM v a JOIN v b ON a.v // 64 = b.v // 64 AND a.v < b.v JOIN v x ON x.v // 64 = b.v // 64 AND b.v < x.v WHERE a.label = 'user' AND b.label = 'assistant' AND x.label = 'user'")
add("reach_directed", lambda spark, d: variants.directed_reach(graph(spark, d, "dialogue"), "user", "assistant"), f"WITH {sql.graph_ctes('dialogue')} SELECT a.v AS vi, b.v AS vj FROM v a JOIN v b ON a.v // 64 = b.v // 64 AND a.v < b.v WHERE a.label = 'user' AND b.label = 'assistant'")
_SIM = Pattern.of(["0", "1", "2"], [(1, 2, 2), (2, 3)])
_SEEDS = {1: 0, 2: 1, 3: 2}
_CAND = "cand AS MATERIALIZED (SELECT q.q, e.vec_id AS v FROM (VALUES " + ", ".join(map(str, _SEEDS.items())) + ") q(q, seed) JOIN embeddings s ON s.vec_id = q.seed JOIN embeddings e ON list_cosine_similarity(CAST(s.embedding AS DOUBLE[]), CAST(e.embedding AS DOUBLE[])) >= {least})"
_cands = [f"SELECT v FROM cand WHERE q = {q}" for q in (1, 2, 3)]
add("bounded_sim", lambda spark, d: variants.bounded_similar(spark, d, _SIM, _SEEDS), f"WITH {sql.graph_ctes('vecnn')}, {_CAND.format(least=0.15)}, {sql.pair_cte('p1', _cands[0], _cands[1], 2)}, {sql.pair_cte('p2', _cands[1], _cands[2], 1)} SELECT p1.vi AS q1, p1.vj AS q2, p2.vj AS q3 FROM p1 JOIN p2 ON p1.vj = p2.vi WHERE p1.vi <> p2.vj")
_LINK = Pattern.of(["0", "1"], [(1, 2)])
add("phom_sim", lambda spark, d: variants.p_hom(graph(spark, d, "vecnn"), _LINK, variants.similarity(spark, d, {1: 0, 2: 1}), 0.3), f"WITH RECURSIVE {sql.graph_ctes('vecnn')}, {_CAND.format(least=0.3)}, r(v, x) AS (SELECT src, dst FROM adj WHERE src IN (SELECT v FROM cand WHERE q = 1) UNION SELECT r.v, dst FROM r JOIN adj ON src = r.x) SELECT r.v AS q1, r.x AS q2 FROM r WHERE r.x IN (SELECT v FROM cand WHERE q = 2)")
add("klabel_filter_k1", lambda spark, d: variants.k_label_filter(graph(spark, d, "copurchase"), graph(spark, d, "copurchase").candidates("N0"), {"N1", "N2"}, 1), f"WITH {sql.graph_ctes('copurchase')} SELECT a.v FROM v a WHERE label = 'N0' AND (SELECT count(DISTINCT b.label) FROM adj JOIN v b ON b.v = dst WHERE src = a.v AND b.label IN ('N1', 'N2')) = 2")
add("homomorphism_tiny", lambda spark, d: w.match(spark, d, "tiny", Pattern.of("ABA", [(1, 2), (2, 3)]), injective=False), sql.match_sql("tiny", Pattern.of("ABA", [(1, 2), (2, 3)]), injective=False))
_TINY = Pattern.of("ABC", [(1, 2), (2, 3, 2), (1, 3, 3)])
add("tiny_matches", lambda spark, d: w.drawn(spark, d, "tiny", _TINY, "park_idle").matches(), sql.match_sql("tiny", _TINY))

# measures and experiments

add("measure_index_size", lambda spark, d: _index(spark, d, "copurchase", w.template("T2")).size_table(), sql.index_size_sql("copurchase", w.template("T2")))
add("measure_level_sizes", lambda spark, d: measures.level_table(_index(spark, d, "copurchase", w.template("T4"))), f"WITH {sql.pruned_ctes('copurchase', w.template('T4'))} " + " UNION ALL ".join(f"SELECT {q} AS q, (SELECT count(*) FROM v WHERE label = '{label}') AS before, count(*) AS after FROM l9_{q}" for q, label in w.template("T4").labels.items()))
add("measure_scan_costs", lambda spark, d: stats.scan_costs(graph(spark, d, "coorder"), "Brand#1", "Brand#2").select("v", "out_cost", "in_cost"), f"WITH {sql.graph_ctes('coorder')}, deg AS (SELECT v.v, count(dst) AS deg FROM v LEFT JOIN adj ON src = v.v WHERE label = 'Brand#1' GROUP BY v.v), n AS (SELECT CAST(count(*) AS DOUBLE) AS m FROM v WHERE label = 'Brand#2'), t AS (SELECT CAST(count(*) AS DOUBLE) AS total FROM v) SELECT v, round(deg + deg * (m / total) * greatest(1.0, log2(m)), 6) AS out_cost, round(m * greatest(1.0, log2(greatest(deg, 1))), 6) AS in_cost FROM deg, n, t")
add("measure_prune_steps", lambda spark, d: measures.prune_steps(spark, d, "copurchase", w.template("T3")), f"WITH {sql.pruned_ctes('copurchase', w.template('T3'))} " + " UNION ALL ".join(f"SELECT {q} AS q, (SELECT count(*) FROM v WHERE label = '{label}') - count(*) AS removed, (SELECT count(*) FROM v WHERE label = '{label}') AS most FROM l9_{q}" for q, label in w.template("T3").labels.items()))


def measure_result_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.result_sizes(spark, sf_dir, w.GRAPHS, ("T1", "T4"))


def _count_sql(graph_name: str, p: Pattern, name: str) -> str:
    return f"SELECT * FROM (WITH {sql.pattern_ctes(graph_name, p)} SELECT '{graph_name}' AS graph, '{name}' AS template, count(*) AS n FROM ({sql.match_select(p)}) m) t"


add("measure_result_size", measure_result_size, " UNION ALL ".join(_count_sql(g, w.template(t, g), t) for g in w.GRAPHS for t in ("T1", "T4")))
add("measure_formulation_time", lambda spark, d: stats.te_from_events(table(spark, d, "events"), 1.0).select("gaps", F.round("t_e", 3).alias("t_e")), "SELECT count(*) AS gaps, round(avg(gap), 3) AS t_e FROM (SELECT (epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id)) / 1e6 AS gap FROM events) WHERE gap IS NOT NULL")
for _t in w.TEMPLATES:
    _p = w.template(_t)
    for _g in w.GRAPHS:
        _q = w.template(_t, _g)
        add(_join("e1_agree", _t) if _g == "copurchase" else _join("e1_agree", _t, _g), lambda spark, d, g=_g, p=_q: measures.strategy_counts(spark, d, g, p), f"WITH {sql.pattern_ctes(_g, _q)} " + " UNION ALL ".join(f"SELECT {s} AS strategies, {x.e} AS e, count(*) AS pairs FROM p{x.e}" for s in (1, 3) for x in _q.edges))
    add(_join("e2_sizes", _t), lambda spark, d, p=_p: measures.prune_sizes(spark, d, "copurchase", p), f"WITH {sql.pruned_ctes('copurchase', _p)} " + " UNION ALL ".join(f"SELECT {x.e} AS e, (SELECT count(*) FROM p{x.e}) AS unpruned, count(*) AS pruned FROM r9_{x.e}" for x in _p.edges))
#: Counts of the four-way comparison on every returned line.
_FULL = {("T2", "trade"): "trade_full", ("T6", "trade"): "trade_full"}
for _g in w.GRAPHS:
    for _t in w.TEMPLATES:
        _p, _from = w.four_way(_t, _g), _FULL.get((_t, _g), _g)
        add(_join("e3_counts", _t, _g), lambda spark, d, g=_from, p=_p: measures.level_pair_counts(spark, d, g, p), f"WITH {sql.pattern_ctes(_from, _p)} " + " UNION ALL ".join(f"SELECT {x.e} AS e, {x.upper} AS upper, count(*) AS pairs FROM p{x.e}" for x in _p.edges))
for (_g, _t), (_fixed, _swept) in w.SWEEP.items():
    for _u in w.UPPERS:
        _p = w.template(_t, _g, _fixed | dict.fromkeys(_swept, _u))
        add(_join(f"e4_counts_u{_u}", _t, _g), lambda spark, d, g=_g, p=_p: measures.level_pair_counts(spark, d, g, p), f"WITH {sql.pattern_ctes(_g, _p)} " + " UNION ALL ".join(f"SELECT {x.e} AS e, {x.upper} AS upper, count(*) AS pairs FROM p{x.e}" for x in _p.edges))
add("session_replay", lambda spark, d: measures.replay_policies(spark, d), _replay_sql())
for _t in ("T1", "T4"):
    _p = w.four_way(_t, "trade")
    for _policy, _key in (("eager", "eager"), ("park_run", "parkrun"), ("park_idle", "parkidle")):
        add(_join("e3", _key, _t, "trade"), lambda spark, d, p=_p, policy=_policy: w.drawn_matches(spark, d, "trade", p, policy), sql.match_sql("trade", _p))
    add(_join("e3_late", _t, "trade"), lambda spark, d, p=_p: w.late_matches(spark, d, "trade", p), sql.match_sql("trade", _p))
    add(_join("e3_noindex", _t, "trade"), lambda spark, d, p=_p: w.no_index(spark, d, "trade", p), sql.match_sql("trade", _p))
for _t in ("T4", "T5"):
    _p = w.template(_t).bounds({2: (2, 2)})
    add(_join("match_lower", _t), lambda spark, d, p=_p: w.match(spark, d, "copurchase", p, lower="all"), f"WITH RECURSIVE {sql.pattern_ctes('copurchase', _p)}, m AS MATERIALIZED ({sql.match_select(_p)}), {sql.path_ctes('b2', sql.closing(_p.edge(2), 'm'), 2, 2)} SELECT m.* FROM m WHERE EXISTS (SELECT 1 FROM b2 WHERE vi = m.q{_p.edge(2).qi} AND vj = m.q{_p.edge(2).qj})")
add("pattern_views", measures.customer_edges, f"WITH {_DRAWN} SELECT custkey, e, qi, qj, 1 AS lower, upper FROM d")
add("drawing_actions", measures.customer_actions, f"WITH {_DRAWN}, a AS (SELECT custkey, min(3 * e + side) AS place, 'vertex' AS kind FROM (SELECT custkey, e, qi AS q, 0 AS side FROM d UNION ALL SELECT custkey, e, qj, 1 FROM d) GROUP BY custkey, q UNION ALL SELECT custkey, 3 * e + 2, 'edge' FROM d UNION ALL SELECT DISTINCT custkey, 1000, 'run' FROM d) SELECT custkey, row_number() OVER (PARTITION BY custkey ORDER BY place) - 1 AS seq, kind FROM a")

# relational operators, files, functions, streams

for _name, (_f, _s) in CASES.items():
    add(_name, _f, _s)
add("agg_approx_distinct", agg_approx_distinct)
for _cases in (io.IO_CASES, UDF_CASES, STREAM_CASES):
    for _name, (_f, _s) in _cases.items():
        add(_name, _f, _s)


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)
