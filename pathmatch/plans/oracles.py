"""SQL twins of graphs, pair tables, pruned indexes, matches and paths, for an independent engine."""

from __future__ import annotations

from ..model import Pattern, PatternEdge
from ..sources.graphs import TINY_EDGES, TINY_LABELS

_LABELS = {
    "copurchase": "SELECT c_custkey AS v, 'N' || c_nationkey AS label FROM customer",
    "coorder": "SELECT p_partkey AS v, p_brand AS label FROM part",
    "trade": "SELECT CAST(n_nationkey AS BIGINT) * 8 AS v, 'nation' AS label FROM nation UNION ALL SELECT s_suppkey * 8 + 1, 'supplier' FROM supplier UNION ALL SELECT c_custkey * 8 + 2, 'customer' FROM customer UNION ALL SELECT p_partkey * 8 + 3, 'part' FROM part UNION ALL SELECT o_orderkey * 8 + 4, 'order' FROM orders",
    "vecnn": "SELECT vec_id AS v, CAST(label AS VARCHAR) AS label FROM embeddings",
    "dialogue": "SELECT conv_id * 64 + turn AS v, role AS label FROM conversations",
    "sessions": "SELECT event_id AS v, event_type AS label FROM events",
    "tiny": "SELECT CAST(i AS BIGINT) AS v, x AS label FROM (VALUES " + ", ".join(f"({i}, '{x}')" for i, x in enumerate(TINY_LABELS, 1)) + ") t(i, x)",
}
_EDGES = {
    "copurchase": "WITH b AS (SELECT DISTINCT o_custkey AS c, l_partkey AS p, date_trunc('month', o_orderdate) AS m FROM orders JOIN lineitem ON o_orderkey = l_orderkey) SELECT x.c AS a, y.c AS b FROM b x JOIN b y ON x.p = y.p AND x.m = y.m",
    "coorder": "WITH b AS (SELECT DISTINCT l_partkey AS p, l_orderkey AS o FROM lineitem WHERE l_returnflag = 'R') SELECT x.p AS a, y.p AS b FROM b x JOIN b y ON x.o = y.o",
    "trade": "SELECT c_custkey * 8 + 2 AS a, CAST(c_nationkey AS BIGINT) * 8 AS b FROM customer UNION ALL SELECT s_suppkey * 8 + 1, CAST(s_nationkey AS BIGINT) * 8 FROM supplier UNION ALL SELECT o_orderkey * 8 + 4, o_custkey * 8 + 2 FROM orders UNION ALL SELECT l_orderkey * 8 + 4, l_partkey * 8 + 3 FROM lineitem WHERE l_returnflag = 'R' AND l_linenumber <= 2 UNION ALL SELECT l_partkey * 8 + 3, l_suppkey * 8 + 1 FROM lineitem WHERE l_returnflag = 'R' AND l_linenumber = 1",
    "vecnn": "SELECT x.vec_id AS a, y.vec_id AS b FROM embeddings x JOIN embeddings y ON x.vec_id < y.vec_id WHERE list_cosine_similarity(CAST(x.embedding AS DOUBLE[]), CAST(y.embedding AS DOUBLE[])) >= 0.3",
    "dialogue": "SELECT a, b FROM (SELECT conv_id * 64 + turn AS a, lead(conv_id * 64 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS b FROM conversations) WHERE b IS NOT NULL",
    "sessions": "SELECT a, b FROM (SELECT event_id AS a, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS b FROM events) WHERE b IS NOT NULL",
    "tiny": "SELECT CAST(a AS BIGINT) AS a, CAST(b AS BIGINT) AS b FROM (VALUES " + ", ".join(map(str, TINY_EDGES)) + ") t(a, b)",
    "sites": "SELECT page_id * 8 AS a, h.v AS b FROM pages JOIN hosts h ON h.name = regexp_extract(url, '://([^/?#]*)', 1) UNION ALL SELECT page_id * 8, l.v FROM hrefs JOIN links l USING (name)",
    "docsim": "SELECT doc_id * 8 AS a, v AS b FROM doclines JOIN shared USING (name) UNION ALL SELECT d.doc_id * 8, i.item_id * 8 + 2 FROM documents d JOIN benchmark i ON contains(d.text, i.text)",
}
_BEFORE = {
    "sites": "hrefs AS (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS name FROM pages), hosts AS (SELECT name, (row_number() OVER (ORDER BY name) - 1) * 8 + 1 AS v FROM (SELECT DISTINCT regexp_extract(url, '://([^/?#]*)', 1) AS name FROM pages)), links AS (SELECT name, (row_number() OVER (ORDER BY name) - 1) * 8 + 2 AS v FROM (SELECT DISTINCT name FROM hrefs)), ",
    "docsim": "doclines AS (SELECT DISTINCT doc_id, name FROM (SELECT doc_id, trim(unnest(string_split(text, chr(10))), ' ') AS name FROM documents) WHERE length(name) >= 40), shared AS (SELECT name, (row_number() OVER (ORDER BY name) - 1) * 8 + 1 AS v FROM (SELECT name FROM doclines GROUP BY name HAVING count(*) >= 2)), ",
}
_LABELS["trade_full"], _LABELS["coorder_dense"] = _LABELS["trade"], _LABELS["coorder"]
_EDGES["trade_full"] = _EDGES["trade"].replace(" AND l_linenumber <= 2", "").replace(" AND l_linenumber = 1", "")
_EDGES["coorder_dense"] = _EDGES["coorder"].replace(" WHERE l_returnflag = 'R'", "")
_LABELS["sites"] = "SELECT page_id * 8 AS v, 'page' AS label FROM pages UNION ALL SELECT v, 'host' FROM hosts UNION ALL SELECT v, 'link' FROM links"
_LABELS["docsim"] = "SELECT doc_id * 8 AS v, lang AS label FROM documents UNION ALL SELECT v, 'line' FROM shared UNION ALL SELECT item_id * 8 + 2, 'bench' FROM benchmark"


def graph_ctes(name: str) -> str:
    """Definitions of v (v, label) and adj (src, dst)."""
    edges = f"{_BEFORE.get(name, '')}v AS MATERIALIZED ({_LABELS[name]}), raw_edges AS MATERIALIZED ({_EDGES[name]})"
    return f"{edges}, adj AS MATERIALIZED (SELECT a AS src, b AS dst FROM raw_edges WHERE a <> b UNION SELECT b, a FROM raw_edges WHERE a <> b)"


def pair_cte(name: str, left: str, right: str, upper: int) -> str:
    """Definition of name (vi, vj, d) by unrolled frontiers; left, right: queries of (v)."""
    out = [f"{name}_f0 AS (SELECT v AS s, v AS x FROM ({left}) t)"]
    for k in range(1, upper + 1):
        out.append(f"{name}_f{k} AS MATERIALIZED (SELECT DISTINCT s, dst AS x FROM {name}_f{k - 1} JOIN adj ON src = x)")
    layers = " UNION ALL ".join(f"SELECT s, x, {k} AS d FROM {name}_f{k}" for k in range(1, upper + 1))
    out.append(f"{name} AS MATERIALIZED (SELECT s AS vi, x AS vj, CAST(min(d) AS INTEGER) AS d FROM ({layers}) t WHERE s <> x AND x IN (SELECT v FROM ({right}) r) GROUP BY s, x)")
    return ", ".join(out)


def label_class(label: str) -> str:
    return f"SELECT v FROM v WHERE label = '{label}'"


def pattern_ctes(name: str, pattern: Pattern) -> str:
    """The graph and the pair table p<e> of every edge."""
    return ", ".join([graph_ctes(name), *[pair_cte(f"p{x.e}", label_class(pattern.labels[x.qi]), label_class(pattern.labels[x.qj]), x.upper) for x in pattern.edges]])


def match_select(pattern: Pattern, tables: dict[int, str] | None = None, injective: bool = True, ends: tuple[str, str] = ("vi", "vj")) -> str:
    """Rows q1, ..., qk that satisfy all pair tables."""
    tables = tables or {x.e: f"p{x.e}" for x in pattern.edges}
    at: dict[int, str] = {}
    where = []
    for x in pattern.edges:
        for q, column in ((x.qi, f"t{x.e}.{ends[0]}"), (x.qj, f"t{x.e}.{ends[1]}")):
            if q in at:
                where.append(f"{at[q]} = {column}")
            else:
                at[q] = column
    if injective:
        where += [f"{at[q]} <> {at[r]}" for q in at for r in pattern.same_label(q) if q < r]
    columns = ", ".join(f"{at[q]} AS q{q}" for q in sorted(at))
    source = ", ".join(f"{tables[x.e]} t{x.e}" for x in pattern.edges)
    return f"SELECT {columns} FROM {source}" + (f" WHERE {' AND '.join(where)}" if where else "")


def match_sql(name: str, pattern: Pattern, injective: bool = True) -> str:
    return f"WITH {pattern_ctes(name, pattern)} {match_select(pattern, injective=injective)}"


def pruned_ctes(name: str, pattern: Pattern, rounds: int = 9) -> str:
    """r<k>_<e>: the pair tables after k rounds of removing isolated candidates at once."""
    out = [pattern_ctes(name, pattern)]
    prev = {x.e: f"p{x.e}" for x in pattern.edges}
    for k in range(1, rounds + 1):
        for q in pattern.labels:
            sides = [f"SELECT {'vi' if x.qi == q else 'vj'} AS v FROM {prev[x.e]}" for x in pattern.edges if q in (x.qi, x.qj)]
            out.append(f"l{k}_{q} AS MATERIALIZED ({' INTERSECT '.join(sides)})")
        for x in pattern.edges:
            out.append(f"r{k}_{x.e} AS MATERIALIZED (SELECT * FROM {prev[x.e]} WHERE vi IN (SELECT v FROM l{k}_{x.qi}) AND vj IN (SELECT v FROM l{k}_{x.qj}))")
        prev = {x.e: f"r{k}_{x.e}" for x in pattern.edges}
    return ", ".join(out)


def pruned_pairs_sql(name: str, pattern: Pattern, rounds: int = 9) -> str:
    rows = " UNION ALL ".join(f"SELECT {x.e} AS e, vi, vj, d FROM r{rounds}_{x.e}" for x in pattern.edges)
    return f"WITH {pruned_ctes(name, pattern, rounds)} {rows}"


def pruned_levels_sql(name: str, pattern: Pattern, rounds: int = 9) -> str:
    rows = " UNION ALL ".join(f"SELECT {q} AS q, v FROM l{rounds}_{q}" for q in pattern.labels)
    return f"WITH {pruned_ctes(name, pattern, rounds)} {rows}"


def index_size_sql(name: str, pattern: Pattern, pruned: bool = True, rounds: int = 9) -> str:
    """(kind, id, n) of levels and edges."""
    if pruned:
        levels = [f"SELECT 'level' AS kind, {q} AS id, count(*) AS n FROM l{rounds}_{q}" for q in pattern.labels]
        edges = [f"SELECT 'edge', {x.e}, count(*) FROM r{rounds}_{x.e}" for x in pattern.edges]
        return f"WITH {pruned_ctes(name, pattern, rounds)} " + " UNION ALL ".join(levels + edges)
    levels = [f"SELECT 'level' AS kind, {q} AS id, count(*) AS n FROM v WHERE label = '{label}'" for q, label in pattern.labels.items()]
    edges = [f"SELECT 'edge', {x.e}, count(*) FROM p{x.e}" for x in pattern.edges]
    return f"WITH {pattern_ctes(name, pattern)} " + " UNION ALL ".join(levels + edges)


def path_ctes(alias: str, ends: str, lower: int, upper: int) -> str:
    """alias (vi, vj, path, len): shortest simple path of lower..upper edges, then least array; ends: query of (vi, vj)."""
    walk = f"{alias}_w(vi, vj, head, path, len) AS (SELECT vi, vj, vi, [vi], 0 FROM ({ends}) t UNION ALL SELECT w.vi, w.vj, dst, list_append(w.path, dst), w.len + 1 FROM {alias}_w w JOIN adj ON src = w.head WHERE w.len < {upper} AND w.head <> w.vj AND NOT list_contains(w.path, dst))"
    done = f"{alias}_d AS (SELECT vi, vj, path, len FROM {alias}_w WHERE head = vj AND len >= {lower})"
    best = f"{alias} AS (SELECT vi, vj, path, len FROM (SELECT *, row_number() OVER (PARTITION BY vi, vj ORDER BY len, path) AS nth FROM {alias}_d) t WHERE nth = 1)"
    return f"{walk}, {done}, {best}"


def closing(edge: PatternEdge, rows: str) -> str:
    """Query of the distinct ends of an edge in match rows."""
    return f"SELECT DISTINCT q{edge.qi} AS vi, q{edge.qj} AS vj FROM {rows}"


def ends_of(rows: str) -> str:
    return f"array_to_string(CAST({rows} AS VARCHAR[]), '-')"


def customer_ctes(shapes: list[tuple]) -> str:
    """d (custkey, nation, e, qi, qj, upper): the edges that every customer draws, of the shape (edges, uppers) of the nation's number."""
    rows = ", ".join(f"({t}, {e}, {qi}, {qj}, {upper})" for t, (edges, uppers) in enumerate(shapes) for e, ((qi, qj), upper) in enumerate(zip(edges, uppers, strict=True), 1))
    return f"shape(t, e, qi, qj, upper) AS (VALUES {rows}), d AS (SELECT c_custkey AS custkey, c_nationkey AS nation, e, qi, qj, upper FROM customer JOIN shape ON t = c_nationkey % {len(shapes)})"
