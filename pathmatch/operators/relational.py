"""Relational operators around graph search, each with the SQL that must give the same rows.

Every entry of CASES is name -> (function of (spark, sf_dir), SQL).  The functions use the
DataFrame API and the SQL is written apart from them.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.oracles import graph_ctes
from ..sources.graphs import DataGraph, graph
from ..sources.tables import SCHEMAS, table, typed_table

CASES: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]] = {}
BUY = graph_ctes("copurchase")
DEG = f"{BUY}, deg AS (SELECT v.v, label, count(dst) AS deg FROM v LEFT JOIN adj ON src = v.v GROUP BY v.v, label)"


def case(sql: str):
    def keep(f: Callable) -> Callable:
        CASES[f.__name__] = (f, sql)
        return f

    return keep


def buy(spark: SparkSession, sf_dir: str):
    return graph(spark, sf_dir, "copurchase")


def with_degree(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = buy(spark, sf_dir)
    return g.vertices.join(g.adj, F.col("v") == F.col("src"), "left").groupBy("v", "label").agg(F.count("dst").alias("deg"))


# scans

_COLUMNS = {"region": "r_regionkey, r_name", "nation": "n_nationkey, n_name", "customer": "c_custkey, c_mktsegment", "supplier": "s_suppkey, s_nationkey", "part": "p_partkey, p_brand", "orders": "o_orderkey, o_custkey", "lineitem": "l_orderkey, l_partkey", "events": "event_id, user_id", "documents": "doc_id, lang", "embeddings": "vec_id, label", "pages": "page_id, url", "benchmark": "item_id, text", "labels": "doc_id, quality", "conversations": "conv_id, turn, role"}


def _scan(name: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda spark, sf_dir: typed_table(spark, sf_dir, name).select(*_COLUMNS[name].split(", "))


for _name in SCHEMAS:
    CASES[f"scan_{_name}"] = (_scan(_name), f"SELECT {_COLUMNS[_name]} FROM {_name}")


# projections and predicates


@case(f"WITH {BUY} SELECT v FROM v WHERE label IN ('N0', 'N1')")
def filter_label(spark, sf_dir):
    return buy(spark, sf_dir).vertices.where(F.col("label").isin("N0", "N1")).select("v")


@case("SELECT DISTINCT least(o_custkey, o_orderkey) AS lo, greatest(o_custkey, o_orderkey) AS hi FROM orders WHERE o_custkey <> o_orderkey")
def edge_normalise(spark, sf_dir):
    o = table(spark, sf_dir, "orders").where("o_custkey <> o_orderkey")
    return o.select(F.least("o_custkey", "o_orderkey").alias("lo"), F.greatest("o_custkey", "o_orderkey").alias("hi")).distinct()


@case("SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice BETWEEN 1000 AND 50000")
def pred_between(spark, sf_dir):
    return table(spark, sf_dir, "orders").where(F.col("o_totalprice").between(1000, 50000)).select("o_orderkey", "o_totalprice")


@case("SELECT p_partkey, p_type FROM part WHERE p_brand LIKE 'Brand#1%' AND regexp_matches(p_name, 'g[a-z]*$')")
def pred_like(spark, sf_dir):
    return table(spark, sf_dir, "part").where(F.col("p_brand").like("Brand#1%") & F.col("p_name").rlike("g[a-z]*$")).select("p_partkey", "p_type")


@case("SELECT d.doc_id, l.quality FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE l.quality IS NOT DISTINCT FROM NULL")
def pred_nullsafe(spark, sf_dir):
    d, labels = table(spark, sf_dir, "documents").select("doc_id"), table(spark, sf_dir, "labels").select("doc_id", "quality")
    return d.join(labels, "doc_id", "left").where(F.col("quality").eqNullSafe(F.lit(None)))


# joins

_NEAR = f"WITH {BUY} SELECT src AS vi, dst AS vj FROM adj JOIN v ON dst = v.v WHERE label = 'N3'"


def _hinted(hint: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        g = buy(spark, sf_dir)
        level = g.candidates("N3").hint(hint)
        return g.adj.join(level, F.col("dst") == F.col("v")).select(F.col("src").alias("vi"), F.col("dst").alias("vj"))

    return run


for _key, _hint in (("join_bcast", "broadcast"), ("join_smj", "merge"), ("join_shj", "shuffle_hash")):
    CASES[_key] = (_hinted(_hint), _NEAR)


@case(f"WITH {BUY} SELECT a.src AS x, a.dst AS y, b.dst AS z FROM adj a JOIN adj b ON a.dst = b.src JOIN adj c ON c.src = a.src AND c.dst = b.dst JOIN v ON v.v = a.src WHERE label = 'N0' AND a.src < a.dst AND a.dst < b.dst")
def join_close_edge(spark, sf_dir):
    g = buy(spark, sf_dir)
    first = g.candidates("N0").join(g.adj, F.col("v") == F.col("src")).select(F.col("src").alias("x"), F.col("dst").alias("y")).where("x < y")
    two = first.join(g.adj.select(F.col("src").alias("y"), F.col("dst").alias("z")), "y").where("y < z")
    return two.join(g.adj.select(F.col("src").alias("x"), F.col("dst").alias("z")), ["x", "z"]).select("x", "y", "z")


@case("SELECT x.vec_id AS a, y.vec_id AS b FROM embeddings x JOIN embeddings y ON x.vec_id < y.vec_id WHERE list_cosine_similarity(CAST(x.embedding AS DOUBLE[]), CAST(y.embedding AS DOUBLE[])) >= 0.4")
def join_theta_sim(spark, sf_dir):
    from ..sources.graphs import similar_pairs

    rows = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").alias("x"))
    return similar_pairs(rows, 0.4).select("a", "b")


@case("SELECT o_orderkey, b.name FROM orders JOIN (VALUES ('low', 0, 50000), ('mid', 50000, 200000), ('high', 200000, 1000000000)) b(name, lo, hi) ON o_totalprice >= lo AND o_totalprice < hi")
def join_range_bounds(spark, sf_dir):
    bands = spark.createDataFrame([("low", 0, 50000), ("mid", 50000, 200000), ("high", 200000, 1000000000)], "name string, lo long, hi long")
    return table(spark, sf_dir, "orders").join(F.broadcast(bands), (F.col("o_totalprice") >= F.col("lo")) & (F.col("o_totalprice") < F.col("hi"))).select("o_orderkey", "name")


@case("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 60 MINUTE")
def join_interval_events(spark, sf_dir):
    """Each event meets only those of its own and the next hour bucket of the same user."""
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", F.floor(F.unix_timestamp("ts") / 3600).alias("hour"))
    left = e.select(F.col("event_id").alias("a"), "user_id", F.col("ts").alias("ta"), F.explode(F.array(F.col("hour"), F.col("hour") + 1)).alias("hour"))
    right = e.select(F.col("event_id").alias("b"), "user_id", F.col("ts").alias("tb"), "hour")
    return left.join(right, ["user_id", "hour"]).where((F.col("tb") > F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr("INTERVAL 60 MINUTES"))).select("a", "b")


@case("SELECT e.event_id, max(c.event_id) AS click FROM events e JOIN (SELECT * FROM events WHERE event_type = 'click') c ON c.user_id = e.user_id AND (c.ts, c.event_id) < (e.ts, e.event_id) JOIN (SELECT e2.event_id AS id, max(c2.ts) AS last FROM events e2 JOIN events c2 ON c2.user_id = e2.user_id AND c2.event_type = 'click' AND (c2.ts, c2.event_id) < (e2.ts, e2.event_id) GROUP BY e2.event_id) m ON m.id = e.event_id AND m.last = c.ts GROUP BY e.event_id")
def join_asof(spark, sf_dir):
    """The last click of the user before each event, from one sorted pass per user."""
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    clicks = F.when(F.col("event_type") == "click", F.col("event_id"))
    return table(spark, sf_dir, "events").select("event_id", F.last(clicks, ignorenulls=True).over(before).alias("click")).where("click is not null")


@case(f"WITH {BUY} SELECT v FROM v WHERE label = 'N0' AND v IN (SELECT src FROM adj JOIN v w ON dst = w.v WHERE w.label = 'N1')")
def join_semi(spark, sf_dir):
    g = buy(spark, sf_dir)
    partners = g.adj.join(g.candidates("N1"), F.col("dst") == F.col("v"), "left_semi").select(F.col("src").alias("v"))
    return g.candidates("N0").join(partners, "v", "left_semi")


@case(f"WITH {BUY} SELECT v FROM v WHERE label = 'N0' AND v NOT IN (SELECT src FROM adj JOIN v w ON dst = w.v WHERE w.label = 'N1')")
def join_anti(spark, sf_dir):
    g = buy(spark, sf_dir)
    partners = g.adj.join(g.candidates("N1"), F.col("dst") == F.col("v"), "left_semi").select(F.col("src").alias("v"))
    return g.candidates("N0").join(partners, "v", "left_anti")


@case(f"WITH {BUY} SELECT v, label FROM v WHERE v NOT IN (SELECT src FROM adj)")
def isolated_vertices(spark, sf_dir):
    g = buy(spark, sf_dir)
    return g.vertices.join(g.adj.select(F.col("src").alias("v")), "v", "left_anti").select("v", "label")


@case(f"WITH {DEG} SELECT v, deg FROM deg WHERE deg = 0")
def join_left_deg0(spark, sf_dir):
    return with_degree(spark, sf_dir).where("deg = 0").select("v", "deg")


@case(f"WITH {BUY}, a AS (SELECT src AS vi, dst AS vj FROM adj JOIN v ON v.v = src WHERE label = 'N0'), b AS (SELECT src AS vi, dst AS vj FROM adj JOIN v ON v.v = dst WHERE label = 'N0') SELECT coalesce(a.vi, b.vi) AS vi, coalesce(a.vj, b.vj) AS vj, CASE WHEN b.vi IS NULL THEN 'left' ELSE 'right' END AS side FROM a FULL JOIN b ON a.vi = b.vi AND a.vj = b.vj WHERE a.vi IS NULL OR b.vi IS NULL")
def join_full_diff(spark, sf_dir):
    g = buy(spark, sf_dir)
    a = g.adj.join(g.candidates("N0"), F.col("src") == F.col("v"), "left_semi").select(F.col("src").alias("vi"), F.col("dst").alias("vj"), F.lit(1).alias("l"))
    b = g.adj.join(g.candidates("N0"), F.col("dst") == F.col("v"), "left_semi").select(F.col("src").alias("vi"), F.col("dst").alias("vj"), F.lit(1).alias("r"))
    return a.join(b, ["vi", "vj"], "full").where("l is null or r is null").select("vi", "vj", F.when(F.col("r").isNull(), "left").otherwise("right").alias("side"))


@case("SELECT a.n_nationkey AS a, b.r_regionkey AS b FROM nation a, region b")
def join_cross(spark, sf_dir):
    return table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("a")).crossJoin(table(spark, sf_dir, "region").select(F.col("r_regionkey").alias("b")))


@case(f"WITH {BUY} SELECT DISTINCT a.src AS vi, b.dst AS vj FROM adj a JOIN adj b ON a.dst = b.src JOIN v ON v.v = a.src WHERE label = 'N0' AND a.src <> b.dst")
def join_self_2hop(spark, sf_dir):
    g = buy(spark, sf_dir)
    one = g.candidates("N0").join(g.adj, F.col("v") == F.col("src")).select(F.col("src").alias("vi"), F.col("dst").alias("m"))
    return one.join(g.adj, F.col("m") == F.col("src")).select("vi", F.col("dst").alias("vj")).where("vi <> vj").distinct()


@case(f"WITH {BUY} SELECT v, dst FROM (SELECT v.v, dst, row_number() OVER (PARTITION BY v.v ORDER BY dst) AS n FROM v JOIN adj ON src = v.v WHERE label = 'N0') WHERE n <= 3")
def join_lateral_topk(spark, sf_dir):
    g = buy(spark, sf_dir)
    first = g.adj.where(F.col("src") == F.col("v").outer()).orderBy("dst").limit(3).select("dst")
    return g.candidates("N0").lateralJoin(first).select("v", "dst")


# aggregates


@case(f"WITH {DEG} SELECT label, count(*) AS n, CAST(sum(deg) AS BIGINT) AS total, min(deg) AS lo, max(deg) AS hi, round(avg(deg), 6) AS mean FROM deg GROUP BY label")
def agg_degree_stats(spark, sf_dir):
    return with_degree(spark, sf_dir).groupBy("label").agg(F.count(F.lit(1)).alias("n"), F.sum("deg").alias("total"), F.min("deg").alias("lo"), F.max("deg").alias("hi"), F.round(F.avg("deg"), 6).alias("mean"))


@case("SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag")
def agg_distinct(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


@case("SELECT o_custkey, arg_min(o_orderkey, (o_totalprice, o_orderkey)) AS cheapest FROM orders GROUP BY o_custkey")
def agg_minby_dist(spark, sf_dir):
    return table(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("cheapest"))


@case("SELECT l_orderkey, bool_or(l_returnflag = 'R') AS any_returned, bool_and(l_quantity > 5) AS all_large FROM lineitem GROUP BY l_orderkey")
def agg_boolor(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.bool_or(F.col("l_returnflag") == "R").alias("any_returned"), F.bool_and(F.col("l_quantity") > 5).alias("all_large"))


@case(f"WITH {DEG} SELECT label, median(deg) AS mid FROM deg GROUP BY label")
def agg_median_deg(spark, sf_dir):
    return with_degree(spark, sf_dir).groupBy("label").agg(F.median("deg").alias("mid"))


def agg_approx_distinct(spark, sf_dir):
    """Estimate and sketch estimate of distinct parts by return flag; tested against a bound, not a query."""
    rows = table(spark, sf_dir, "lineitem").groupBy("l_returnflag")
    return rows.agg(F.approx_count_distinct("l_partkey", 0.02).alias("estimate"), F.expr("hll_sketch_estimate(hll_sketch_agg(l_partkey))").alias("sketch"))


@case("SELECT c_mktsegment, c_nationkey, count(*) AS n FROM customer GROUP BY ROLLUP (c_mktsegment, c_nationkey)")
def rollup_index_size(spark, sf_dir):
    return table(spark, sf_dir, "customer").rollup("c_mktsegment", "c_nationkey").agg(F.count(F.lit(1)).alias("n"))


_BY_LABEL = f"{BUY}, e AS (SELECT a.label AS la, b.label AS lb FROM adj JOIN v a ON a.v = src JOIN v b ON b.v = dst WHERE src < dst)"


def _label_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = buy(spark, sf_dir)
    a, b = g.vertices.select(F.col("v").alias("src"), F.col("label").alias("la")), g.vertices.select(F.col("v").alias("dst"), F.col("label").alias("lb"))
    return g.edges().join(a, "src").join(b, "dst").select("la", "lb")


@case(f"WITH {_BY_LABEL} SELECT la, lb, count(*) AS n FROM e GROUP BY CUBE (la, lb)")
def cube_label_pairs(spark, sf_dir):
    return _label_pairs(spark, sf_dir).cube("la", "lb").agg(F.count(F.lit(1)).alias("n"))


@case(f"WITH {_BY_LABEL} SELECT la, lb, count(*) AS n FROM e GROUP BY GROUPING SETS ((la), (lb), ())")
def gsets_edges(spark, sf_dir):
    return _label_pairs(spark, sf_dir).groupingSets([["la"], ["lb"], []], "la", "lb").agg(F.count(F.lit(1)).alias("n"))


@case(f"WITH {_BY_LABEL} SELECT la, count(*) FILTER (lb = 'N0') AS \"N0\", count(*) FILTER (lb = 'N1') AS \"N1\", count(*) FILTER (lb = 'N2') AS \"N2\" FROM e WHERE lb IN ('N0', 'N1', 'N2') GROUP BY la")
def pivot_label_matrix(spark, sf_dir):
    rows = _label_pairs(spark, sf_dir).where("lb in ('N0', 'N1', 'N2')")
    return rows.groupBy("la").pivot("lb", ["N0", "N1", "N2"]).agg(F.count(F.lit(1))).na.fill(0)


# windows

_RANKED = "(PARTITION BY label ORDER BY deg DESC, v)"


def _over_label() -> Window:
    return Window.partitionBy("label").orderBy(F.desc("deg"), "v")


@case(f"WITH {DEG} SELECT v, label, row_number() OVER {_RANKED} AS hub_rank FROM deg")
def win_hub_rank(spark, sf_dir):
    return with_degree(spark, sf_dir).select("v", "label", F.row_number().over(_over_label()).cast("long").alias("hub_rank"))


@case(f"WITH {DEG} SELECT v, rank() OVER (PARTITION BY label ORDER BY deg DESC) AS r, dense_rank() OVER (PARTITION BY label ORDER BY deg DESC) AS dr, round(percent_rank() OVER (PARTITION BY label ORDER BY deg DESC), 9) AS pr FROM deg")
def win_dense_rank(spark, sf_dir):
    w = Window.partitionBy("label").orderBy(F.desc("deg"))
    return with_degree(spark, sf_dir).select("v", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"), F.round(F.percent_rank().over(w), 9).alias("pr"))


@case(f"WITH {DEG} SELECT v, ntile(4) OVER {_RANKED} AS quarter FROM deg")
def win_ntile(spark, sf_dir):
    return with_degree(spark, sf_dir).select("v", F.ntile(4).over(_over_label()).cast("long").alias("quarter"))


@case("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag_gaps(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf_dir, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"))


@case("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS so_far, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS last_three FROM events")
def win_running_sum(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf_dir, "events").select("event_id", F.count(F.lit(1)).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("so_far"), F.round(F.sum("value").over(w.rowsBetween(-2, 0)), 4).alias("last_three"))


@case("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS in_hour FROM events")
def win_range_1h(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-3_600_000_000, 0)
    return table(spark, sf_dir, "events").select("event_id", F.count(F.lit(1)).over(w).alias("in_hour"))


@case("SELECT event_id, first_value(event_type) OVER w AS first_type, last_value(event_type) OVER w AS last_type, nth_value(event_type, 2) OVER w AS second_type FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
def win_last_value(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, sf_dir, "events").select("event_id", F.first("event_type").over(w).alias("first_type"), F.last("event_type").over(w).alias("last_type"), F.nth_value("event_type", 2).over(w).alias("second_type"))


# order, limits, samples


@case(f"WITH {DEG} SELECT v, deg FROM deg ORDER BY deg DESC, v LIMIT 20")
def topk_hubs(spark, sf_dir):
    return with_degree(spark, sf_dir).orderBy(F.desc("deg"), "v").limit(20).select("v", "deg")


@case(f"WITH {DEG} SELECT label, v, deg FROM (SELECT *, row_number() OVER {_RANKED} AS n FROM deg) WHERE n <= 3")
def topk_per_label(spark, sf_dir):
    rows = with_degree(spark, sf_dir).withColumn("n", F.row_number().over(_over_label()))
    return rows.where("n <= 3").select("label", "v", "deg")


@case(f"WITH {BUY} SELECT src, dst FROM adj WHERE src < dst ORDER BY src, dst LIMIT 50 OFFSET 100")
def page_offset(spark, sf_dir):
    return buy(spark, sf_dir).edges().orderBy("src", "dst").offset(100).limit(50)


@case(f"WITH {BUY} SELECT src, dst FROM adj WHERE src < dst AND (src * 31 + dst) % 97 = 5")
def sample_pairs_mod(spark, sf_dir):
    """A repeatable sample of edges by a rule on both ends."""
    return buy(spark, sf_dir).edges().where(F.pmod(F.col("src") * 31 + F.col("dst"), F.lit(97)) == 5)


# sets

_SETS = f"{BUY}, a AS (SELECT dst AS v FROM adj JOIN v ON v.v = src WHERE label = 'N0'), b AS (SELECT dst AS v FROM adj JOIN v ON v.v = src WHERE label = 'N1')"


def _reach(spark: SparkSession, sf_dir: str, label: str) -> DataFrame:
    g = buy(spark, sf_dir)
    return g.candidates(label).join(g.adj, F.col("v") == F.col("src")).select(F.col("dst").alias("v"))


for _key, _word, _op in (("set_union", "UNION", lambda a, b: a.union(b).distinct()), ("set_union_all", "UNION ALL", lambda a, b: a.unionByName(b)), ("set_intersect", "INTERSECT", lambda a, b: a.intersect(b)), ("set_intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)), ("set_except", "EXCEPT", lambda a, b: a.subtract(b)), ("set_except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b))):
    CASES[_key] = ((lambda op: lambda spark, sf_dir: op(_reach(spark, sf_dir, "N0"), _reach(spark, sf_dir, "N1")))(_op), f"WITH {_SETS} SELECT v FROM a {_word} SELECT v FROM b")


# strings, dates, numbers


@case("SELECT c_custkey, concat('N', c_nationkey, '/', lower(c_mktsegment)) AS label, substring(c_name, 1, 8) AS head, length(c_name) AS n, md5(c_name) AS digest FROM customer")
def str_labels(spark, sf_dir):
    return table(spark, sf_dir, "customer").select("c_custkey", F.concat(F.lit("N"), "c_nationkey", F.lit("/"), F.lower("c_mktsegment")).alias("label"), F.substring("c_name", 1, 8).alias("head"), F.length("c_name").cast("long").alias("n"), F.md5("c_name").alias("digest"))


@case("SELECT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host, split_part(url, '://', 1) AS scheme FROM pages")
def str_hosts(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "://([^/?#]*)", 1).alias("host"), F.split_part("url", F.lit("://"), F.lit(1)).alias("scheme"))


@case("SELECT page_id, len(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS hrefs FROM pages")
def str_hrefs(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).cast("long").alias("hrefs"))


@case("SELECT doc_id, len(string_split(text, chr(10))) AS lines FROM documents")
def str_lines(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id", F.size(F.split("text", "\n")).cast("long").alias("lines"))


@case("SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, year(o_orderdate) AS y, month(o_orderdate) AS m FROM orders")
def date_month_bucket(spark, sf_dir):
    return table(spark, sf_dir, "orders").select("o_orderkey", F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month"), F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"))


@case("SELECT l_orderkey, l_linenumber, l_partkey, date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) AS days FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
def date_gaps(spark, sf_dir):
    o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_orderdate")
    return table(spark, sf_dir, "lineitem").join(o, "l_orderkey").select("l_orderkey", "l_linenumber", "l_partkey", F.datediff("l_shipdate", "o_orderdate").cast("long").alias("days"))


@case(f"WITH {DEG}, n AS (SELECT CAST(count(*) AS DOUBLE) AS other FROM v WHERE label = 'N1'), t AS (SELECT CAST(count(*) AS DOUBLE) AS total FROM v) SELECT v, round(deg + deg * (other / total) * greatest(1.0, log2(other)), 6) AS out_cost, round(other * greatest(1.0, log2(greatest(deg, 1))), 6) AS in_cost FROM deg, n, t WHERE label = 'N0'")
def math_scan_cost(spark, sf_dir):
    from ..functions.stats import scan_costs

    return scan_costs(buy(spark, sf_dir), "N0", "N1").select("v", "out_cost", "in_cost")


@case("SELECT a.vec_id AS a, b.vec_id AS b, round(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 6) AS cosine FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def math_cosine(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    pair = e.select(F.col("vec_id").alias("a"), "x").join(e.select((F.col("vec_id") - 1).alias("a"), F.col("vec_id").alias("b"), F.col("x").alias("y")), "a")
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p * q), F.lit(0.0), lambda s, p: s + p)
    return pair.select("a", "b", F.round(dot("x", "y") / (F.sqrt(dot("x", "x")) * F.sqrt(dot("y", "y"))), 6).alias("cosine"))


# nested values

_LISTS = f"{BUY}, p AS (SELECT src, list(dst ORDER BY dst) AS near FROM adj GROUP BY src)"


def _partners(spark: SparkSession, sf_dir: str) -> DataFrame:
    return buy(spark, sf_dir).adj.groupBy("src").agg(F.array_sort(F.collect_list("dst")).alias("near"))


@case(f"WITH {_LISTS} SELECT a.src AS x, b.src AS y, len(list_intersect(a.near, b.near)) AS shared FROM p a JOIN adj ON a.src = adj.src JOIN p b ON b.src = adj.dst WHERE a.src < b.src AND list_has_any(a.near, b.near)")
def arr_partner_intersect(spark, sf_dir):
    p = _partners(spark, sf_dir)
    rows = buy(spark, sf_dir).edges().join(p.withColumnRenamed("near", "a"), "src").join(p.select(F.col("src").alias("dst"), F.col("near").alias("b")), "dst")
    return rows.select(F.col("src").alias("x"), F.col("dst").alias("y"), F.size(F.array_intersect("a", "b")).cast("long").alias("shared")).where("shared > 0")


@case(f"WITH {BUY} SELECT a.src || '-' || a.dst || '-' || b.dst AS path FROM adj a JOIN adj b ON a.dst = b.src JOIN v ON v.v = a.src WHERE label = 'N0' AND b.dst <> a.src")
def arr_path_expand(spark, sf_dir):
    """All paths of two hops from N0."""
    g = buy(spark, sf_dir)
    one = g.candidates("N0").join(g.adj, F.col("v") == F.col("src")).select(F.array("src", "dst").alias("path"), F.col("dst").alias("head"))
    two = one.join(g.adj, F.col("head") == F.col("src")).where(~F.array_contains("path", F.col("dst")))
    return two.select(F.array_join(F.transform(F.array_append("path", F.col("dst")), lambda x: x.cast("string")), "-").alias("path"))


@case(f"WITH {_LISTS} SELECT src, i AS pos, near[i + 1] AS dst FROM p, unnest(range(len(near))) t(i)")
def arr_posexplode(spark, sf_dir):
    """Every place of every list."""
    return _partners(spark, sf_dir).select("src", F.posexplode("near").alias("pos", "dst")).select("src", F.col("pos").cast("long").alias("pos"), "dst")


@case(f"WITH {DEG} SELECT label, count(*) AS hubs, CAST(sum(deg) AS BIGINT) AS total FROM deg WHERE deg >= 20 GROUP BY label")
def map_hub_labels(spark, sf_dir):
    """A map of vertex to degree for each label, and what its keys and values give."""
    rows = with_degree(spark, sf_dir).where("deg >= 20").groupBy("label").agg(F.map_from_entries(F.collect_list(F.struct("v", "deg"))).alias("m"))
    return rows.select("label", F.size(F.map_keys("m")).cast("long").alias("hubs"), F.aggregate(F.map_values("m"), F.lit(0).cast("long"), lambda s, x: s + x).alias("total"))


@case("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def json_props(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@case("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) * 2 AS doubled FROM events")
def json_pattern_roundtrip(spark, sf_dir):
    rows = table(spark, sf_dir, "events").select("event_id", F.from_json("props", "k long").alias("p"))
    text = rows.select("event_id", F.to_json(F.struct((F.col("p.k") * 2).alias("d"))).alias("j"))
    return text.select("event_id", F.get_json_object("j", "$.d").cast("long").alias("doubled"))


@case("SELECT event_id, CASE event_type WHEN 'signup' THEN 'vertex' WHEN 'view' THEN 'vertex' WHEN 'click' THEN 'edge' WHEN 'error' THEN 'bounds' ELSE 'run' END AS kind FROM events")
def cond_action_kind(spark, sf_dir):
    t = F.col("event_type")
    return table(spark, sf_dir, "events").select("event_id", F.when(t.isin("signup", "view"), "vertex").when(t == "click", "edge").when(t == "error", "bounds").otherwise("run").alias("kind"))


@case("SELECT d.doc_id, coalesce(l.quality, -1) AS quality, nullif(d.lang, 'en') AS other_lang, try_cast(d.source AS INTEGER) AS num FROM documents d LEFT JOIN labels l USING (doc_id)")
def cond_coalesce(spark, sf_dir):
    d = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id", "left")
    return d.select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"), F.nullif("lang", F.lit("en")).alias("other_lang"), F.col("source").try_cast("int").alias("num"))


# queries inside queries


@case(f"WITH {DEG}, s AS (SELECT label, avg(deg) AS mean FROM deg GROUP BY label) SELECT v FROM deg JOIN s USING (label) WHERE deg > 2 * mean")
def cte_label_stats(spark, sf_dir):
    rows = with_degree(spark, sf_dir)
    mean = rows.groupBy("label").agg(F.avg("deg").alias("mean"))
    return rows.join(mean, "label").where("deg > 2 * mean").select("v")


@case("SELECT s_suppkey FROM supplier s WHERE EXISTS (SELECT 1 FROM customer c WHERE c.c_nationkey = s.s_nationkey AND c.c_acctbal > s.s_acctbal)")
def exists_partner(spark, sf_dir):
    best = table(spark, sf_dir, "customer").groupBy(F.col("c_nationkey").alias("s_nationkey")).agg(F.max("c_acctbal").alias("best"))
    return table(spark, sf_dir, "supplier").join(best, "s_nationkey").where("best > s_acctbal").select("s_suppkey")


@case(f"WITH {DEG} SELECT v, deg FROM deg WHERE deg > (SELECT avg(deg) FROM deg)")
def scalar_avg_deg(spark, sf_dir):
    rows = with_degree(spark, sf_dir)
    return rows.where(F.col("deg") > rows.agg(F.avg("deg")).scalar()).select("v", "deg")


@case(f"WITH RECURSIVE {graph_ctes('dialogue')}, r(s, x, d) AS (SELECT v, v, 0 FROM v WHERE label = 'system' UNION SELECT s, dst, d + 1 FROM r JOIN adj ON src = x WHERE d < 4) SELECT s, x, min(d) AS d FROM r GROUP BY s, x")
def recursive_reach(spark, sf_dir):
    g = graph(spark, sf_dir, "dialogue")
    g.vertices.createOrReplaceTempView("dialogue_v")
    g.adj.createOrReplaceTempView("dialogue_adj")
    return spark.sql("WITH RECURSIVE r(s, x, d) AS (SELECT v, v, 0 FROM dialogue_v WHERE label = 'system' UNION ALL SELECT s, dst, d + 1 FROM r JOIN dialogue_adj ON src = x WHERE d < 4) SELECT s, x, min(d) AS d FROM r GROUP BY s, x")
