"""User functions where built-in ones don't reach: Arrow-batched merges, aggregates, table functions."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..model import parse_pattern
from ..plans.oracles import graph_ctes, match_sql, pair_cte, label_class
from ..plans.workloads import lazy_pairs, match, template
from ..sources.graphs import graph
from ..sources.tables import table


@F.pandas_udf(T.IntegerType())
def hub_min(left: pd.Series, right: pd.Series) -> pd.Series:
    """The least sum over hubs that two maps of hub to distance share."""

    def one(a, b) -> int | None:
        a, b = dict(a or {}), dict(b or {})
        small, large = (a, b) if len(a) <= len(b) else (b, a)
        return min((d + large[h] for h, d in small.items() if h in large), default=None)

    return pd.Series([one(a, b) for a, b in zip(left, right, strict=True)], dtype="Int32")


@F.pandas_udf(T.DoubleType())
def gini(values: pd.Series) -> float:
    """How unevenly values are spread: 0 for equal ones."""
    x = np.sort(values.to_numpy(np.float64))
    n, total = len(x), x.sum()
    return float((2 * np.arange(1, n + 1) - n - 1) @ x / (n * total)) if n and total else 0.0


_EDGE = T.StructType([T.StructField(n, T.StringType() if n in ("li", "lj") else T.IntegerType()) for n in ("e", "qi", "qj", "li", "lj", "lower", "upper")])


@F.udtf(returnType=_EDGE)
class PatternEdges:
    """The edges of a pattern text as rows: SELECT * FROM pattern_edges('(a:N0)-[2]-(b:N1)')."""

    def eval(self, text: str):
        p = parse_pattern(text)
        for x in p.edges:
            yield x.e, x.qi, x.qj, p.labels[x.qi], p.labels[x.qj], x.lower, x.upper


TEXT = "(a:N0)-(b:N1), (b)-[1..2]-(c:N2), (a)-[3]-(c)"


def register(spark: SparkSession) -> None:
    spark.udtf.register("pattern_edges", PatternEdges)
    spark.udf.register("hub_min", hub_min)


def udtf_pattern(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The edges of a pattern text for every customer, whose labels start at the customer's nation."""
    register(spark)
    name = f"texts_{uuid.uuid4().hex}"
    label = lambda k: F.concat(F.lit("N"), (F.col("c_nationkey") + k) % 25)
    text = F.concat(F.lit("(a:"), label(0), F.lit(")-(b:"), label(1), F.lit("), (b)-[1..2]-(c:"), label(2), F.lit("), (a)-[3]-(c)"))
    table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("custkey"), text.alias("text")).createOrReplaceTempView(name)
    return spark.sql(f"SELECT custkey, e, qi, qj, li, lj, lower, upper FROM {name}, LATERAL pattern_edges(text)")


def text_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A pattern given as text, matched."""
    return match(spark, sf_dir, "copurchase", parse_pattern(TEXT))


def udaf_degree_gini(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir, "copurchase")
    deg = g.vertices.join(g.adj, F.col("v") == F.col("src"), "left").groupBy("v", "label").agg(F.count("dst").alias("deg"))
    return deg.groupBy("label").agg(F.round(gini("deg"), 6).alias("gini"))


def udf_hub_min(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two-hop distances by merging neighbour maps as if neighbours were hubs, of pairs that share one."""
    g = graph(spark, sf_dir, "copurchase")
    own = g.adj.select("src", F.col("dst").alias("hub")).unionByName(g.vertices.select(F.col("v").alias("src"), F.col("v").alias("hub")))

    def side(label: str, end: str) -> DataFrame:
        return own.join(g.candidates(label), F.col("src") == F.col("v")).select(F.col("src").alias(end), "hub")

    left, right = side("N0", "vi"), side("N1", "vj")
    pairs = left.join(right, "hub").select("vi", "vj").distinct()
    as_map = lambda rows, end, name: rows.groupBy(end).agg(F.map_from_entries(F.collect_list(F.struct("hub", (F.col("hub") != F.col(end)).cast("int")))).alias(name))
    met = pairs.join(as_map(left, "vi", "x"), "vi").join(as_map(right, "vj", "y"), "vj")
    return met.select("vi", "vj", hub_min("x", "y").alias("d")).where("d is not null")


@F.udtf(returnType="q1 bigint, q2 bigint, q3 bigint")
class TriangleRows:
    """Matches of a triangle from a table of pair lists, a start vertex a row:
    SELECT * FROM udtf_match(TABLE(stars)), stars (q1, q2s, q3s, closing pairs)."""

    def eval(self, row):
        closing = {(p["vi"], p["vj"]) for p in row["closing"] or ()}
        for b in row["q2s"] or ():
            for c in row["q3s"] or ():
                if (b, c) in closing:
                    yield row["q1"], b, c


def udtf_match(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The triangle's matches by a table function, which gets each start vertex with its own partners alone."""
    spark.udtf.register("udtf_match", TriangleRows)
    g = graph(spark, sf_dir, "copurchase")
    p = template("T1")
    pairs = lazy_pairs(g, p)
    q2, q3 = pairs[1].select(F.col("vi").alias("q1"), F.col("vj").alias("q2")), pairs[3].select(F.col("vi").alias("q1"), F.col("vj").alias("q3"))
    near = pairs[2].select("vi", "vj").join(q2.select("q1", F.col("q2").alias("vi")), "vi").join(q3.select("q1", F.col("q3").alias("vj")), ["q1", "vj"], "left_semi")
    stars = q2.groupBy("q1").agg(F.collect_set("q2").alias("q2s")).join(q3.groupBy("q1").agg(F.collect_set("q3").alias("q3s")), "q1")
    stars = stars.join(near.groupBy("q1").agg(F.collect_set(F.struct("vi", "vj")).alias("closing")), "q1")
    name = f"stars_{uuid.uuid4().hex}"
    stars.createOrReplaceTempView(name)
    return spark.sql(f"SELECT q1, q2, q3 FROM udtf_match(TABLE({name}))")


UDF_CASES = {
    "udf_hub_min": (udf_hub_min, f"WITH {graph_ctes('copurchase')}, {pair_cte('p', label_class('N0'), label_class('N1'), 2)} SELECT vi, vj, d FROM p"),
    "udaf_degree_gini": (udaf_degree_gini, f"WITH {graph_ctes('copurchase')}, deg AS (SELECT v.v, label, count(dst) AS deg FROM v LEFT JOIN adj ON src = v.v GROUP BY v.v, label), r AS (SELECT label, deg, row_number() OVER (PARTITION BY label ORDER BY deg) AS i, count(*) OVER (PARTITION BY label) AS n, sum(deg) OVER (PARTITION BY label) AS t FROM deg) SELECT label, round(sum((2 * i - n - 1) * deg) / CAST(max(n * t) AS DOUBLE), 6) AS gini FROM r GROUP BY label"),
    "udtf_pattern": (udtf_pattern, "SELECT c_custkey AS custkey, e, qi, qj, 'N' || (c_nationkey + t.i) % 25 AS li, 'N' || (c_nationkey + t.j) % 25 AS lj, lower, upper FROM customer, (VALUES (1, 1, 2, 0, 1, 1, 1), (2, 2, 3, 1, 2, 1, 2), (3, 1, 3, 0, 2, 1, 3)) t(e, qi, qj, i, j, lower, upper)"),
    "udtf_match": (udtf_match, match_sql("copurchase", template("T1"))),
    "text_match": (text_match, match_sql("copurchase", template("T1"))),
}
