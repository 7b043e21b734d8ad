"""Labelled graphs as DataFrames, built from the given tables."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..store import BROADCAST_ROWS, Store, numbered
from .tables import table

#: Partners from which a vertex is hot: joins through it are salted into parts of so many rows.
HOT = 50_000


@dataclass
class DataGraph:
    """vertices (v, label) and adj (src, dst), which holds both directions unless directed."""

    name: str
    vertices: DataFrame
    adj: DataFrame
    directed: bool = False
    #: (v, deg) of every vertex, their number, and (v, parts) of hot ones, once the graph is stored.
    deg: DataFrame | None = None
    total: int | None = None
    hot: DataFrame | None = None

    @staticmethod
    def from_edges(name: str, vertices: DataFrame, edges: DataFrame, directed: bool = False) -> DataGraph:
        """Simple graph of edges (a, b): no loops, no repeats, both directions."""
        clean = edges.where("a <> b")
        if directed:
            return DataGraph(name, vertices, clean.select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct(), True)
        once = clean.select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct()
        return DataGraph(name, vertices, once.unionByName(once.select(F.col("dst").alias("src"), F.col("src").alias("dst"))))

    @property
    def spark(self) -> SparkSession:
        return self.vertices.sparkSession

    def candidates(self, label: str) -> DataFrame:
        """The label class as (v): a filter that a label-partitioned table prunes."""
        return self.vertices.where(F.col("label") == label).select("v")

    def edges(self) -> DataFrame:
        """Each undirected edge once."""
        return self.adj.where("src < dst")

    def labels(self) -> DataFrame:
        return self.vertices.groupBy("label").agg(F.count(F.lit(1)).alias("n"))

    def steps(self) -> DataFrame:
        """(src, dst, w): edges of length 1, and each vertex to itself with length 0."""
        return self.adj.withColumn("w", F.lit(1)).unionByName(self.vertices.select(F.col("v").alias("src"), F.col("v").alias("dst"), F.lit(0).alias("w")))

    def through(self, left: DataFrame, right: DataFrame, key: str, other: str) -> DataFrame:
        """left joined with right on a middle vertex; the rows of right at a hot one are split by `other`."""
        if self.hot is None:
            return left.join(right, key)
        hot = self.hot.select(F.col("v").alias(key), "parts")
        hot = F.broadcast(hot) if self.hot.rows <= BROADCAST_ROWS else hot
        one = F.coalesce("parts", F.lit(1))
        near = left.join(hot, key, "left").withColumn("_salt", F.explode(F.sequence(F.lit(0), one - 1))).drop("parts")
        far = right.join(hot, key, "left").withColumn("_salt", F.pmod(F.xxhash64(other), one).cast("int")).drop("parts")
        return near.join(far, [key, "_salt"]).drop("_salt")

    def stored(self, store: Store, hot: int = HOT) -> DataGraph:
        """The same graph from written tables, so that sessions and iterations don't build it again."""
        vertices, adj = store.save(self.vertices, f"{self.name}-v"), store.save(self.adj, f"{self.name}-adj")
        found = adj.groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("deg"))
        deg = vertices.select("v").join(found, "v", "left").select("v", F.coalesce("deg", F.lit(0)).alias("deg"))
        deg = store.save(deg, f"{self.name}-deg", totals={"hot": F.count(F.when(F.col("deg") > hot, 1))})
        busy = store.save(deg.where(F.col("deg") > hot).select("v", F.ceil(F.col("deg") / hot).cast("int").alias("parts")), "hot") if deg.totals["hot"] else None
        return replace(self, vertices=vertices, adj=adj, deg=deg, total=vertices.rows, hot=busy)

    def save_bucketed(self, prefix: str, buckets: int) -> DataGraph:
        """Tables bucketed on the join keys: joins on v and src then need no exchange."""
        self.vertices.write.bucketBy(buckets, "v").sortBy("v").mode("overwrite").saveAsTable(f"{prefix}_vertices")
        self.adj.write.bucketBy(buckets, "src").sortBy("src", "dst").mode("overwrite").saveAsTable(f"{prefix}_adj")
        return replace(self, vertices=self.spark.table(f"{prefix}_vertices"), adj=self.spark.table(f"{prefix}_adj"))


def _shared(rows: DataFrame, keys: list[str]) -> DataFrame:
    """Pairs of ids that share a key, each once; rows: (id, keys...), distinct."""
    left, right = rows.withColumnRenamed("id", "a"), rows.withColumnRenamed("id", "b")
    return left.join(right, keys).where("a < b").select("a", "b")


def copurchase(spark: SparkSession, sf_dir: str, label: str = "nation") -> DataGraph:
    """Customers who ordered one part in the same calendar month."""
    orders, lines = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem")
    kinds: dict[str, Column] = {"nation": F.concat(F.lit("N"), F.col("c_nationkey")), "segment": F.col("c_mktsegment"), "both": F.concat_ws("/", F.concat(F.lit("N"), F.col("c_nationkey")), "c_mktsegment")}
    vertices = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("v"), kinds[label].alias("label"))
    bought = orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey")).select(F.col("o_custkey").alias("id"), F.col("l_partkey").alias("part"), F.date_trunc("month", "o_orderdate").alias("month")).distinct()
    return DataGraph.from_edges("copurchase", vertices, _shared(bought, ["part", "month"]))


def coorder(spark: SparkSession, sf_dir: str, label: str = "brand", dense: bool = False) -> DataGraph:
    """Parts in one order; both lines returned, unless dense."""
    kinds: dict[str, Column] = {"brand": F.col("p_brand"), "brand_type": F.concat_ws("/", "p_brand", "p_type"), "fine": F.concat_ws("/", "p_brand", "p_type", "p_size")}
    vertices = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("v"), kinds[label].alias("label"))
    lines = table(spark, sf_dir, "lineitem")
    lines = lines if dense else lines.where("l_returnflag = 'R'")
    rows = lines.select(F.col("l_partkey").alias("id"), F.col("l_orderkey").alias("o")).distinct()
    return DataGraph.from_edges("coorder_dense" if dense else "coorder", vertices, _shared(rows, ["o"]))


def trade(spark: SparkSession, sf_dir: str, full: bool = False) -> DataGraph:
    """Nations, suppliers, customers, parts and orders; ids are key * 8 + kind.

    An order is joined to the parts of its returned lines 1 and 2, a part to the suppliers of
    returned first lines: the graph of the blueprint, whose degrees are skewed but whose far
    pairs stay countable.  full: all returned lines, as in trade_full.
    """
    t = lambda name: table(spark, sf_dir, name)
    kinds = (("nation", "n_nationkey", 0), ("supplier", "s_suppkey", 1), ("customer", "c_custkey", 2), ("part", "p_partkey", 3), ("orders", "o_orderkey", 4))
    ident = lambda column, kind: (F.col(column).cast("long") * 8 + kind)
    vertices = None
    for name, key, kind in kinds:
        rows = t(name).select(ident(key, kind).alias("v"), F.lit(name.removesuffix("s") if name == "orders" else name).alias("label"))
        vertices = rows if vertices is None else vertices.unionByName(rows)
    returned = t("lineitem").where("l_returnflag = 'R'")
    pairs = [
        t("customer").select(ident("c_custkey", 2).alias("a"), ident("c_nationkey", 0).alias("b")),
        t("supplier").select(ident("s_suppkey", 1).alias("a"), ident("s_nationkey", 0).alias("b")),
        t("orders").select(ident("o_orderkey", 4).alias("a"), ident("o_custkey", 2).alias("b")),
        (returned if full else returned.where("l_linenumber <= 2")).select(ident("l_orderkey", 4).alias("a"), ident("l_partkey", 3).alias("b")),
        (returned if full else returned.where("l_linenumber = 1")).select(ident("l_partkey", 3).alias("a"), ident("l_suppkey", 1).alias("b")),
    ]
    edges = pairs[0]
    for more in pairs[1:]:
        edges = edges.unionByName(more)
    return DataGraph.from_edges("trade_full" if full else "trade", vertices, edges)


def trade_full(spark: SparkSession, sf_dir: str) -> DataGraph:
    """trade with every returned line."""
    return trade(spark, sf_dir, full=True)


def coorder_dense(spark: SparkSession, sf_dir: str) -> DataGraph:
    """coorder with lines that were not returned, too."""
    return coorder(spark, sf_dir, dense=True)


#: Vectors of one block: a task holds two blocks and their products.
VECTORS_PER_BLOCK = 2048


def similar_pairs(vectors: DataFrame, least: float, per_block: int = VECTORS_PER_BLOCK) -> DataFrame:
    """(a, b, cosine) with a < b and cosine >= least, in pairs of blocks of bounded size, each a matrix product in a task."""
    blocks = -(-vectors.count() // per_block) or 1
    block = F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int")
    dealt = vectors.withColumn("block", block).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    dealt = dealt.select("id", "x", "block", F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"))

    def product(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        x = np.array(rows["x"].tolist(), np.float64)
        x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)
        left, right = (np.flatnonzero(rows["block"].to_numpy() == b) for b in key)
        score = x[left] @ x[right].T
        i, j = np.nonzero(score >= least)
        ids = rows["id"].to_numpy()
        a, b = ids[left[i]], ids[right[j]]
        out = pd.DataFrame({"a": np.minimum(a, b), "b": np.maximum(a, b), "cosine": score[i, j]})
        return out[out["a"] < out["b"]].drop_duplicates(["a", "b"])

    return dealt.groupBy("lo", "hi").applyInPandas(product, "a long, b long, cosine double")


def vecnn(spark: SparkSession, sf_dir: str, least: float = 0.3) -> DataGraph:
    """Vectors whose cosine is at least 0.3, labelled by class."""
    rows = table(spark, sf_dir, "embeddings")
    vertices = rows.select(F.col("vec_id").alias("v"), F.col("label").cast("string").alias("label"))
    return DataGraph.from_edges("vecnn", vertices, similar_pairs(rows.select(F.col("vec_id").alias("id"), F.col("embedding").alias("x")), least).select("a", "b"))


def _numbered(names: DataFrame, kind: int) -> DataFrame:
    """(name, v): names numbered in order, times 8, plus the kind."""
    places = numbered(names.select("name").distinct(), ["name"], Store(names.sparkSession))
    return places.select("name", (F.col("nth").cast("long") * 8 + kind).alias("v"))


def sites(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Pages, their hosts and what they link to."""
    pages = table(spark, sf_dir, "pages")
    host = F.regexp_extract("url", "://([^/?#]*)", 1)
    of_host = pages.select("page_id", host.alias("name"))
    of_link = pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("name"))
    hosts, links = _numbered(of_host, 1), _numbered(of_link, 2)
    vertices = pages.select((F.col("page_id") * 8).alias("v"), F.lit("page").alias("label")).unionByName(hosts.select("v", F.lit("host").alias("label"))).unionByName(links.select("v", F.lit("link").alias("label")))
    edges = of_host.join(hosts, "name").unionByName(of_link.join(links, "name")).select((F.col("page_id") * 8).alias("a"), F.col("v").alias("b"))
    return DataGraph.from_edges("sites", vertices, edges)


#: Words whose sequence anchors a text that is looked for in others.
ANCHOR = 4


def contained(docs: DataFrame, items: DataFrame) -> DataFrame:
    """(doc_id, item_id): which documents' texts contain which items' texts.

    The inner words of an item stand between the same blanks in every text that contains it,
    so the hash of its first inner ANCHOR words must be among those of the document's word
    windows.  Items too short for an anchor are looked for one by one.
    """
    words = lambda text: F.split(text, "[ \\t\\n\\x0B\\f\\r]+")
    keyed = items.select("item_id", F.col("text").alias("item"), words("text").alias("w")).withColumn("anchor", F.when(F.size("w") >= ANCHOR + 2, F.xxhash64(F.slice("w", 2, ANCHOR))))
    w = words("text")
    windows = F.transform(F.sequence(F.lit(1), F.size(w) - ANCHOR + 1), lambda i: F.xxhash64(F.slice(w, i, ANCHOR)))
    spots = docs.where("text is not null").select("doc_id", F.explode(F.when(F.size(w) >= ANCHOR, F.array_distinct(windows)).otherwise(F.array().cast("array<bigint>"))).alias("anchor"))
    likely = spots.join(keyed.where("anchor is not null").select("item_id", "anchor"), "anchor").select("doc_id", "item_id").distinct()
    long = likely.join(docs.select("doc_id", "text"), "doc_id").join(items.select("item_id", F.col("text").alias("item")), "item_id").where(F.expr("contains(text, item)"))
    short = [(r["item_id"], r["item"]) for r in keyed.where("anchor is null and item is not null").select("item_id", "item").limit(SHORT_ITEMS + 1).collect()]
    if len(short) > SHORT_ITEMS:
        raise ValueError(f"more than {SHORT_ITEMS} texts have fewer than {ANCHOR + 2} words")
    if not short:
        return long.select("doc_id", "item_id")
    hits = F.filter(F.array(*[F.when(F.contains("text", F.lit(x)), F.lit(i)) for i, x in short]), lambda i: i.isNotNull())
    return long.select("doc_id", "item_id").unionByName(docs.select("doc_id", F.explode(hits).alias("item_id")))


#: Texts without an anchor that are looked for one by one; more are refused.
SHORT_ITEMS = 200


def docsim(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Documents, lines of 40 characters or more that several share, and benchmark items that they contain."""
    docs, items = table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("name")).where(F.length("name") >= 40).distinct()
    shared = lines.groupBy("name").agg(F.count(F.lit(1)).alias("n")).where("n >= 2")
    numbered = _numbered(shared, 1)
    inside = contained(docs, items)
    vertices = docs.select((F.col("doc_id") * 8).alias("v"), F.col("lang").alias("label")).unionByName(numbered.select("v", F.lit("line").alias("label"))).unionByName(items.select((F.col("item_id") * 8 + 2).alias("v"), F.lit("bench").alias("label")))
    edges = lines.join(numbered, "name").select((F.col("doc_id") * 8).alias("a"), F.col("v").alias("b")).unionByName(inside.select((F.col("doc_id") * 8).alias("a"), (F.col("item_id") * 8 + 2).alias("b")))
    return DataGraph.from_edges("docsim", vertices, edges)


def dialogue(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Turns, labelled by role, joined to the next of their conversation; ids are conversation * 64 + turn."""
    rows = table(spark, sf_dir, "conversations").select((F.col("conv_id") * 64 + F.col("turn")).alias("v"), F.col("role").alias("label"), "conv_id", "turn")
    nxt = F.lead("v").over(Window.partitionBy("conv_id").orderBy("turn"))
    return DataGraph.from_edges("dialogue", rows.select("v", "label"), rows.select(F.col("v").alias("a"), nxt.alias("b")).where("b is not null"))


def dialogue_directed(spark: SparkSession, sf_dir: str) -> DataGraph:
    """dialogue whose edges lead from a turn to the next."""
    rows = table(spark, sf_dir, "conversations").select((F.col("conv_id") * 64 + F.col("turn")).alias("v"), F.col("role").alias("label"), "conv_id", "turn")
    nxt = F.lead("v").over(Window.partitionBy("conv_id").orderBy("turn"))
    return DataGraph.from_edges("dialogue_directed", rows.select("v", "label"), rows.select(F.col("v").alias("a"), nxt.alias("b")).where("b is not null"), directed=True)


def sessions(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Events, labelled by type, joined to the next of their user."""
    rows = table(spark, sf_dir, "events")
    nxt = F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return DataGraph.from_edges("sessions", rows.select(F.col("event_id").alias("v"), F.col("event_type").alias("label")), rows.select(F.col("event_id").alias("a"), nxt.alias("b")).where("b is not null"))


#: The worked example: labels of vertices 1 to 12, and edges.
TINY_LABELS = "AAAABBBBDDDC"
TINY_EDGES = ((2, 5), (5, 12), (3, 6), (3, 8), (8, 12), (6, 9), (9, 12), (4, 7), (7, 10), (10, 11), (11, 12), (1, 10))


def tiny(spark: SparkSession, sf_dir: str = "") -> DataGraph:
    vertices = spark.createDataFrame([(i, x) for i, x in enumerate(TINY_LABELS, 1)], "v long, label string")
    return DataGraph.from_edges("tiny", vertices, spark.createDataFrame(list(TINY_EDGES), "a long, b long"))


BUILDERS: dict[str, Callable[..., DataGraph]] = {f.__name__: f for f in (copurchase, coorder, coorder_dense, trade, trade_full, vecnn, sites, docsim, dialogue, dialogue_directed, sessions, tiny)}
_built: dict[tuple, DataGraph] = {}


def graph(spark: SparkSession, sf_dir: str, name: str) -> DataGraph:
    """A graph by name, built and written once for a Spark application and a folder."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _built:
        _built[key] = BUILDERS[name](spark, sf_dir).stored(Store(spark))
    return _built[key]


def catalog(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = ("copurchase", "coorder", "trade", "vecnn", "sites", "docsim", "dialogue", "sessions")) -> DataFrame:
    """graph, vertices, edges, labels of the graphs that a user can draw on."""
    out = None
    for name in names:
        g = graph(spark, sf_dir, name)
        row = g.vertices.agg(F.count(F.lit(1)).alias("vertices"), F.countDistinct("label").alias("labels")).crossJoin(g.edges().agg(F.count(F.lit(1)).alias("edges"))).select(F.lit(name).alias("graph"), "vertices", "edges", "labels")
        out = row if out is None else out.unionByName(row)
    return out
