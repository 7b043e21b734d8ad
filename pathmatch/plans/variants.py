"""Special and general cases of the query class, and an index that is larger than it is worth."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Pattern
from ..operators.enumerate import join_order, matches, order_by_pairs
from ..operators.vectors import alike_within
from ..sources.graphs import DataGraph, graph
from ..sources.tables import table
from ..store import Store
from .workloads import match


def subgraph_iso(spark: SparkSession, sf_dir: str, graph_name: str, pattern: Pattern) -> DataFrame:
    """Plain injective subgraph matching: the same engine with all bounds 1..1."""
    return match(spark, sf_dir, graph_name, pattern.bounds({x.e: (1, 1) for x in pattern.edges}))


def component_ids(g: DataGraph, store: Store) -> DataFrame:
    """(v, c): the smallest vertex that each one reaches; smallest labels spread and jump until none changes."""
    now = store.save(g.vertices.select("v", F.col("v").alias("c")), "comp")
    while True:
        near = g.adj.join(now.withColumnRenamed("v", "dst"), "dst").groupBy(F.col("src").alias("v")).agg(F.min("c").alias("m"))
        step = now.join(near, "v", "left").select("v", F.least("c", F.coalesce("m", "c")).alias("c"), F.col("c").alias("old"))
        jump = step.join(step.select(F.col("v").alias("c"), F.col("c").alias("up")), "c").select("v", F.least("c", "up").alias("c"), "old")
        nxt = store.save(jump, "comp", totals={"moved": F.count(F.when(F.col("c") != F.col("old"), 1))})
        moved = nxt.totals["moved"]
        store.drop(now)
        now = nxt.select("v", "c")
        now.stored_at = nxt.stored_at
        if not moved:
            return now


def p_hom(g: DataGraph, pattern: Pattern, sim: DataFrame | None = None, least: float = 1.0, injective: bool = False, directed: bool = False) -> DataFrame:
    """Edges as non-empty paths of any length, vertices by similarity (q, v, score) >= least or equal label.

    Undirected, two vertices are joined by a path if they are in one component, and a vertex
    reaches itself if it has a neighbour.  directed follows the edges of a directed graph.
    """
    store = Store(g.spark)

    def level(q: int) -> DataFrame:
        return sim.where((F.col("q") == q) & (F.col("score") >= least)).select("v") if sim is not None else g.candidates(pattern.labels[q])

    if directed:
        if not g.directed:
            raise ValueError(f"{g.name} is undirected")
        pairs = {x.e: reach(g, level(x.qi), level(x.qj), store) for x in pattern.edges}
    else:
        live = component_ids(g, store).join(g.adj.select(F.col("src").alias("v")).distinct(), "v", "left_semi")
        pairs = {x.e: level(x.qi).join(live, "v").select(F.col("v").alias("vi"), "c").join(level(x.qj).join(live, "v").select(F.col("v").alias("vj"), "c"), "c").select("vi", "vj") for x in pattern.edges}
    rows = matches(pattern, pairs, join_order(pattern, {}), injective=False)
    if injective:
        for a in pattern.labels:
            for b in pattern.labels:
                if a < b:
                    rows = rows.where(F.col(f"q{a}") != F.col(f"q{b}"))
    return rows


def reach(g: DataGraph, left: DataFrame, right: DataFrame, store: Store) -> DataFrame:
    """(vi, vj): a non-empty path from left to right along directed edges, by frontiers until none grows."""
    start = left.select(F.col("v").alias("vi"), F.col("v").alias("src"))
    front = store.save(start.join(g.adj, "src").select("vi", F.col("dst").alias("vj")).distinct(), "front")
    seen = front
    while front.rows:
        grown = front.select("vi", F.col("vj").alias("src")).join(g.adj, "src").select("vi", F.col("dst").alias("vj")).distinct()
        front = store.save(grown.join(seen, ["vi", "vj"], "left_anti"), "front")
        seen = seen.unionByName(front)
    return seen.join(right.select(F.col("v").alias("vj")), "vj", "left_semi").select("vi", "vj").distinct()


def directed_reach(g: DataGraph, label_i: str, label_j: str) -> DataFrame:
    """(vi, vj): a non-empty path from one label class to another; edges lead from the smaller to the larger id."""
    up = replace(g, adj=g.adj.where("src < dst"), directed=True)
    return reach(up, g.candidates(label_i), g.candidates(label_j), Store(g.spark))


def similarity(spark: SparkSession, sf_dir: str, seeds: dict[int, int]) -> DataFrame:
    """(q, v, score): cosines of all vectors with the seed vector of each pattern vertex."""
    rows = table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda p, q: p * q), F.lit(0.0), lambda s, p: s + p)
    given = rows.where(F.col("vec_id").isin(*seeds.values())).collect()  # a vector for each pattern vertex
    by_id = {r["vec_id"]: r["x"] for r in given}
    seed = F.array(*[F.struct(F.lit(q).alias("q"), F.array(*[F.lit(float(t)) for t in by_id[i]]).alias("y")) for q, i in seeds.items()])
    dealt = rows.select(F.col("vec_id").alias("v"), "x", F.explode(seed).alias("seed")).select("v", "x", "seed.q", "seed.y")
    return dealt.select("q", "v", (dot("x", "y") / (F.sqrt(dot("x", "x")) * F.sqrt(dot("y", "y")))).alias("score"))


def bounded_similar(spark: SparkSession, sf_dir: str, pattern: Pattern, seeds: dict[int, int], least: float = 0.15, alike: float = 0.3) -> DataFrame:
    """Bounded matches on the graph of alike vectors whose candidates are those near a seed vector of each pattern vertex.

    Where no bound exceeds two, the pairs come from the vectors themselves, and the graph is not built.
    """
    sim = similarity(spark, sf_dir, seeds).where(F.col("score") >= least)
    if any(x.upper > 2 for x in pattern.edges):
        return match(spark, sf_dir, "vecnn", pattern, candidates={q: sim.where(F.col("q") == q).select("v") for q in pattern.labels})
    pattern.check()
    store, vectors = Store(spark), table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").alias("x"))
    near = store.save(sim.select("q", "v").distinct(), "given", totals={f"n{q}": F.count(F.when(F.col("q") == q, 1)) for q in pattern.labels})
    level, total = {q: near.where(F.col("q") == q).select("v") for q in pattern.labels}, vectors.count()
    pairs = {}
    for x in pattern.edges:
        sizes = near.totals[f"n{x.qi}"], near.totals[f"n{x.qj}"]
        pairs[x.e] = store.save(alike_within(vectors, level[x.qi], level[x.qj], x.upper, alike, total, sizes), f"edge-{x.e}")
    counts, held = {e: rows.rows for e, rows in pairs.items()}, {q: near.totals[f"n{q}"] for q in pattern.labels}
    rows = matches(pattern, pairs, order_by_pairs(pattern, counts), lambda q: level[q], counts=counts, sizes=held)
    for a in pattern.labels:
        for b in pattern.labels:
            if a < b and pattern.labels[a] != pattern.labels[b]:
                rows = rows.where(F.col(f"q{a}") != F.col(f"q{b}"))
    return rows


def label_neighbourhoods(g: DataGraph, k: int) -> DataFrame:
    """(v, label): labels within k hops of each vertex; as a candidate filter it costs more than it saves."""
    reach = g.adj.select(F.col("src").alias("v"), F.col("dst").alias("w"))
    front = reach
    for _ in range(k - 1):
        front = front.join(g.adj, F.col("w") == F.col("src")).select("v", F.col("dst").alias("w")).distinct()
        reach = reach.unionByName(front)
    return reach.where("v <> w").join(g.vertices.select(F.col("v").alias("w"), "label"), "w").select("v", "label").distinct()


def k_label_filter(g: DataGraph, level: DataFrame, wanted: set[str], k: int) -> DataFrame:
    """Candidates (v) that have all wanted labels within k hops."""
    own = label_neighbourhoods(g, k).where(F.col("label").isin(*wanted)).join(level, "v", "left_semi")
    return own.groupBy("v").agg(F.countDistinct("label").alias("n")).where(F.col("n") == len(wanted)).select("v")
