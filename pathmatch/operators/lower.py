"""Lower bounds: one concrete simple path of allowed length for each matched pair."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import Pattern, PatternEdge
from ..sources.graphs import DataGraph
from ..store import BROADCAST_ROWS, Store
from .distance import ball
from .enumerate import dealt


def search_paths(requests: DataFrame, graph: DataGraph, upper: int) -> DataFrame:
    """(vi, vj, lower, upper, path, len) of requests (vi, vj, lower, upper): the shortest simple path
    of lower..upper edges, among equals the least array.

    All requests are searched together.  Paths grow by one edge in each round, which is
    written; a state lives on only if its target can still be reached in the edges that are
    left, and a request leaves as soon as it has a path.  upper: the largest bound.
    """
    store, key = Store(graph.spark), ["vi", "vj", "lower", "upper"]
    asked = store.save(requests.select(*key).distinct(), "asked")
    near = ball(graph, asked.select(F.col("vj").alias("v")).distinct(), upper - 1).select(F.col("s").alias("vj"), F.col("v").alias("head"), F.col("d").alias("left"))
    near = store.save(near, "near") if upper > 1 else near
    state, solved = asked.select(*key, F.col("vi").alias("head"), F.array("vi").alias("path")), None
    for step in range(1, upper + 1):
        here = state.where(F.col("upper") >= step).withColumnRenamed("head", "src")
        grown = graph.through(here, graph.adj, "src", "dst").where(~F.array_contains("path", F.col("dst")))
        done = (F.col("dst") == F.col("vj")) & (F.lit(step) >= F.col("lower"))
        grown = grown.select(*key, F.col("dst").alias("head"), F.array_append("path", F.col("dst")).alias("path"), done.alias("done")).where("done or head <> vj")
        if step < upper:
            grown = grown.join(near, ["vj", "head"], "left").where(F.col("done") | (F.col("left") <= F.col("upper") - step)).drop("left")
        grown = store.save(grown.where("done" if step == upper else "true"), f"grown-{step}", totals={"hits": F.count(F.when(F.col("done"), 1))})
        if grown.totals["hits"]:
            hits = grown.where("done").groupBy(*key).agg(F.min("path").alias("path")).withColumn("len", F.lit(step))
            solved = hits if solved is None else solved.unionByName(hits)
            state = grown.where("not done").join(hits.select(*key), key, "left_anti")
        else:
            state = grown
        state = state.select(*key, "head", "path")
        if not grown.rows:
            break
    return solved if solved is not None else graph.spark.createDataFrame([], "vi long, vj long, lower int, upper int, path array<bigint>, len int")


def find_paths(pairs: DataFrame, graph: DataGraph, lower: int, upper: int) -> DataFrame:
    """(vi, vj, path, len): the shortest simple path of lower..upper edges, among equals the least array."""
    found = search_paths(pairs.select("vi", "vj", F.lit(lower).alias("lower"), F.lit(upper).alias("upper")), graph, upper)
    return found.select("vi", "vj", "path", "len")


def shortest_paths(pairs: DataFrame, graph: DataGraph, upper: int) -> DataFrame:
    """(vi, vj, path, len) of one shortest path within upper edges."""
    return find_paths(pairs, graph, 1, upper)


def _requests(rows: DataFrame, edges: list[PatternEdge], keep: list[str]) -> DataFrame:
    """(keep..., e, vi, vj, lower, upper): the ends of each edge in each row."""
    ends = F.array(*[F.struct(F.lit(x.e).alias("e"), F.col(f"q{x.qi}").alias("vi"), F.col(f"q{x.qj}").alias("vj"), F.lit(x.lower).alias("lower"), F.lit(x.upper).alias("upper")) for x in edges])
    return rows.select(*keep, F.explode(ends).alias("x")).select(*keep, "x.*")


def explain(rows: DataFrame, pattern: Pattern, graph: DataGraph, show_all: bool = True) -> DataFrame:
    """match_id, e, path, len of the opened matches (match_id, q1, ...) that satisfy every bound.

    Only edges with lower > 1 can fail; the others get a shortest path to be shown, or, with
    show_all = False, are not searched at all.  A match goes if any edge has no path.  All
    edges of all opened matches go through one search.
    """
    edges = [x for x in pattern.edges if show_all or x.lower > 1]
    if not edges:
        return graph.spark.createDataFrame([], "match_id long, e int, path array<bigint>, len int")
    store = Store(graph.spark)
    asked = store.save(_requests(rows, edges, ["match_id"]), "opened")
    paths = search_paths(asked, graph, max(x.upper for x in edges))
    found = store.save(asked.join(paths, ["vi", "vj", "lower", "upper"]).select("match_id", "e", "path", "len"), "explained")
    whole = found.groupBy("match_id").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == len(edges)).select("match_id")
    return found.join(whole, "match_id", "left_semi")


def lower_filter(rows: DataFrame, pattern: Pattern, graph: DataGraph) -> DataFrame:
    """Matches all of whose edges have a path of allowed length; edges with lower = 1 are not looked at."""
    edges, columns = [x for x in pattern.edges if x.lower > 1], rows.columns
    if not edges:
        return rows
    rows = Store(graph.spark).save(rows, "matches")
    good = search_paths(_requests(rows, edges, []).distinct(), graph, max(x.upper for x in edges))
    good = Store(graph.spark).save(good.select("vi", "vj", "lower", "upper"), "good")
    for x in edges:
        own = good.where((F.col("lower") == x.lower) & (F.col("upper") == x.upper))
        rows = rows.join(own.select(F.col("vi").alias(f"q{x.qi}"), F.col("vj").alias(f"q{x.qj}")), [f"q{x.qi}", f"q{x.qj}"], "left_semi")
    return rows.select(columns)


def first_rows(rows: DataFrame, n: int, skip: int = 0) -> DataFrame:
    """A page of matches in the order of their columns, numbered from skip: (match_id, q1, ...)."""
    page = rows.orderBy(*rows.columns).offset(skip).limit(n)  # n rows, so one task may number them
    return page.selectExpr(f"row_number() over (order by {', '.join(rows.columns)}) - 1 + {skip} as match_id", *rows.columns)


def region(match: dict[int, int], graph: DataGraph, hops: int = 1) -> DataFrame:
    """(src, dst), src < dst: the edges among everything within hops of a match's vertices."""
    start = graph.spark.createDataFrame([(v,) for v in match.values()], "v long")
    inside = ball(graph, start, hops).select("v").distinct()
    return graph.edges().join(inside.select(F.col("v").alias("src")), "src", "left_semi").join(inside.select(F.col("v").alias("dst")), "dst", "left_semi").select("src", "dst")


#: Pairs that walks of two edges through one middle vertex make, from which they are made apart, without a shuffle; at most so many middles.
BUSY_PAIRS, MOST_BUSY = 100_000, 62
#: Salts of a join on a busy middle whose smaller side is too large to be broadcast.
SALTS = 64


def _busy(near: DataFrame, far: DataFrame, store: Store) -> DataFrame:
    """(x, n): numbered middles through which very many walks of two edges lead; totals: how many walks."""
    a, b = near.groupBy("x").agg(F.count(F.lit(1)).alias("a")), far.groupBy(F.col("y").alias("x")).agg(F.count(F.lit(1)).alias("b"))
    found = a.join(b, "x").withColumn("walks", F.col("a") * F.col("b")).where(F.col("walks") > BUSY_PAIRS).orderBy(F.desc("walks"), "x").limit(MOST_BUSY)
    return store.save(found.select("x", (F.row_number().over(Window.orderBy(F.desc("walks"), "x")) - 1).alias("n"), "walks"), "busy", totals={"walks": F.sum("walks")})


def _at_busy(rows: DataFrame, v: str, x: str, busy: DataFrame, store: Store, mask: str) -> DataFrame:
    """(v, mask): as bits, the busy middles next to each vertex that has any."""
    met = rows.join(F.broadcast(busy.select(F.col("x").alias(x), "n")), x)
    return store.save(met.groupBy(v).agg(F.bit_or(F.expr("shiftleft(1L, n)")).alias(mask)), f"at-busy-{v}")


def _through_busy(left: DataFrame, right: DataFrame, walks: float) -> DataFrame:
    """(vi, vj) next to one busy middle, each pair once: at the first middle that both have.  left: (vi, mi), right: (vj, mj)."""
    own = lambda rows, mask: rows.withColumn("n", F.explode(F.filter(F.sequence(F.lit(0), F.lit(MOST_BUSY - 1)), lambda i: F.getbit(mask, i) == 1)))
    many, few = (own(left, "mi"), own(right, "mj")) if left.rows > right.rows else (own(right, "mj"), own(left, "mi"))
    if min(left.rows, right.rows) <= BROADCAST_ROWS:
        pairs = dealt(many, max(left.rows, right.rows), walks, ["n"]).join(F.broadcast(few), "n")
    else:
        salt = F.pmod(F.xxhash64(many.columns[0]), F.lit(SALTS)).cast("int")
        pairs = many.withColumn("salt", salt).join(few.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)))), ["n", "salt"])
    return pairs.where("vi <> vj and mi & mj & (shiftleft(1L, n) - 1) = 0").select("vi", "vj")


def detour_lengths(left: DataFrame, right: DataFrame, graph: DataGraph, lower: int, upper: int) -> DataFrame:
    """(vi, vj, len): the least length from lower to upper (at most 3) of a simple path between two candidates.

    No path is kept.  Pairs that two edges join through a busy middle are made apart, each once.  A walk of two edges is simple if its ends differ; one of three also
    needs that neither end comes back, and its middle edge only joins neighbours of both sides.
    """
    if not 1 <= lower <= upper <= 3:
        raise ValueError("lengths from 1 to 3")
    near = left.join(graph.adj, F.col("v") == F.col("src")).select(F.col("src").alias("vi"), F.col("dst").alias("x"))
    far = right.join(graph.adj, F.col("v") == F.col("src")).select(F.col("src").alias("vj"), F.col("dst").alias("y"))
    found, busy = [], None
    if lower == 2:
        store = Store(graph.spark)
        busy = _busy(near, far, store)
        if busy.rows:
            mi, mj = _at_busy(near, "vi", "x", busy, store, "mi"), _at_busy(far, "vj", "y", busy, store, "mj")
    if lower == 1:
        found.append(near.join(right.select(F.col("v").alias("x")), "x", "left_semi").select("vi", F.col("x").alias("vj"), F.lit(1).alias("len")))
    if lower <= 2 <= upper:
        rest = near.join(F.broadcast(busy.select("x")), "x", "left_anti").select("vi", "x") if busy is not None and busy.rows else near
        found.append(graph.through(rest, far.withColumnRenamed("y", "x"), "x", "vj").select("vi", "vj", F.lit(2).alias("len")))
    if upper == 3:
        inner = graph.adj.select(F.col("src").alias("x"), F.col("dst").alias("y"))
        inner = inner.join(near.select("x").distinct(), "x", "left_semi").join(far.select("y").distinct(), "y", "left_semi")
        walk = graph.through(graph.through(near, inner, "x", "y"), far, "y", "vj").where("vi <> y and x <> vj")
        found.append(walk.select("vi", "vj", F.lit(3).alias("len")))
    out = found[0]
    for more in found[1:]:
        out = out.unionByName(more)
    out = out.where("vi <> vj")
    if busy is None or not busy.rows:
        return out.groupBy("vi", "vj").agg(F.min("len").alias("len"))
    apart = out.join(mi, "vi", "left").join(mj, "vj", "left").where("coalesce(mi, 0L) & coalesce(mj, 0L) = 0")
    near_two = _through_busy(mi, mj, busy.totals["walks"]).select("vi", "vj", F.lit(2).alias("len"))
    return near_two.unionByName(apart.groupBy("vi", "vj").agg(F.min("len").alias("len")))
