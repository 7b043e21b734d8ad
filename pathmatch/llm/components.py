"""Connected components of a link table, by contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch


def components(links: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """(node, root) of every node of links (a, b); root is the smallest node that it reaches.

    Each round hooks every node to its smallest neighbour, follows two hooks at once and
    renames the links' ends; a component at least halves, so rounds grow with the logarithm
    of the nodes.  Only the number of links left goes to the driver.
    """
    links = scratch.save(links.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), f"{name}-links-0")
    roots, n = None, 0
    while links.limit(1).count():
        both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
        hooks = both.groupBy("a").agg(F.min("b").alias("b")).select(F.col("a").alias("node"), F.least("a", "b").alias("up"))
        ups = hooks.select(F.col("node").alias("up"), F.col("up").alias("top"))
        hops = scratch.save(hooks.join(ups, "up").select("node", "top"), f"{name}-hops-{n}")
        left, right = hops.select(F.col("node").alias("a"), F.col("top").alias("x")), hops.select(F.col("node").alias("b"), F.col("top").alias("y"))
        moved = links.join(left, "a").join(right, "b").where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
        nxt = scratch.save(moved, f"{name}-links-{n + 1}")
        if roots is None:
            now = hops.select("node", F.col("top").alias("root"))
        else:
            now = roots.join(hops.withColumnRenamed("node", "root"), "root", "left").select("node", F.coalesce("top", "root").alias("root"))
            now = scratch.save(now, f"{name}-roots-{n}")
            scratch.drop(f"{name}-hops-{n}")
        scratch.drop(f"{name}-links-{n}", *([f"{name}-roots-{n - 1}", f"{name}-hops-0"] if n > 1 else []))
        links, roots, n = nxt, now, n + 1
    if roots is None:
        return links.select(F.col("a").alias("node"), F.col("b").alias("root"))
    return roots


def joined(roots: DataFrame, links: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """(node, root) when links (a, b) come to components that are known: only their roots are linked anew."""
    if not links.limit(1).count():
        return roots
    known = roots.select("node", "root")
    a = links.join(known.withColumnRenamed("node", "a").withColumnRenamed("root", "x"), "a", "left").withColumn("x", F.coalesce("x", "a"))
    both = a.join(known.withColumnRenamed("node", "b").withColumnRenamed("root", "y"), "b", "left").withColumn("y", F.coalesce("y", "b"))
    more = components(both.select(F.col("x").alias("a"), F.col("y").alias("b")), scratch, name)
    moved = known.join(more.select(F.col("node").alias("root"), F.col("root").alias("top")), "root", "left").select("node", F.coalesce("top", "root").alias("root"))
    fresh = more.join(known.select("node"), "node", "left_anti").select("node", "root")
    return scratch.save(moved.unionByName(fresh), f"{name}-joined")
