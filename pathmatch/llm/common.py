"""Helpers shared by the operators: scratch tables, size-checked broadcasts, distributed ranks."""

from __future__ import annotations

import atexit
import sys
import tempfile
import types
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: A side of a join is broadcast only if it was counted and holds at most so many bytes.
BROADCAST_BYTES = 8 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def worker_cache() -> dict:
    """A dict that lives as long as the Python process, also across tasks of a reused worker."""
    return sys.modules.setdefault("_pathmatch_worker_cache", types.ModuleType("cache")).__dict__


def forget() -> None:
    """Gives back what an earlier operator keeps in this worker process."""
    kept = worker_cache()
    for name in [k for k in kept if not k.startswith("__")]:
        del kept[name]


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; where none is set, a temporary one in local mode, an error on a cluster."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        found = tempfile.mkdtemp(prefix="pathmatch-")
        spark.conf.set("spark.checkpoint.dir", found)
    return found


class Scratch:
    """Tables written to the shared folder, which cut lineage and survive lost executors.

    ``drop`` removes those that no later step reads; the others go when the driver ends.
    """

    def __init__(self, spark: SparkSession):
        self.spark, self.root = spark, f"{shared_dir(spark)}/pathmatch-{uuid.uuid4().hex}"
        atexit.register(self.close)

    def save(self, df: DataFrame, name: str) -> DataFrame:
        path = f"{self.root}/{name}"
        df.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, *names: str) -> None:
        for name in names:
            self._delete(f"{self.root}/{name}")

    def close(self) -> None:
        if self.spark.sparkContext._jsc is not None:
            self._delete(self.root)

    def _delete(self, path: str) -> None:
        jvm = self.spark.sparkContext._jvm
        where = jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def bounded(df: DataFrame, row_bytes: int, limit: int = BROADCAST_BYTES) -> DataFrame:
    """Marks a written table for broadcast if its counted rows fit the limit; else both sides are shuffled."""
    return F.broadcast(df) if df.count() * row_bytes <= limit else df.hint("merge")


def utf8_size(text: str | Column) -> Column:
    return F.coalesce(F.octet_length(text), F.lit(0)).cast("long")


def uniform(*cols: Column) -> Column:
    """A repeatable number in [0, 1) from the values of the columns."""
    return F.shiftrightunsigned(F.xxhash64(*cols), 11) / F.lit(float(1 << 53))


def range_of(value: Column, bounds: list) -> Column:
    """How many of the ascending bounds are <= value: a binary search inside the JVM."""
    if not bounds:
        return F.lit(0)
    n = len(bounds)
    array = F.array(*[F.lit(b) for b in bounds]) if n <= 64 else F.from_json(F.lit(str(list(bounds))), "array<bigint>")
    steps = F.sequence(F.lit(1), F.lit(n.bit_length()))

    def halve(state: Column, _: Column) -> Column:
        low, high = state["low"], state["high"]
        mid = F.shiftright(low + high, 1)
        right = (low < high) & (F.get(array, F.least(mid, F.lit(n - 1))) <= value)
        return F.struct(F.when(right, mid + 1).otherwise(low).alias("low"), F.when(right | (low >= high), high).otherwise(mid).alias("high"))

    return F.aggregate(steps, F.struct(F.lit(0).alias("low"), F.lit(n).alias("high")), halve, lambda s: s["low"])


def hash_block(order: Column, bits: int) -> Column:
    """The top bits of a 64-bit hash: blocks of near equal size whatever the values are."""
    return F.shiftrightunsigned(order, 64 - bits) if bits else F.lit(0).cast("long")


def block_bits(rows: int, per_block: int) -> int:
    return max(0, min(24, (max(1, rows) // per_block).bit_length()))


def running_sums(df: DataFrame, group: list[str], block: str, order: list, sums: dict[str, str]) -> DataFrame:
    """Exclusive running sums of columns within each group, in the order (block, order...).

    Blocks are ranked apart and then moved by the totals of those before, so that a group
    that holds most rows is still split over many tasks.  sums: new column -> summed column.
    """
    inside = Window.partitionBy(*group, block).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    rows = df.withColumns({new: F.coalesce(F.sum(old).over(inside), F.lit(0)) for new, old in sums.items()})
    before = Window.partitionBy(*group).orderBy(block).rowsBetween(Window.unboundedPreceding, -1)
    totals = df.groupBy(*group, block).agg(*[F.sum(old).alias(f"_sum_{new}") for new, old in sums.items()])
    bases = totals.select(*[F.col(g).alias(f"_{g}") for g in group], F.col(block).alias("_block"), *[F.coalesce(F.sum(f"_sum_{new}").over(before), F.lit(0)).alias(f"_base_{new}") for new in sums]) if group else totals.select(F.col(block).alias("_block"), *[F.coalesce(F.sum(f"_sum_{new}").over(Window.orderBy(block).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias(f"_base_{new}") for new in sums])
    same = [F.col(g).eqNullSafe(F.col(f"_{g}")) for g in group] + [F.col(block) == F.col("_block")]
    on = same[0]
    for more in same[1:]:
        on = on & more
    joined = rows.join(bases, on)
    return joined.withColumns({new: F.col(new) + F.col(f"_base_{new}") for new in sums}).drop("_block", *[f"_{g}" for g in group], *[f"_base_{new}" for new in sums])
