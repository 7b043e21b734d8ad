"""Tables written to the folder that driver and executors share: they cut lineage and outlive executors."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

#: A counted table is broadcast only up to so many rows of two or three numbers.
BROADCAST_ROWS = 500_000


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session; where it is unset, a temporary folder on one machine, an error on a cluster."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        base = tempfile.mkdtemp(prefix="pathmatch-")
        spark.conf.set("spark.checkpoint.dir", base)
    return base


class Store:
    def __init__(self, spark: SparkSession):
        self.spark, self.root, self.n = spark, f"{shared_folder(spark)}/graph-{uuid.uuid4().hex}", 0
        atexit.register(self.close)

    def save(self, df: DataFrame, name: str = "t", partition_by: str | None = None, totals: dict[str, Column] | None = None) -> DataFrame:
        """Writes df and reads it back.  ``rows`` and ``totals`` (aggregates by name) come with the write, without a job."""
        self.n += 1
        path = f"{self.root}/{self.n:04d}-{name}"
        seen = Observation()
        counted = df.observe(seen, F.count(F.lit(1)).alias("rows"), *[c.alias(k) for k, c in (totals or {}).items()])
        writer = counted.write.partitionBy(partition_by) if partition_by else counted.write
        writer.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        found = seen.get
        out.stored_at, out.rows, out.totals = path, found["rows"], {k: found[k] for k in totals or {}}
        return out

    def drop(self, df: DataFrame | None) -> None:
        if getattr(df, "stored_at", None):
            self._delete(df.stored_at)

    def close(self) -> None:
        if self.spark.sparkContext._jsc is not None:
            self._delete(self.root)

    def _delete(self, path: str) -> None:
        where = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def numbered(df: DataFrame, order: list, store: Store, number: str = "nth") -> DataFrame:
    """df with the place of each row, from 0, in a total order of columns.

    Rows are range-partitioned and written with their partition; partitions are numbered
    apart and moved by the sizes of those before, so no task sees the whole table.
    """
    parts = store.save(df.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()), "ranges")
    sizes = sorted((r[0], r[1]) for r in parts.groupBy("_part").agg(F.count(F.lit(1))).collect())  # a row for each partition
    bases, so_far = [], 0
    for part, n in sizes:
        bases.append((part, so_far))
        so_far += n
    bases = F.broadcast(df.sparkSession.createDataFrame(bases, "_part int, _base long"))
    inside = F.row_number().over(Window.partitionBy("_part").orderBy(*order)) - 1
    return parts.join(bases, "_part").withColumn(number, inside + F.col("_base")).drop("_part", "_base")
