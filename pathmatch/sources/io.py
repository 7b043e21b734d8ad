"""Edge lists in other formats, and a Python data source for them."""

from __future__ import annotations

import glob
import os
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceWriter, InputPartition, WriterCommitMessage

from ..store import Store
from .graphs import graph

EDGES = "src bigint, dst bigint"


class EdgeListReader(DataSourceReader):
    """A task for each text file of blank-separated pairs; lines that start with # are remarks."""

    def __init__(self, options: dict):
        self.path = options["path"].removeprefix("file://").removeprefix("file:")

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(p) for p in sorted(glob.glob(os.path.join(self.path, "*.edges")) if os.path.isdir(self.path) else [self.path])]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        with open(partition.value) as f:
            for line in f:
                if line.strip() and not line.startswith("#"):
                    a, b, *_ = line.split()
                    yield int(a), int(b)


class EdgeListWriter(DataSourceWriter):
    """A file for each task, named by it."""

    def __init__(self, options: dict):
        self.path = options["path"].removeprefix("file://").removeprefix("file:")

    def write(self, rows: Iterator) -> WriterCommitMessage:
        from pyspark import TaskContext

        os.makedirs(self.path, exist_ok=True)
        task = TaskContext.get()
        part = os.path.join(self.path, f"part-{task.partitionId():05d}")
        with open(f"{part}.tmp", "w") as f:
            for row in rows:
                f.write(f"{row[0]} {row[1]}\n")
        os.replace(f"{part}.tmp", f"{part}.edges")
        return WriterCommitMessage()


class EdgeListSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "edgelist"

    def schema(self) -> str:
        return EDGES

    def reader(self, schema) -> DataSourceReader:
        return EdgeListReader(self.options)

    def writer(self, schema, overwrite: bool) -> DataSourceWriter:
        return EdgeListWriter(self.options)


def _round_trip(fmt: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = graph(spark, sf_dir, "copurchase").edges().select("src", "dst")
        path = f"{Store(spark).root}-{fmt}"
        if fmt == "edgelist":
            spark.dataSource.register(EdgeListSource)
            rows.write.format(fmt).mode("append").save(path)
            return spark.read.format(fmt).load(path)
        if fmt == "bucketed":
            rows.write.bucketBy(8, "src").sortBy("src", "dst").mode("overwrite").option("path", path).saveAsTable("pathmatch_edges")
            return spark.table("pathmatch_edges")
        rows.write.format(fmt).mode("overwrite").save(path)
        return spark.read.schema(EDGES).format(fmt).load(path)

    return run


def _by_label(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vertices partitioned by label, of which the scan of one class reads one folder."""
    stored = Store(spark).save(graph(spark, sf_dir, "copurchase").vertices, "by-label", partition_by="label")
    return stored.where("label = 'N7'").select("v", "label")


def _sql() -> str:
    from ..plans.oracles import graph_ctes

    return f"WITH {graph_ctes('copurchase')} SELECT src, dst FROM adj WHERE src < dst"


IO_CASES = {f"io_{f}": (_round_trip(f), _sql()) for f in ("csv", "json", "orc", "parquet", "bucketed")}
IO_CASES["io_partitioned"] = (_by_label, "SELECT c_custkey AS v, 'N7' AS label FROM customer WHERE c_nationkey = 7")
