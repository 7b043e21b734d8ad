"""Exact histogram of encoded lengths, which answers totals for every context limit."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, running_sums
from .tokens import default_path, tokenizer

#: Lengths of one block when sums run over the histogram.
BLOCK = 1024


def _lengths(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: Counter = Counter()
        encode = tokenizer(path).ids
        for batch in batches:
            counts.update(len(encode(text)) // 4 for text in batch.column(0).to_pylist())
        yield pa.RecordBatch.from_arrays([pa.array(list(counts), pa.int64()), pa.array(list(counts.values()), pa.int64())], names=["length", "documents"])

    return run


def length_histogram(docs: DataFrame, path: str | None = None) -> DataFrame:
    """length, documents: how many whole texts encode to so many ids.  Null and empty texts have length 0."""
    found = docs.select("text").mapInArrow(_lengths(path or default_path()), "length long, documents long")
    return found.groupBy("length").agg(F.sum("documents").alias("documents"))


def context_totals(docs: DataFrame, path: str | None = None) -> DataFrame:
    """For each length that occurs: documents and tokens of it, those of at least it, and
    truncated_tokens, the tokens left if every document is cut to it; share_at_most is the
    share of documents of at most that length, from which quantiles are read.
    """
    scratch = Scratch(docs.sparkSession)
    rows = scratch.save(length_histogram(docs, path).withColumn("tokens", F.col("length") * F.col("documents")).withColumn("block", F.floor(F.col("length") / BLOCK)), "histogram")
    total, tokens = rows.agg(F.coalesce(F.sum("documents"), F.lit(0)), F.coalesce(F.sum("tokens"), F.lit(0))).first()
    line = running_sums(rows, [], "block", ["length"], {"shorter": "documents", "shorter_tokens": "tokens"})
    more = F.lit(total) - F.col("shorter")
    return line.select("length", "documents", "tokens", more.alias("documents_at_least"), (F.lit(tokens) - F.col("shorter_tokens")).alias("tokens_at_least"), (F.col("shorter_tokens") + F.col("length") * more).alias("truncated_tokens"), F.round((F.col("shorter") + F.col("documents")) / F.lit(max(1, total)), 9).alias("share_at_most"))


def truncated_total(totals: DataFrame, limit: int) -> int:
    """Tokens left if every document is cut to `limit`, whether or not that length occurs."""
    short = totals.where(F.col("length") <= limit).agg(F.coalesce(F.sum("tokens"), F.lit(0)), F.coalesce(F.sum("documents"), F.lit(0))).first()
    every = totals.agg(F.coalesce(F.sum("documents"), F.lit(0))).first()[0]
    return short[0] + limit * (every - short[1])


def length_quantile(totals: DataFrame, q: float) -> int | None:
    """The least length that at least the share q of all documents doesn't exceed."""
    return totals.where(F.col("share_at_most") >= q - 1e-9).agg(F.min("length")).first()[0]
