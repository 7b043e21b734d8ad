"""Sources mixed to target weights along a time-varying curriculum."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from .common import Scratch, block_bits, hash_block, running_sums, uniform
from .hashing import slices

#: Weights of the sources in code point order (null last), repeating.
WEIGHTS = (3.0, 1.0, 2.0)
#: Share of all words that the mix takes, and how often a source may be taken.
BUDGET, MOST_PASSES = 1.5, 2
#: Schedules of the sources, repeating: (time, weight) knots over training time 0 to 1, linear between.
SCHEDULES = (((0.0, 1.0), (1.0, 1.0)), ((0.0, 1.5), (0.5, 1.0), (1.0, 0.5)), ((0.0, 0.5), (0.5, 1.0), (1.0, 1.5)))
ROWS_PER_BLOCK = 512


def _count_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Appends the number of words of the column "text"."""
    blank = np.zeros(256, bool)
    blank[[9, 10, 11, 12, 13, 32]] = True
    for batch in batches:
        at = batch.schema.get_field_index("text")
        sizes = []
        for start, stop in slices(batch.column(at)):
            texts = batch.column(at).slice(start, stop - start).fill_null("").cast(pa.large_string())
            offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
            inside = ~blank[np.frombuffer(texts.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]]]
            begins = inside.copy()
            begins[1:] &= ~inside[:-1]
            edge = offsets - offsets[0]
            heads = edge[:-1][edge[:-1] < len(inside)]
            begins[heads] = inside[heads]
            total = np.concatenate([[0], np.cumsum(begins, dtype=np.int64)])
            sizes.append(total[edge[1:]] - total[edge[:-1]])
        counted = np.concatenate(sizes) if sizes else np.zeros(0, np.int64)
        yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(counted)], names=[*batch.schema.names, "size"])


def targets(sizes: dict, budget: float = BUDGET, most: float = MOST_PASSES, weights: tuple = WEIGHTS) -> dict:
    """Words to take of each source: by weight, at most `most` times its size, the excess reshared."""
    order = sorted((s for s in sizes if s is not None)) + [s for s in sizes if s is None]
    weight = {s: weights[i % len(weights)] for i, s in enumerate(order)}
    total, found, open_ = budget * sum(sizes.values()), {}, list(order)
    while open_:
        rest, share = total - sum(found.values()), sum(weight[s] for s in open_)
        over = [s for s in open_ if rest * weight[s] / share > most * sizes[s]]
        if not over:
            return found | {s: rest * weight[s] / share for s in open_}
        found |= {s: float(most * sizes[s]) for s in over}
        open_ = [s for s in open_ if s not in found]
    return found


def _time(part: Column, knots: tuple) -> Column:
    """The time by which a source has been asked for `part` of its words: its schedule, integrated and inverted."""
    area = [(b[0] - a[0]) * (a[1] + b[1]) / 2 for a, b in zip(knots, knots[1:], strict=False)]
    total, before, out = sum(area), 0.0, None
    for (t, w), (u, v), size in zip(knots, knots[1:], area, strict=False):
        need = part * total - before
        slope = (v - w) / (u - t)
        into = need / w if slope == 0 else (F.sqrt(F.greatest(F.lit(w * w) + 2 * slope * need, F.lit(0.0))) - w) / slope
        before += size
        here = F.least(F.lit(t) + into, F.lit(u))
        out = here if out is None else F.when(need > 0, here).otherwise(out)
    return out


def _position(turn: Column, schedules: tuple) -> Column:
    """Training time, 0 to 1, at which a source's schedule asks for the middle of a document in one
    pass over the source; null if the demand ends before."""
    asked = F.col("before") + turn * F.col("source_size") + F.col("size") / 2
    part = asked / F.greatest(F.col("target"), F.lit(1e-9))
    out = _time(part, schedules[0])
    for i, knots in enumerate(schedules[1:], 1):
        out = F.when(F.col("schedule") == i, _time(part, knots)).otherwise(out)
    return F.when(asked <= F.col("target"), out)


def _planned(rows: DataFrame, totals: DataFrame, budget: float, weights: tuple, schedules: tuple) -> DataFrame:
    """rows (…, source, size, order) with source_size, target and positions: the training times of the
    passes that take the document, in order."""
    found = {r[0]: (int(r[1]), r[2]) for r in totals.collect()}  # a row for each source
    goal = targets({s: n for s, (n, _) in found.items()}, budget, MOST_PASSES, weights)
    order = sorted(s for s in found if s is not None) + [s for s in found if s is None]
    plan = rows.sparkSession.createDataFrame([(s, found[s][0], float(goal[s]), i % len(schedules)) for i, s in enumerate(order)], "plan_source string, source_size long, target double, schedule int")
    bits = block_bits(max((n for _, n in found.values()), default=0), ROWS_PER_BLOCK)
    rows = rows.withColumn("block", hash_block(F.col("order"), bits))
    line = running_sums(rows, ["source"], "block", ["order", "doc_id", "size"], {"before": "size"})
    line = line.join(F.broadcast(plan), F.col("source").eqNullSafe(F.col("plan_source"))).drop("plan_source")
    turns = F.array(*[_position(F.lit(k), schedules) for k in range(MOST_PASSES)])
    return line.withColumn("positions", F.filter(turns, lambda p: p.isNotNull()))


def mixed_sizes(docs: DataFrame, budget: float = BUDGET, weights: tuple = WEIGHTS, schedules: tuple = SCHEDULES) -> DataFrame:
    """What the mix takes of each document: doc_id, source, size, source_size, target, taken, positions.

    A source's documents stand on a line in the order of a hash of their ids and texts, and
    the mix reads that line from its start, over and over.  The source's weight schedule,
    integrated over training time and scaled to its target, is the demand for its words; the
    demand, inverted at the words before a document's middle, is the document's position, 0
    to 1.  A document is taken once for each pass that the demand still reaches; rows are
    range-sorted by their first position, those that are not taken after all others.

    A null text has size 0; null sources are one source; repeated rows each stand on the
    line; no rows give no rows.
    """
    scratch = Scratch(docs.sparkSession)
    rows = docs.select("doc_id", "source", "text").mapInArrow(_count_words, "doc_id long, source string, text string, size long")
    rows = scratch.save(rows.withColumn("order", F.xxhash64(F.lit(17), "doc_id", "text")).drop("text"), "rows")
    totals = rows.groupBy("source").agg(F.sum("size"), F.count(F.lit(1)))
    line = _planned(rows, totals, budget, weights, schedules)
    at = F.coalesce(F.get("positions", F.lit(0)), F.lit(2.0) + uniform(F.col("order")))
    out = line.select("doc_id", "source", "size", "source_size", "target", (F.size("positions") * F.col("size")).cast("long").alias("taken"), "positions", at.alias("at"))
    return out.repartitionByRange("at", "doc_id").sortWithinPartitions("at", "doc_id").drop("at")


def mix(docs: DataFrame, budget: float = BUDGET, weights: tuple = WEIGHTS, schedules: tuple = SCHEDULES) -> DataFrame:
    """The documents of the mix, a row for each time one is taken, range-sorted over training time."""
    names, sizes = docs.columns, docs.select("source", "text").mapInArrow(_count_words, "source string, text string, size long")
    totals = sizes.groupBy("source").agg(F.sum("size"), F.count(F.lit(1)))
    plain = docs.select([F.col(f"`{c}`").alias("text" if c == "text" else f"c{i}") for i, c in enumerate(names)])
    counted = plain.mapInArrow(_count_words, StructType([*plain.schema.fields, StructField("size", LongType())]))
    own = {c: "text" if c == "text" else f"c{i}" for i, c in enumerate(names)}
    rows = counted.select(F.struct(*[F.col(own[c]).alias(c) for c in names]).alias("row"), F.col(own["doc_id"]).alias("doc_id"), F.col(own["source"]).alias("source"), "size", F.xxhash64(F.lit(17), F.col(own["doc_id"]), F.col("text")).alias("order"))
    line = _planned(rows, totals, budget, weights, schedules)
    placed = line.select("row", "doc_id", F.explode("positions").alias("at"))
    return placed.repartitionByRange("at").sortWithinPartitions("at", "doc_id").select("row.*")
