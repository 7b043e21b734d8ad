"""Shards of near equal bytes, by size-weighted sampled splitters over the record key."""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, range_of, uniform, utf8_size

#: Bytes that a stored record takes besides its text.
RECORD_BYTES = 16
#: Rows that one range should hold, and the most ranges that are cut (their table goes to the driver).
ROWS_PER_RANGE, MOST_RANGES = 4096, 16_384
#: Samples drawn for each range.
SAMPLES_PER_RANGE = 32
#: A record above this share of a shard is dealt out by itself; there are at most shards / share of them.
LARGE_SHARE = 0.05


def level(loads: list[float], total: float) -> float:
    """The height to which `total`, poured over the loads, fills the lowest of them."""
    rest, height = sorted(loads), 0.0
    for i, load in enumerate(rest):
        height = (total + sum(rest[: i + 1])) / (i + 1)
        if i + 1 == len(rest) or height <= rest[i + 1]:
            break
    return height


def least_loaded(sizes: list[int], shards: int) -> list[int]:
    """A shard for each size, largest first: the one with the least so far."""
    heap, out = [(0, s) for s in range(shards)], []
    for size in sizes:
        load, shard = heap[0]
        heapq.heapreplace(heap, (load + size, shard))
        out.append(shard)
    return out


def shard_documents(docs: DataFrame, shards: int = 40, key: str = "doc_id", carry: bool = False) -> DataFrame:
    """Puts every record into one of `shards` shards whose bytes are near equal.

    Size-weighted samples of the key give quantile boundaries; records are cut into ranges
    between them, and a range that came out overfull (a key that repeats, a cluster of long
    texts) is subdivided by a hash of the record.  Exact sums of the ranges then place each
    record on one line of bytes, which is cut into shards.  Records above LARGE_SHARE of a
    shard go first, largest first, to the shard with least, and the line fills what they
    leave, so shards differ by about that share, or by one record that is larger than
    a whole shard.

    Returns key, size, text_crc32, law, shard, slot, grown_shard.  A null text has only the
    record's own bytes and the checksum 0; null keys sort first; equal rows are separate
    records; other columns are ignored, or, with carry, come along as the struct "row"; no
    rows give no rows.
    """
    scratch = Scratch(docs.sparkSession)
    whole = [F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")] if carry else []
    row = ["row"] if carry else []
    tie = F.xxhash64(F.lit(7), F.col(key), F.col("text"))
    rows = scratch.save(docs.select(F.col(key).alias("key"), (utf8_size("text") + RECORD_BYTES).alias("size"), F.crc32(F.coalesce("text", F.lit(""))).alias("text_crc32"), tie.alias("tie"), *whole), "sizes")
    count, total = rows.agg(F.count(F.lit(1)), F.coalesce(F.sum("size"), F.lit(0))).first()
    if not count:
        return rows.select(F.col("key").alias(key), "size", "text_crc32", F.lit("bytes").alias("law"), F.lit(0).alias("shard"), F.lit(0).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"), *row)
    large_from = LARGE_SHARE * total / shards
    large, small = rows.where(F.col("size") > large_from), rows.where(F.col("size") <= large_from)

    ranges = max(1, min(MOST_RANGES, count // ROWS_PER_RANGE))
    position = F.coalesce("key", F.lit(-(1 << 63)))
    drawn = small.where(uniform(F.col("tie")) < F.col("size") * F.lit(ranges * SAMPLES_PER_RANGE / total))
    cuts = drawn.agg(F.percentile_approx(position, [i / ranges for i in range(1, ranges)] or [0.5], max(10_000, 8 * ranges))).first()[0] if ranges > 1 else []
    small = small.withColumn("range", range_of(position, sorted(set(cuts or []))))
    fill = {r[0]: r[1] for r in small.groupBy("range").agg(F.sum("size")).collect()}
    each = total / ranges
    parts = {r: -int(-b // each) for r, b in fill.items() if b > 2 * each}
    split = F.lit(1)
    if len(parts) > 64:
        split = F.coalesce(F.get(F.from_json(F.lit(str([parts.get(r, 1) for r in range(max(parts) + 1)])), "array<int>"), F.col("range")), F.lit(1))
    elif parts:
        split = F.coalesce(F.element_at(F.create_map(*[F.lit(x) for pair in parts.items() for x in pair]), F.col("range")), F.lit(1))
    small = scratch.save(small.withColumn("part", F.pmod(F.xxhash64(F.lit(3), "tie", "key"), split).cast("int")), "ranges")

    by_part = Window.orderBy("range", "part").rowsBetween(Window.unboundedPreceding, -1)
    bases = small.groupBy("range", "part").agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("rows")).select("range", "part", F.coalesce(F.sum("bytes").over(by_part), F.lit(0)).alias("bytes_before"), F.coalesce(F.sum("rows").over(by_part), F.lit(0)).alias("rows_before"))
    inside = Window.partitionBy("range", "part").orderBy("key", "tie", "size")
    line = small.withColumns({"at": F.sum("size").over(inside.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size"), "nth": F.row_number().over(inside) - 1})
    line = line.join(F.broadcast(scratch.save(bases, "bases")), ["range", "part"])  # at most 3 * MOST_RANGES rows

    nth = F.row_number().over(Window.orderBy(F.desc("size"), "key", "tie")) - 1  # at most shards / LARGE_SHARE rows
    sizes = [r[0] for r in large.select("size").orderBy(F.desc("size")).collect()]
    turns = F.from_json(F.lit(str(least_loaded(sizes, shards))), "array<int>")
    dealt = scratch.save(large.withColumn("shard", F.get(turns, nth)), "large")
    loads = {r[0]: float(r[1]) for r in dealt.groupBy("shard").agg(F.sum("size")).collect()}
    loads = [loads.get(s, 0.0) for s in range(shards)]
    light = total - sum(loads)
    height, bounds, so_far = level(loads, light), [], 0.0
    for load in loads[:-1]:
        so_far += max(0.0, height - load)
        bounds.append(round(so_far))
    middle = (F.col("bytes_before") + F.col("at") + F.col("size") / 2).cast("long")
    placed = line.withColumn("shard", range_of(middle, bounds).cast("int")).withColumn("nth", F.col("rows_before") + F.col("nth"))
    placed = scratch.save(placed.select("key", "size", "text_crc32", "shard", "nth", *row), "placed")
    firsts = placed.groupBy("shard").agg(F.min("nth").alias("first"), F.count(F.lit(1)).alias("used"))  # a row for each shard
    firsts = F.broadcast(firsts)
    light_slots = placed.join(firsts, "shard").select("key", "size", "text_crc32", "shard", (F.col("nth") - F.col("first")).cast("long").alias("slot"), *row)
    rank = F.row_number().over(Window.partitionBy("shard").orderBy(F.desc("size"), "key", "tie")) - 1
    heavy_slots = dealt.withColumn("rank", rank).join(firsts, "shard", "left").select("key", "size", "text_crc32", "shard", (F.col("rank") + F.coalesce("used", F.lit(0))).cast("long").alias("slot"), *row)
    both = light_slots.unionByName(heavy_slots)
    return both.select(F.col("key").alias(key), "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), *row)


def write_shards(docs: DataFrame, path: str, shards: int = 40, key: str = "doc_id") -> None:
    """Writes the records themselves, one folder for each shard: columns slot and record, a struct of the
    record's own columns, whatever their names.  Repeated rows have slots of their own."""
    placed = shard_documents(docs, shards, key, carry=True)
    placed.select("shard", "slot", F.col("row").alias("record")).write.partitionBy("shard").parquet(path)
