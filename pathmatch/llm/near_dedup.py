"""Near-duplicate documents: compressed MinHash registers, banding, exact confirmation.

A document's distinct shingles are cut by their hash into REGISTERS buckets.  A register
keeps of its bucket's smallest hash the number of leading zeros and the mantissa's top bits
(16 bits in all, 0 for an empty bucket).  BANDS runs of ROWS registers are the banding keys.
Two documents at the threshold t share a band key with probability 1 - (1 - t**ROWS)**BANDS,
for 0.8 all but 4e-8.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, bounded
from .components import components, joined
from .hashing import Words, mix, slices

ROWS, BANDS = 7, 73
REGISTERS, MANTISSA = ROWS * BANDS, 10
#: Registers that agree by chance: two mantissas of so many bits within the likely zero counts.
CHANCE = 2.0 ** -(MANTISSA + 1)
#: Standard errors below the threshold from which a pair is still confirmed exactly.
ERRORS = 5.0
#: Most members, and bytes of shingle sets, of one block of a bucket that is compared in a task.
BLOCK_ROWS, BLOCK_BYTES = 1024, 16 << 20
#: The same where only registers are compared, some 1 KB each.
SKETCH_ROWS = 4096
#: Buckets with one smallest component are merged up to so many members, beyond it up to so many times their pairs.
UNION_ROWS, UNION_COST = 1024, 4


def registers(sets: np.ndarray, owner: np.ndarray, rows: int) -> np.ndarray:
    """uint16 registers (rows, REGISTERS) of ascending distinct shingle hashes, each of its owner."""
    high = sets >> np.uint64(32)
    scaled = high * np.uint64(REGISTERS)
    bucket, rest = scaled >> np.uint64(32), scaled & np.uint64(0xFFFFFFFF)
    slot = owner * REGISTERS + bucket.astype(np.int64)
    first = np.ones(len(slot), bool)
    first[1:] = slot[1:] != slot[:-1]
    slot, rest = slot[first], rest[first]
    _, bits = np.frexp(rest.astype(np.float64))
    zeros = (32 - bits).astype(np.uint64)
    mantissa = ((rest << (zeros + np.uint64(1))) & np.uint64(0xFFFFFFFF)) >> np.uint64(32 - MANTISSA)
    out = np.zeros(rows * REGISTERS, np.uint16)
    out[slot] = ((zeros << np.uint64(MANTISSA)) | mantissa).astype(np.uint16) + np.uint16(1)
    return out.reshape(rows, REGISTERS)


def filled(table: np.ndarray) -> np.ndarray:
    """Registers whose empty ones borrow from others, so that all agree with the chance of the Jaccard.

    An empty register takes the first filled one in an order of its own, the same for every
    document; without that, bands of short documents would hold one shingle and agree often.
    """
    order = np.random.default_rng(977).random((REGISTERS, REGISTERS)).argsort(axis=1)
    out = table.copy()
    row, column = np.nonzero((table == 0) & table.any(axis=1)[:, None])
    for t in range(REGISTERS):
        if not len(row):
            break
        found = table[row, order[column, t]]
        hit = found > 0
        out[row[hit], column[hit]] = found[hit]
        row, column = row[~hit], column[~hit]
    return out


def band_keys(table: np.ndarray) -> np.ndarray:
    """int64 keys (rows, BANDS); 0 for documents without shingles."""
    keys = np.zeros((len(table), BANDS), np.uint64)
    parts = filled(table).reshape(len(table), BANDS, ROWS).astype(np.uint64)
    for j in range(ROWS):
        keys = mix(keys * np.uint64(0x9E3779B97F4A7C15) + parts[:, :, j] + np.uint64(1))
    keys = mix(keys + np.arange(1, BANDS + 1, dtype=np.uint64))
    keys[keys == 0] = 1
    keys[~table.any(axis=1)] = 0
    return keys.view(np.int64)


def jaccard_estimate(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Share of agreeing registers among those that either fills, freed of agreement by chance."""
    filled = (a > 0) | (b > 0)
    same = ((a == b) & filled).sum(axis=-1)
    used = np.maximum(1, filled.sum(axis=-1))
    return np.clip((same / used - CHANCE) / (1 - CHANCE), 0, 1)


def shingle_sets(column: pa.Array, words: int) -> Iterator[tuple[int, int, list[np.ndarray]]]:
    """(start, stop, ascending distinct shingle hashes of each text), slice by slice.

    Words are lower-cased in A-Z.  A text with fewer words than a shingle has all of them
    as its one shingle; without words it has none.
    """
    for start, stop in slices(column):
        w = Words(column.slice(start, stop - start), lower=True)
        full, out = w.windows(words), []
        for first, count in zip(w.first.tolist(), w.count.tolist(), strict=True):
            if count >= words:
                out.append(np.unique(full[first : first + count - words + 1]))
            elif count:
                short = np.uint64(count)
                for h in w.hash[first : first + count]:
                    short = mix(np.array([short ^ h], np.uint64))[0]
                out.append(np.array([short], np.uint64))
            else:
                out.append(np.zeros(0, np.uint64))
        yield start, stop, out


def _sketch(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for batch in batches:
            ids, texts = batch.column(0), batch.column(1)
            for start, stop, sets in shingle_sets(texts, words):
                sizes = np.array([len(s) for s in sets], np.int64)
                flat = np.concatenate(sets) if len(sets) else np.zeros(0, np.uint64)
                table = registers(flat, np.repeat(np.arange(len(sets)), sizes), len(sets))
                digests = [xxhash.xxh3_128_intdigest(s.tobytes()) for s in sets]
                low = np.array([d & 0xFFFFFFFFFFFFFFFF for d in digests], np.uint64).view(np.int64)
                high = np.array([d >> 64 for d in digests], np.uint64).view(np.int64)
                raw = pa.array([row.tobytes() for row in table], pa.binary())
                yield pa.RecordBatch.from_arrays([ids.slice(start, stop - start), pa.array(sizes), pa.array(high), pa.array(low), raw], names=["doc_id", "n_shingles", "high", "low", "registers"])

    return run


def _explode_bands(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for start in range(0, batch.num_rows, 512):
            part = batch.slice(start, 512)
            table = np.frombuffer(b"".join(part.column(1).to_pylist()), np.uint16).reshape(part.num_rows, REGISTERS)
            keys = band_keys(table)
            used = keys != 0
            node = np.repeat(part.column(0).to_numpy(), used.sum(axis=1))
            yield pa.RecordBatch.from_arrays([pa.array(keys[used]), pa.array(node)], names=["band", "node"])


def _set_rows(words: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, texts = batch.column(0), batch.column(1)
            for start, stop, sets in shingle_sets(texts, words):
                ends = np.concatenate([[0], np.cumsum([len(s) for s in sets])]).astype(np.int32)
                values = np.concatenate(sets).view(np.int64) if len(sets) else np.zeros(0, np.int64)
                yield pa.RecordBatch.from_arrays([ids.slice(start, stop - start), pa.ListArray.from_arrays(pa.array(ends), pa.array(values))], names=["node", "shingles"])

    return run


def _estimate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        a, b = (np.frombuffer(b"".join(batch.column(i).to_pylist()), np.uint16).reshape(batch.num_rows, REGISTERS) for i in (2, 3))
        filled = np.maximum(1, ((a > 0) | (b > 0)).sum(axis=1))
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(jaccard_estimate(a, b)), pa.array(filled.astype(np.int32))], names=["a", "b", "estimate", "filled"])


def _near_rows(sizes: np.ndarray, comp: np.ndarray, sketch: np.ndarray, i: int, rest: np.ndarray, percent: int) -> np.ndarray:
    """Of the rows `rest` those in another component than row i whose estimate comes near the threshold."""
    least = percent / 100
    rest = rest[(comp[rest] != comp[i]) & (100 * np.minimum(sizes[rest], sizes[i]) >= percent * np.maximum(sizes[rest], sizes[i]))]
    if not len(rest):
        return rest
    filled = np.maximum(1, ((sketch[rest] > 0) | (sketch[i] > 0)).sum(axis=1))
    return rest[jaccard_estimate(sketch[rest], sketch[i]) >= least - ERRORS * np.sqrt(least * (1 - least) / filled)]


def _hopeful(percent: int):
    def run(table: pa.Table) -> pa.Table:
        """Members of a block pair with any near member of another component, by registers alone."""
        band, node, comp, block, sizes = (table.column(c).to_numpy() for c in ("band", "node", "comp", "block", "n"))
        sketch = np.frombuffer(b"".join(table.column("registers").to_pylist()), np.uint16).reshape(len(node), REGISTERS)
        left, right = table.column("left")[0].as_py(), table.column("right")[0].as_py()
        found, others = np.zeros(len(node), bool), np.flatnonzero(block == right)
        for i in np.flatnonzero(block == left).tolist():
            near = _near_rows(sizes, comp, sketch, i, others[others > i] if left == right else others, percent)
            found[near] = True
            found[i] |= len(near) > 0
        return pa.table({"band": band[found], "node": node[found]})

    return run


def _compare_block(percent: int):
    def run(table: pa.Table) -> pa.Table:
        """Links between different components of one block pair: a forest of them, not all."""
        node, comp, block = (table.column(c).to_numpy() for c in ("node", "comp", "block"))
        sets = table.column("shingles").combine_chunks()
        if isinstance(sets, pa.ChunkedArray):
            sets = pa.concat_arrays(sets.chunks) if sets.num_chunks else pa.array([], pa.list_(pa.int64()))
        own = [np.asarray(sets[i].values).view(np.uint64) for i in range(len(sets))]
        sizes = np.array([len(s) for s in own], np.int64)
        sketch = registers(np.concatenate(own), np.repeat(np.arange(len(own)), sizes), len(own))
        left, right = table.column("left")[0].as_py(), table.column("right")[0].as_py()
        up: dict[int, int] = {}

        def root(c: int) -> int:
            while up.get(c, c) != c:
                up[c] = up.get(up[c], up[c])
                c = up[c]
            return c

        links, others = [], np.flatnonzero(block == right)
        for i in np.flatnonzero(block == left).tolist():
            near = _near_rows(sizes, comp, sketch, i, others[others > i] if left == right else others, percent)
            for j in near.tolist():
                a, b = root(int(comp[i])), root(int(comp[j]))
                if a == b:
                    continue
                both = len(np.intersect1d(own[i], own[j], assume_unique=True))
                if 100 * both >= percent * (sizes[i] + sizes[j] - both):
                    up[max(a, b)] = min(a, b)
                    links.append((min(node[i], node[j]), max(node[i], node[j])))
        return pa.table({"a": pa.array([x for x, _ in links], pa.int64()), "b": pa.array([y for _, y in links], pa.int64())})

    return run


def near_duplicates(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept of every document, none lost to skew.

    1. Documents with equal shingle sets form a class; only its smallest id goes on.
    2. Band buckets with equal members are one bucket.  In each, the smallest and the largest
       member are paired with the rest; pairs whose estimate comes near the threshold are confirmed
       on full sets, and what holds is joined to components.
    3. Buckets that still hold several components, those with the same smallest one merged
       where that makes no more work, are compared in blocks: estimates first,
       full sets where they come near, only between components, and only between blocks of
       sizes that the threshold lets link.  A block pair yields a forest of links, so rows
       stay linear, and all links between components are found.

    Null texts, and texts without words, have no shingles and no links.  A document's id
    stands for it: rows that share an id share their links.  A null id is its own component
    (null) and is kept.  Equal rows give equal results.
    """
    scratch = Scratch(docs.sparkSession)
    sketches = docs.select("doc_id", "text").mapInArrow(_sketch(words), "doc_id long, n_shingles long, high long, low long, registers binary")
    sketches = scratch.save(sketches, "sketches")
    known = sketches.where("n_shingles > 0 and doc_id is not null")
    classes = known.groupBy("high", "low", "n_shingles").agg(F.min("doc_id").alias("node"), F.count(F.lit(1)).alias("copies"))
    copied = bounded(scratch.save(classes.where("copies > 1").select("high", "low", F.col("node").alias("head")), "copied"), 24)
    later = known.select("high", "low", F.col("doc_id").alias("node")).join(copied, ["high", "low"]).where("node <> head").select("high", "low", "node").distinct()
    later = bounded(scratch.save(later, "later"), 24)
    heads = known.select("high", "low", F.col("doc_id").alias("node"), F.col("n_shingles").alias("n"), "registers").join(later, ["high", "low", "node"], "left_anti")
    bands = heads.select("node", "registers").mapInArrow(_explode_bands, "band long, node long")
    full = bands.groupBy("band").agg(F.count(F.lit(1)).alias("members"), F.min("node").alias("least"), F.max("node").alias("most"), F.sum(F.xxhash64("node").cast("decimal(20,0)")).alias("mark")).where("members > 1")
    buckets = scratch.save(full.groupBy("members", "least", "most", "mark").agg(F.min("band").alias("band")).select("band", "members", "least", "most"), "buckets")
    members = scratch.save(bands.join(bounded(buckets, 32), "band").select("band", "members", "least", "most", "node"), "members")
    nodes = scratch.save(members.select("node").distinct(), "nodes")

    texts = docs.select(F.col("doc_id").alias("node"), "text").join(bounded(nodes, 8), "node", "left_semi")
    sets = scratch.save(texts.mapInArrow(_set_rows(words), "node long, shingles array<bigint>"), "sets")
    some = scratch.save(heads.join(bounded(nodes, 8), "node", "left_semi").select("node", "n", "registers"), "some")
    both_ends = F.explode(F.array(F.struct(F.col("least").alias("a"), F.col("node").alias("b")), F.struct(F.col("node").alias("a"), F.col("most").alias("b"))))
    pairs = scratch.save(members.select(both_ends.alias("p")).select("p.a", "p.b").where("a <> b").distinct(), "pairs")
    left, right = some.select(F.col("node").alias("a"), F.col("registers").alias("x")), some.select(F.col("node").alias("b"), F.col("registers").alias("y"))
    likely = pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y").mapInArrow(_estimate, "a long, b long, estimate double, filled int")
    t = percent / 100
    likely = scratch.save(likely.where(F.col("estimate") >= t - ERRORS * F.sqrt(t * (1 - t) / F.col("filled"))).select("a", "b"), "likely")
    links = scratch.save(_confirmed(likely, sets, percent), "links")
    scratch.drop("likely", "pairs", "copied", "later")
    roots = components(links, scratch, "star")

    inside = members.where("members > 2").select("band", "node").join(bounded(roots, 16), "node", "left").select("band", "node", F.coalesce("root", "node").alias("comp"))
    several = inside.groupBy("band").agg(F.count(F.lit(1)).alias("members"), F.min("comp").alias("low"), F.max("comp").alias("high"), F.sum(F.xxhash64("node").cast("decimal(20,0)")).alias("mark")).where("low < high")
    several = several.groupBy("members", "low", "high", "mark").agg(F.min("band").alias("band")).select("band", "members", "low")
    several = scratch.save(several, "several")
    held = scratch.save(inside.join(bounded(several, 24), "band").select("band", "low", "node", "comp"), "held")
    rest = _merged(held, several, scratch).join(some.select("node", "n"), "node")
    rest = scratch.save(rest.select("band", "node", "comp", "n"), "rest")
    dealt = _block_pairs(rest, lambda members, _: F.ceil(members / SKETCH_ROWS), percent)
    near = dealt.join(some.select("node", "registers"), "node").groupBy("band", "left", "right").applyInArrow(_hopeful(percent), "band long, node long")
    rest = rest.join(scratch.save(near.distinct(), "near"), ["band", "node"])
    dealt = _block_pairs(rest, lambda members, entries: F.greatest(F.ceil(members / BLOCK_ROWS), F.ceil(entries * 8 / BLOCK_BYTES)), percent)
    more = dealt.join(sets, "node").groupBy("band", "left", "right").applyInArrow(_compare_block(percent), "a long, b long")
    more = scratch.save(more, "more")
    scratch.drop("sets", "some", "members", "held", "merged", "rest", "near")
    everything = joined(roots, more, scratch, "all")
    classed = classes.select("high", "low", "n_shingles", "node")
    named = classed.join(bounded(everything, 16), "node", "left").select("high", "low", "n_shingles", F.coalesce("root", "node").alias("root"))
    named = scratch.save(named, "named")
    found = sketches.select("doc_id", "n_shingles", "high", "low").join(named, ["high", "low", "n_shingles"], "left")
    component: Column = F.when(F.col("doc_id").isNotNull(), F.coalesce("root", "doc_id"))
    out = found.select("doc_id", "n_shingles", component.alias("component_id"))
    result = out.withColumn("kept", F.coalesce(F.col("component_id") == F.col("doc_id"), F.lit(True)))
    result = scratch.save(result, "result")
    scratch.drop("sketches", "buckets", "nodes", "links", "several", "more", "named")
    return result


def _merged(held: DataFrame, several: DataFrame, scratch: Scratch) -> DataFrame:
    """(band, node, comp), each once: buckets that meet in their smallest component become one where that costs less.

    A group of near copies fills most of its members' buckets, which then differ by a few
    members each.  Their union has every member once, and all pairs of any of them.  It
    replaces them if it is small, or has not many more pairs than they have together.
    """
    apart = several.groupBy("low").agg(F.sum(F.col("members") * F.col("members")).alias("squares"), F.count(F.lit(1)).alias("buckets"))
    union = held.groupBy("low").agg(F.countDistinct("node").alias("members")).join(apart.where("buckets > 1"), "low")
    cheap = union.where((F.col("members") <= UNION_ROWS) | (F.col("members") * F.col("members") <= UNION_COST * F.col("squares"))).select("low", F.lit(True).alias("one"))
    cheap = bounded(scratch.save(cheap, "merged"), 16)
    band = F.when(F.col("one"), F.xxhash64(F.lit(13), "low")).otherwise(F.col("band"))
    return held.join(cheap, "low", "left").select(band.alias("band"), "node", "comp").distinct()


def size_class(n: str | Column, percent: int) -> Column:
    """Classes of set sizes, each a hair wider than the threshold's ratio: sets that link lie in one or in neighbours."""
    width = max(math.log(100 / percent), 1e-6) * (1 + 1e-9)
    return F.floor(F.log(n) / width).cast("long")


def _block_pairs(rows: DataFrame, blocks: Callable[[Column, Column], Column], percent: int) -> DataFrame:
    """Members of each bucket dealt to blocks, a copy for each pair of blocks (left <= right) that holds theirs.

    blocks: how many are due to so many members with so many set entries.  A bucket that fits
    one block stays whole; a larger one is cut by size class first, and blocks meet those of
    their own class and of the neighbours alone.
    """
    rows = rows.withColumn("class", size_class("n", percent))
    cells = rows.groupBy("band", "class").agg(F.count(F.lit(1)).alias("members"), F.sum("n").alias("entries"))
    whole, along = Window.partitionBy("band"), Window.partitionBy("band").orderBy("class")
    counted = cells.select("band", "class", (blocks(F.sum("members").over(whole), F.sum("entries").over(whole)) == 1).alias("one"), blocks(F.col("members"), F.col("entries")).cast("int").alias("blocks"))
    beside = lambda step: F.when(step("class").over(along) - F.col("class") == (1 if step is F.lead else -1), step("blocks").over(along)).otherwise(0)
    counted = counted.withColumns({"below": beside(F.lag), "above": beside(F.lead)})
    cell = lambda at, block: F.shiftleft(at, 32) + block
    row_of = lambda at, n: F.when(n > 0, F.transform(F.sequence(F.lit(0), n - 1), lambda block: cell(at, block))).otherwise(F.expr("array()").cast("array<bigint>"))
    at = F.col("class")
    met = F.concat(row_of(at - 1, F.col("below")), row_of(at, F.col("blocks")), row_of(at + 1, F.col("above")))
    own = cell(at, F.pmod(F.xxhash64(F.lit(11), "node"), F.col("blocks")))
    nothing = F.lit(0).cast("long")
    dealt = rows.join(counted, ["band", "class"]).withColumns({"block": F.when(F.col("one"), nothing).otherwise(own), "met": F.when(F.col("one"), F.array(nothing)).otherwise(met)})
    dealt = dealt.withColumn("other", F.explode("met"))
    return dealt.select("band", "block", F.least("block", "other").alias("left"), F.greatest("block", "other").alias("right"), "node", "comp", "n")


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    left = sets.select(F.col("node").alias("a"), F.col("shingles").alias("x"))
    right = sets.select(F.col("node").alias("b"), F.col("shingles").alias("y"))
    both = F.size(F.array_intersect("x", "y"))
    joined = pairs.join(left, "a").join(right, "b")
    return joined.select("a", "b", both.alias("both"), F.size("x").alias("n"), F.size("y").alias("m")).where(F.col("both") * 100 >= percent * (F.col("n") + F.col("m") - F.col("both"))).select("a", "b")


def keep_first(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """The documents themselves, one of each component: the one with the smallest id."""
    gone = near_duplicates(docs, words, percent).where("not kept").select("doc_id").distinct()
    gone = bounded(Scratch(docs.sparkSession).save(gone, "gone"), 8)
    return docs.join(gone, "doc_id", "left_anti")
