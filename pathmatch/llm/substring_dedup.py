"""Repeated word windows, found level by level: windows that repeat at one length alone are doubled.

Levels are length / 4, length / 2 and length words, and end early where no candidate
survives; `repeat_levels` goes on doubling until none does.  At the first level only the
smallest hash of every full window stands for it: equal windows choose equal places, so no
repeat is lost, and an eighth of the places are counted.  A place that repeats is extended
to the half on either side that lies within the window, and what still repeats to whole
windows.  Candidates carry 64-bit hashes, whose collisions only add candidates; whole
windows are told apart by 128 bits.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, StructField, StructType

from .common import Scratch, bounded
from .hashing import Words, mix, slices

#: Windows that a task gathers before it sets aside those that it holds already.
HELD = 500_000
#: Stands for a null id, before all others.
NO_ID = -(1 << 63)
#: Of the second hash of whole windows.
OTHER_SEED = 777_767_777


def _pair(a: np.ndarray, gap: int, salt: int) -> np.ndarray:
    """The hash of a window made of two equal halves, from those of the halves."""
    out = np.zeros(len(a), np.uint64)
    if len(a) > gap:
        out[:-gap] = mix(a[:-gap] * np.uint64(0x9E3779B97F4A7C15) + mix(a[gap:] + np.uint64(salt)))
    return out


def _rolling(values: np.ndarray, width: int, pick) -> np.ndarray:
    """pick over values[i : i + width], shorter at the end."""
    out, done = values.copy(), 1
    while done < width:
        step = min(done, width - done)
        out[:-step] = pick(out[:-step], out[step:]) if len(out) > step else out[:-step]
        done += step
    return out


def places(words: Words, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Where some full window has its smallest first-level hash, and those hashes of all words."""
    quarter = length // 4
    base = words.windows(quarter) | np.uint64(1)
    n, span = len(base), length - quarter + 1
    if not n:
        return np.zeros(0, np.int64), base
    least = _rolling(base, span, np.minimum)
    least[words.left < length] = 0
    reach = _rolling(least[::-1], span, np.maximum)[::-1]
    return np.flatnonzero(reach == base), base


def _slices(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.RecordBatch, Words]]:
    for batch in batches:
        for start, stop in slices(batch.column(1)):
            part = batch.slice(start, stop - start)
            yield part, Words(part.column(1))


def _first_level(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, w in _slices(batches):
            at, base = places(w, length)
            yield pa.RecordBatch.from_arrays([pa.array(base[at].view(np.int64))], names=["h"])

    return run


def _second_level(length: int):
    """Places with the hash of their half window on the right (same start) and on the left."""
    quarter = length // 4

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, w in _slices(batches):
            at, base = places(w, length)
            half = _pair(base, quarter, 1)
            row = w.row[at]
            word = at - w.first[row]
            ids, texts = (part.column(i).take(pa.array(row)) for i in (0, 2))
            right = pa.array(half[at].view(np.int64), mask=w.left[at] < 2 * quarter)
            left = pa.array(half[np.maximum(at - quarter, 0)].view(np.int64), mask=word < quarter)
            yield pa.RecordBatch.from_arrays([pa.array(base[at].view(np.int64)), ids, texts, pa.array(word.astype(np.int32)), right, left], names=["h", "doc_id", "text_id", "at", "right", "left"])

    return run


def _third_level(length: int):
    """Whole windows around the half windows that repeat.  at: places, negative - 1 for the left half."""
    quarter = length // 4

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list = []
        for part, w in _slices(batches):
            base = w.windows(quarter) | np.uint64(1)
            whole = _pair(_pair(base, quarter, 1), 2 * quarter, 2)
            other = Words(part.column(1), seed=OTHER_SEED).windows(length)
            marks = np.zeros(len(base) + 1, np.int64)
            lists = part.column(3)
            at = lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
            sizes = np.diff(lists.offsets.to_numpy())
            row = np.repeat(np.arange(len(sizes)), sizes)
            is_left = at < 0
            spot = np.where(is_left, -at - 1, at) + w.first[row]
            low = np.where(is_left, spot - (length - quarter), spot - 2 * quarter)
            high = np.where(is_left, spot - 2 * quarter - 1, spot)
            low = np.maximum(low, w.first[row])
            ok = high >= low
            np.add.at(marks, low[ok], 1)
            np.add.at(marks, high[ok] + 1, -1)
            start = np.flatnonzero((np.cumsum(marks)[:-1] > 0) & (w.left >= length)) if len(base) else np.zeros(0, np.int64)
            rows = w.row[start]
            held.append((whole[start], other[start], part.column(0).to_numpy()[rows], part.column(2).to_numpy()[rows], start - w.first[rows]))
            if sum(len(x[0]) for x in held) >= HELD:
                yield _firsts(held)
                held = []
        if held:
            yield _firsts(held)

    return run


def _firsts(held: list) -> pa.RecordBatch:
    """Of equal windows in a task only the first is still in doubt; the others are repeats already."""
    key, other, doc, text, start = (np.concatenate(x) for x in zip(*held, strict=True))
    order = np.lexsort((start, text, doc, other, key) if text.any() else (start, doc, other, key))
    key, other, doc, text, start = key[order], other[order], doc[order], text[order], start[order]
    again = np.zeros(len(key), bool)
    again[1:] = (key[1:] == key[:-1]) & (other[1:] == other[:-1])
    key = np.where(again, mix((doc ^ text).view(np.uint64) * np.uint64(31) + start.astype(np.uint64)), key)
    return pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(other.view(np.int64)), pa.array(again), pa.array(doc), pa.array(text), pa.array(start.astype(np.int32))], names=["h", "g", "again", "doc_id", "text_id", "start"])


def _kept(n: int, starts: pa.ListScalar, copied: bool, length: int) -> np.ndarray | None:
    """Which of n words stay; None: all."""
    if copied and n >= length:
        return np.zeros(n, bool)
    if not starts.is_valid:
        return None
    marks = np.zeros(n + 1, np.int64)
    at = np.asarray(starts.values)
    np.add.at(marks, at, 1)
    np.add.at(marks, at + length, -1)
    return np.cumsum(marks[:n]) == 0


def _digests(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out: list[list] = [[], [], []]
            for text, starts, copied in zip(batch.column(1), batch.column(2), batch.column(3), strict=True):
                words = (text.as_py() or "").encode().split()
                stay = _kept(len(words), starts, copied.as_py(), length)
                kept = words if stay is None else [words[i] for i in np.flatnonzero(stay).tolist()]
                for column, value in zip(out, (len(words), len(words) - len(kept), hashlib.sha256(b" ".join(kept)).hexdigest()), strict=True):
                    column.append(value)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return run


def _cut(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        word = re.compile(rb"[^\x20\x09-\x0D]+")
        for batch in (whole.slice(i, 500) for whole in batches for i in range(0, whole.num_rows, 500)):
            at = {n: batch.schema.get_field_index(n) for n in ("text", "_starts", "_copied")}
            texts, whole = [], []
            for text, starts, copied in zip(*[batch.column(i) for i in at.values()], strict=True):
                data = (text.as_py() or "").encode()
                spans = [m.span() for m in word.finditer(data)] if starts.is_valid or copied.as_py() else []
                stay = _kept(len(spans), starts, copied.as_py(), length)
                whole.append(stay is None or bool(stay.any()))
                if stay is None:
                    texts.append(text.as_py())
                    continue
                edge = np.flatnonzero(np.diff(stay.astype(np.int8), prepend=0, append=0)).reshape(-1, 2)
                texts.append(b"\n".join(data[spans[i][0] : spans[j - 1][1]] for i, j in edge.tolist()).decode())
            columns = [pa.array(texts, pa.string()) if i == at["text"] else c for i, c in enumerate(batch.columns)]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(whole)], names=[*batch.schema.names, "_whole"])

    return run


def _repeated(df: DataFrame, column: str) -> DataFrame:
    return df.groupBy(column).agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(column)


def _named(rows: DataFrame, key: str, shared: DataFrame | None) -> DataFrame:
    """Rows with text_id: the first digest of texts whose id other texts share, else 0."""
    if shared is None:
        return rows.withColumn("text_id", F.lit(0).cast("long"))
    shared = shared.select(F.col("doc_id").alias(key), F.lit(True).alias("shared"))
    return rows.join(shared, key, "left").withColumn("text_id", F.when(F.col("shared"), F.col("x")).otherwise(F.lit(0).cast("long"))).drop("shared")


def _later_starts(heads: DataFrame, length: int, scratch: Scratch) -> DataFrame:
    """(doc_id, text_id, starts): windows of `length` words that also start earlier; heads: (doc_id, text, text_id)."""
    row = ["doc_id", "text_id"]
    none = heads.sparkSession.createDataFrame([], "doc_id long, text_id long, starts array<int>")
    level = scratch.save(_repeated(heads.select("doc_id", "text").mapInArrow(_first_level(length), "h long"), "h"), "level-1")
    if level.isEmpty():
        return none
    spots = heads.mapInArrow(_second_level(length), "h long, doc_id long, text_id long, at int, right long, left long").join(level, "h")
    spots = scratch.save(spots.select(*row, "at", "right", "left"), "spots")
    halves = spots.select(*row, F.explode(F.array(F.struct(F.col("right").alias("half"), F.col("at").alias("at")), F.struct(F.col("left").alias("half"), (-F.col("at") - 1).alias("at")))).alias("s")).select(*row, "s.half", "s.at").where("half is not null")
    level = scratch.save(_repeated(halves, "half"), "level-2")
    if level.isEmpty():
        return none
    spots = halves.join(level, "half").groupBy(*row).agg(F.collect_list("at").alias("at"))
    spots = scratch.save(spots, "doubled")
    scratch.drop("level-1", "spots", "level-2")
    whole = heads.join(spots, row).select("doc_id", "text", "text_id", "at")
    windows = whole.mapInArrow(_third_level(length), "h long, g long, again boolean, doc_id long, text_id long, start int")
    # a task has sent one row at most for HELD windows of a kind, so groups stay far below the number of rows
    nth = F.row_number().over(Window.partitionBy("h", "g", "again").orderBy(*row, "start"))
    again = windows.withColumn("nth", nth).where("again or nth > 1").groupBy(*row).agg(F.collect_list("start").alias("starts"))
    again = scratch.save(again, "again")
    scratch.drop("doubled")
    return again


def _windows_of(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Windows of `length` words, of all places or of those whose two halves both survived."""
        for part, w in _slices(batches):
            ok = w.left >= length
            if part.num_columns > 2:
                half, lists = np.zeros(len(w.hash) + length, bool), part.column(2)
                sizes = np.diff(lists.offsets.to_numpy())
                at = lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64) + w.first[np.repeat(np.arange(len(sizes)), sizes)]
                half[at] = True
                ok &= half[: len(ok)] & half[length // 2 : length // 2 + len(ok)]
            start = np.flatnonzero(ok)
            rows = w.row[start]
            pair = [Words(part.column(1), seed=s).windows(length)[start] for s in (20240607, OTHER_SEED)]
            yield pa.RecordBatch.from_arrays([*[pa.array(x.view(np.int64)) for x in pair], part.column(0).take(pa.array(rows)), pa.array((start - w.first[rows]).astype(np.int32))], names=["h", "g", "doc_id", "start"])

    return run


def repeat_levels(docs: DataFrame, first: int = 20) -> DataFrame:
    """doc_id and longest: the greatest length first * 2**k at which the document still has a window that
    occurs elsewhere or twice; documents without any are left out.

    Windows that repeat at one length alone are extended to twice that length, level by level,
    until no candidates survive.  Ids must be distinct; null ids and texts have no windows.
    """
    scratch = Scratch(docs.sparkSession)
    texts = docs.select("doc_id", "text").where("doc_id is not null and text is not null")
    rows, length, out = texts, first, None
    while True:
        windows = rows.mapInArrow(_windows_of(length), "h long, g long, doc_id long, start int")
        counts = windows.groupBy("h", "g").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("h", "g")
        hits = scratch.save(counts, f"hits-{length}")
        if hits.isEmpty():
            break
        found = scratch.save(windows.join(hits, ["h", "g"]).groupBy("doc_id").agg(F.collect_list("start").alias("at")), f"level-{length}")
        level = found.select("doc_id", F.lit(length).alias("length"))
        out = level if out is None else out.unionByName(level)
        rows, length = texts.join(found, "doc_id"), 2 * length
    if out is None:
        return docs.sparkSession.createDataFrame([], "doc_id long, longest int")
    return out.groupBy("doc_id").agg(F.max("length").alias("longest"))


def repeated_starts(docs: DataFrame, length: int = 20) -> DataFrame:
    """The documents (columns c0, c1, ... in their order, but doc_id and text) with _starts and _copied.

    _starts: where windows of `length` words begin that also start earlier: in a smaller
    doc_id, or before in the same document; all windows are judged on the input.  _copied:
    the whole text is that of a smaller doc_id.

    A text that is equal to that of a smaller doc_id is covered from end to end, so only
    the first of equal texts goes through the levels.  Null and empty texts have no words.
    A null doc_id comes before all others; different texts that share a doc_id are documents
    of their own, ordered by a hash of their texts, and repeated rows count as one document.
    length: a multiple of 4.
    """
    if length % 4:
        raise ValueError("length must be a multiple of 4")
    scratch = Scratch(docs.sparkSession)
    digest = [F.xxhash64(F.lit(salt), "text") for salt in (1, 2)]
    texts = docs.select(F.coalesce("doc_id", F.lit(NO_ID)).alias("doc_id"), "text").where(F.col("text").isNotNull())
    keys = scratch.save(texts.select("doc_id", digest[0].alias("x"), digest[1].alias("y")), "keys")
    firsts = keys.groupBy("x", "y").agg(F.min("doc_id").alias("head"), F.count(F.lit(1)).alias("n")).where("n > 1").select("x", "y", "head")
    firsts = bounded(scratch.save(firsts, "firsts"), 32)
    copies = keys.join(firsts, ["x", "y"]).where("doc_id <> head").select("doc_id", "x", "y").distinct()
    some = bounded(scratch.save(copies, "copies"), 32)
    twice = keys.join(firsts, ["x", "y"]).where("doc_id = head").groupBy("doc_id", "x", "y").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("doc_id", "x", "y")
    twice = scratch.save(twice, "twice")
    shared = keys.groupBy("doc_id").agg(F.min("x").alias("low"), F.max("x").alias("high")).where("low <> high").select("doc_id")
    shared = scratch.save(shared, "shared")
    shared = None if shared.isEmpty() else bounded(shared, 8)
    scratch.drop("keys")
    heads = texts.withColumns({"x": digest[0], "y": digest[1]}).join(some, ["doc_id", "x", "y"], "left_anti")
    if not twice.isEmpty():
        twice = bounded(twice, 24)
        once = heads.join(twice, ["doc_id", "x", "y"], "left_semi").dropDuplicates(["doc_id", "x", "y"])
        heads = heads.join(twice, ["doc_id", "x", "y"], "left_anti").unionByName(scratch.save(once, "once"))
    heads = _named(heads, "doc_id", shared).select("doc_id", "text", "text_id")

    again = _later_starts(heads, length, scratch)
    scratch.drop("once")
    again = again.withColumnRenamed("doc_id", "key")
    some = some.select(F.col("doc_id").alias("key"), "x", "y", F.lit(True).alias("copied"))
    names = [c if c in ("doc_id", "text") else f"c{i}" for i, c in enumerate(docs.columns)]
    rows = docs.toDF(*names).withColumns({"key": F.coalesce("doc_id", F.lit(NO_ID)), "x": digest[0], "y": digest[1]})
    rows = rows.join(some, ["key", "x", "y"], "left")
    rows = _named(rows, "key", shared).join(again, ["key", "text_id"], "left")
    return rows.select(*names, F.col("starts").alias("_starts"), F.coalesce("copied", F.lit(False)).alias("_copied"))


def drop_repeated_windows(docs: DataFrame, length: int = 20) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of every document without its repeated windows.

    Each word that a repeated window covers goes (see repeated_starts); the digest is of the
    words that stay, joined by one blank.
    """
    rows = repeated_starts(docs.select("doc_id", "text"), length).select("doc_id", "text", "_starts", "_copied")
    return rows.mapInArrow(_digests(length), "doc_id long, n_words long, n_removed long, kept_sha256 string")


def without_repeats(docs: DataFrame, length: int = 20) -> DataFrame:
    """The documents without their repeated windows; what stays keeps its own blanks, cuts become line ends.

    A document all of whose words are repeats goes.  n_chars, if there, is counted again.
    """
    rows = repeated_starts(docs, length)
    fields = [*rows.schema.fields, StructField("_whole", BooleanType())]
    cut = rows.mapInArrow(_cut(length), StructType(fields)).where("_whole")
    out = cut.select([F.col(old).alias(new) for old, new in zip(rows.columns, docs.columns, strict=False)])
    return out.withColumn("n_chars", F.char_length("text").cast("long")) if "n_chars" in docs.columns else out
