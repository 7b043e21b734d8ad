"""Canonical exact fingerprints, with DataFrame and SQL functions alone."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import Scratch, bounded, range_of

#: Documents that should stand together when each one meets the next, and the most such blocks.
ROWS_PER_BLOCK, MOST_BLOCKS = 512, 16_384
#: Unicode white space, as a Java pattern.
BLANKS = r"[\s\x1c-\x1f\x85\u00a0\u1680\u2000-\u200a\u2028\u2029\u202f\u205f\u3000]+"


def canonical(text: str | Column) -> Column:
    """Compatibility composition, full case folding, composition once more, blanks as one and none at the ends.

    Plain ASCII needs no Unicode tables and takes a shorter way to the same text.
    """
    c = F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit(""))
    composed = lambda x: F.call_function("reflect", F.lit("com.ibm.icu.text.Normalizer"), F.lit("compose"), x, F.lit(True))
    folded = F.call_function("reflect", F.lit("com.ibm.icu.lang.UCharacter"), F.lit("foldCase"), composed(c), F.lit(True))
    plain = F.octet_length(c) == F.char_length(c)
    unicode_form = F.when(plain, F.lower(c)).otherwise(composed(folded))
    return F.trim(F.regexp_replace(unicode_form, BLANKS, " "))


def wide_hash(canon: Column) -> Column:
    """128 bits: two 64-bit hashes of the canonical text under different seeds."""
    return F.struct(F.xxhash64(F.lit(101), canon).alias("a"), F.xxhash64(F.lit(202), canon).alias("b"))


def digest(text: str | Column) -> Column:
    """wide_hash of the canonical form, which is made once: an array's lambda binds it to a variable."""
    return F.transform(F.array(canonical(text)), wide_hash)[0]


def as_text(hashed: Column, rank: Column | int = 0) -> Column:
    """32 hex digits, and the rank of the text among unequal ones of its hash, if not the first."""
    digits = F.concat(F.lpad(F.lower(F.hex(hashed["a"])), 16, "0"), F.lpad(F.lower(F.hex(hashed["b"])), 16, "0"))
    rank = F.lit(rank) if isinstance(rank, int) else rank
    return F.when(rank > 0, F.concat(digits, F.lit("-"), rank.cast("string"))).otherwise(digits)


def collisions(texts: DataFrame, scratch: Scratch) -> DataFrame:
    """(wide, canon, rank > 0) of unequal canonical texts of one hash; texts: (wide, canon).

    Bytes are compared inside buckets: the smallest and the largest text of a bucket differ
    if any two do.  Both are found before the shuffle, so a hot text sends a row for each task.
    """
    buckets = texts.groupBy("wide").agg(F.min("canon").alias("low"), F.max("canon").alias("high")).where("low <> high").select("wide")
    buckets = scratch.save(buckets, "unequal")
    if not buckets.limit(1).count():
        return texts.sparkSession.createDataFrame([], "wide struct<a:bigint,b:bigint>, canon string, rank int")
    rivals = texts.join(F.broadcast(buckets), "wide").distinct()  # hashes of 128 bits: next to none
    rank = F.row_number().over(Window.partitionBy("wide").orderBy("canon")) - 1
    return scratch.save(rivals.withColumn("rank", rank).where("rank > 0"), "rivals")


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id and fingerprint of every document: equal for equal canonical texts, and for no others.

    A null text counts as empty; ids may be null or repeat; other columns are ignored.
    """
    scratch = Scratch(docs.sparkSession)
    rivals = _rivals(docs.select("text"), docs.select(digest("text").alias("wide")), scratch)
    if rivals is None:
        return docs.select("doc_id", as_text(digest("text")).alias("fingerprint"))
    rows = docs.select("doc_id", canonical("text").alias("canon")).withColumn("wide", wide_hash(F.col("canon")))
    return rows.join(rivals, ["wide", "canon"], "left").select("doc_id", as_text(F.col("wide"), F.coalesce("rank", F.lit(0))).alias("fingerprint"))


def _rivals(texts: DataFrame, wides: DataFrame, scratch: Scratch) -> DataFrame | None:
    """Texts that share a hash with another text, or None; compares bytes only in buckets of several rows.

    wides: the hashes of all texts; the texts themselves are folded again only to be compared.
    """
    several = wides.groupBy("wide").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("wide")
    several = bounded(scratch.save(several, "several"), 24)
    folded = texts.select(F.transform(F.array(canonical("text")), lambda c: F.struct(wide_hash(c).alias("wide"), c.alias("canon")))[0].alias("x")).select("x.*")
    found = collisions(folded.join(several, "wide", "left_semi").select("wide", "canon"), scratch)
    return found if found.limit(1).count() else None


def edited_fingerprints(docs: DataFrame) -> DataFrame:
    """Each document's fingerprint beside that of its edited text and of the next document.

    Edited: the last third of its code points (rounded down) is replaced by as many from the
    start of the next document's text, or all of them; next is the next smaller doc_id, and
    the largest after the smallest.  near_edited and near_next are 1.0 for equal canonical
    texts and else 0.0: the digest is exact and knows no degrees.  Bytes are compared in
    buckets that own and edited texts share.

    Documents meet their next one in blocks of ids cut at quantiles.  The first document of
    a block is also sent to the block above, so a text crosses the network once.  Null ids
    come last; rows of one id are ordered by a hash of their texts; no rows give no rows.
    """
    scratch = Scratch(docs.sparkSession)
    met = scratch.save(_met(docs), "met")
    wides = met.select(F.explode(F.array("wide", "edited_wide")).alias("wide"))
    rivals = _rivals(docs.select("text").unionByName(met.select(F.col("edited").alias("text"))), wides, scratch)
    out, rank = met.drop("edited"), {"": F.lit(0), "edited_": F.lit(0), "next_": F.lit(0)}
    if rivals is not None:
        # a collision of 128 bits, which is not to be expected: texts meet once more, to be ranked by their bytes
        again = _met(docs, texts=True)
        again = again.withColumns({f"{prefix}canon": canonical(text) for prefix, text in (("", "text"), ("edited_", "edited"), ("next_", "next_text"))})
        for prefix in ("", "edited_", "next_"):
            one = rivals.select(F.col("wide").alias(f"{prefix}w"), F.col("canon").alias(f"{prefix}c"), F.col("rank").alias(f"{prefix}rank"))
            again = again.join(one, (F.col(f"{prefix}wide") == F.col(f"{prefix}w")) & (F.col(f"{prefix}canon") == F.col(f"{prefix}c")), "left")
            rank[prefix] = F.coalesce(f"{prefix}rank", F.lit(0))
        out = again
    alike = lambda other: F.when((F.col("wide") == F.col(f"{other}wide")) & (rank[""] == rank[other]), F.lit(1.0)).otherwise(F.lit(0.0))
    return out.select("doc_id", "n_chars", "edited_sha256", as_text(F.col("wide"), rank[""]).alias("fingerprint"), as_text(F.col("edited_wide"), rank["edited_"]).alias("edited_fingerprint"), alike("edited_").alias("near_edited"), alike("next_").alias("near_next"))


def _met(docs: DataFrame, texts: bool = False) -> DataFrame:
    """doc_id, n_chars, edited_sha256, wide, next_wide, edited_wide, edited of every document beside its next one;
    with texts, also text and next_text."""
    order = F.coalesce("doc_id", F.lit(-(1 << 63)))
    count = docs.select("doc_id").count()
    blocks = max(1, min(MOST_BLOCKS, count // ROWS_PER_BLOCK))
    cuts = docs.agg(F.percentile_approx(order, [i / blocks for i in range(1, blocks)], max(10_000, 8 * blocks))).first()[0] if blocks > 1 else []
    rows = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), order.alias("order")).withColumn("block", range_of(F.col("order"), sorted(set(cuts or []))))
    tops = {r[0]: r[1] for r in rows.groupBy("block").agg(F.max("order")).collect()}  # a row for each block
    used = sorted(tops)
    above = {used[i]: used[(i + 1) % len(used)] for i in range(len(used))}
    size = (max(used) + 1) if used else 1
    top_list = F.from_json(F.lit(str([tops.get(b, 0) for b in range(size)])), "array<bigint>")
    above_list = F.from_json(F.lit(str([above.get(b, 0) for b in range(size)])), "array<int>")
    own = F.struct(F.col("block").alias("block"), F.lit(0).alias("guest"))
    sent = F.struct(F.get(above_list, F.col("block")).alias("block"), F.lit(1).alias("guest"))
    is_top = F.col("order") == F.get(top_list, F.col("block"))
    dealt = rows.select("doc_id", "order", "text", digest("text").alias("wide"), F.explode(F.when(is_top, F.array(own, sent)).otherwise(F.array(own))).alias("to")).select("to.block", "to.guest", "doc_id", "order", "text", "wide")
    inside = Window.partitionBy("block").orderBy("guest", F.desc("order"), F.xxhash64(F.lit(5), "text"))
    met = dealt.withColumns({"next_text": F.lead("text").over(inside), "next_wide": F.lead("wide").over(inside)}).where("guest = 0")
    n = F.char_length("text")
    third = F.floor(n / 3).cast("int")
    edited = F.concat(F.substring("text", F.lit(1), n - third), F.substring("next_text", F.lit(1), third))
    met = met.withColumns({"n_chars": n.cast("long"), "edited": edited})
    columns = ["doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), "wide", "next_wide", digest("edited").alias("edited_wide"), "edited"]
    return met.select(*columns, *(["text", "next_text"] if texts else []))
