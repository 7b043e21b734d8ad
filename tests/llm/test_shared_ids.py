"""Repeated windows where rows share a doc_id, or have none."""

import hashlib
import random
from collections import Counter

from pyspark.sql import functions as F

from pathmatch.llm import substring_dedup

NO_ID = -(1 << 63)


def prose(seed, n):
    rng = random.Random(seed)
    return [f"w{rng.randrange(10**6)}" for _ in range(n)]


def texts():
    a, b, c, d, e = (prose(i, 40) for i in range(5))
    join = " ".join
    return [
        (5, join(a)), (5, join(a)), (5, join(a)),  # one document
        (6, "x " + join(a)),
        (9, join(b)), (9, join(["y", "z", *b[:25], *c])), (9, join(["y", "z", *b[:25], *c])),  # two under one id
        (11, join(c)),
        (None, join(d)), (None, join(e[:10] + d[10:35])), (None, join(d)), (None, join(e)), (None, None), (None, ""),
        (12, join(e)), (12, join(e)), (13, "one two"), (13, "one two"),
    ]


def expected(rows, rank, length=20):
    seen, out = set(), {}
    for i, text in sorted({(i, t or "") for i, t in rows}, key=lambda r: (NO_ID if r[0] is None else r[0], rank.get(r[1], 0))):
        w = text.split()
        gone = [False] * len(w)
        for k in range(len(w) - length + 1):
            if (key := tuple(w[k : k + length])) in seen:
                gone[k : k + length] = [True] * length
            seen.add(key)
        out[i, text] = [x for x, g in zip(w, gone, strict=True) if not g]
    return out


def test_rows_that_share_an_id(spark):
    rows = texts()
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5).cache()
    rank = {r["text"]: r["x"] for r in docs.select("text", F.xxhash64(F.lit(1), "text").alias("x")).collect() if r["text"]}
    want = expected(rows, rank)
    assert 0 < sum(len(t.split()) - len(k) for (_, t), k in want.items())
    digest = lambda w: hashlib.sha256(" ".join(w).encode()).hexdigest()
    got = Counter(tuple(r) for r in substring_dedup.drop_repeated_windows(docs).collect())
    assert got == Counter((i, len((t or "").split()), len((t or "").split()) - len(want[i, t or ""]), digest(want[i, t or ""])) for i, t in rows)
    left = Counter((r["doc_id"], " ".join((r["text"] or "").split())) for r in substring_dedup.without_repeats(docs).collect())
    assert left == Counter((i, " ".join(want[i, t or ""])) for i, t in rows if want[i, t or ""] or not (t or ""))
    assert left[5, rows[0][1]] == 3


def test_words_of_two_texts_under_one_id_and_of_three_null_ids(spark):
    """The cases of a review: a text that repeats a smaller id's, beside another under the same id."""
    a, b, c = prose(41, 25), prose(42, 40), prose(43, 100)
    join = " ".join
    rows = [(1, join(a)), (5, join(b + a)), (5, join(c)), (None, join(prose(44, 30))), (None, join(prose(45, 30))), (None, join(prose(46, 30)))]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = {(r["doc_id"], r["n_words"]): r["n_removed"] for r in substring_dedup.drop_repeated_windows(docs).collect()}
    assert got == {(1, 25): 0, (5, 65): 25, (5, 100): 0, (None, 30): 0}


def test_doubling_ends_where_nothing_survives(spark):
    long, mid = prose(51, 500), prose(52, 90)
    rows = [(1, " ".join(long + prose(53, 70))), (2, " ".join(prose(54, 31) + long)), (3, " ".join(mid + prose(55, 40) + mid[:45])), (4, " ".join(prose(56, 300))), (5, None), (6, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    assert dict(map(tuple, substring_dedup.repeat_levels(docs).collect())) == {1: 320, 2: 320, 3: 40}
    assert substring_dedup.repeat_levels(docs.where("doc_id > 3")).count() == 0
    assert substring_dedup.drop_repeated_windows(docs.where("doc_id > 3")).agg({"n_removed": "sum"}).first()[0] == 0
