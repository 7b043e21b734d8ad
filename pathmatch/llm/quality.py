"""Two classifiers, one of texts and one of page metadata, that teach each other."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, DoubleType, StructField, StructType

from .common import Scratch, forget
from .hashing import Words, slices

#: Labelled documents that fit the models, at most; a bounded sample of labels is all that is ever drawn.
LABELLED = 6000
#: Rounds of exchange, pseudo-labels that each view gives in one for every SPREAD-th of the sources (in the
#: classes' proportion), and how many times the odds of its claim must be those of the class at large: a
#: view that knows no more than the share of good documents stays silent.
ROUNDS, GIVEN, SURE, SPREAD = 2, 25, 12.0, 16
#: Right claims on held-out labels that a view needs, beside a share of right ones that is halfway from the
#: class's own to 1 (0.9 at least), before it may teach a class.
FEWEST = 5
#: Hashed words and word pairs of the text view (a power of two), steps and pull to zero of its fit.
GRAMS, STEPS, PULL = 1 << 14, 60, 3.0
#: A document stays if its combined chance of being good is at least this.
KEEP = 0.5
SOURCES, LANGS = 64, 8
META = SOURCES + LANGS + 2
TEXT = 128 + 64 + 8


def text_features(text: str) -> np.ndarray:
    """Shares of bytes, last characters of words, and how words repeat, of the whole text."""
    out = np.zeros(TEXT, np.float32)
    data = text.encode()
    if not data:
        return out
    codes = np.frombuffer(data, np.uint8)
    counts = np.bincount(codes, minlength=256)
    shares = counts[:128] / len(codes)
    shares[0] = counts[128:].sum() / len(codes)
    out[:128] = np.sqrt(shares)
    words = data.split()
    n = max(1, len(words))
    ends = np.bincount(np.frombuffer(b"".join([w[-1:] for w in words]), np.uint8), minlength=256) / n
    out[128:192] = np.sqrt(ends.reshape(4, 64).sum(axis=0))
    upper = counts[65:91].sum()
    lower = counts[97:123].sum()
    same = sum(map(bytes.__eq__, words, words[1:]))
    lines = text.split("\n")
    out[192:] = (len(set(words)) / n, same / n, len(codes) / n / 20, upper / max(1, upper + lower), np.log1p(len(words)) / 10, len(set(lines)) / len(lines), min(2.0, len(codes) / len(lines) / 500), 1.0)
    return out


def meta_features(source: str | None, lang: str | None, n_chars: int | None) -> np.ndarray:
    """What is known of a page without reading it."""
    import zlib

    out = np.zeros(META, np.float32)
    out[zlib.crc32((source or "").encode()) % SOURCES] = 1
    out[SOURCES + zlib.crc32((lang or "").encode()) % LANGS] = 1
    out[-2:] = np.log1p(max(0, n_chars or 0)) / 10, 1.0
    return out


@dataclass
class View:
    """A logistic classifier with a calibrated slope and intercept; grams: weights of hashed words and pairs."""

    weights: np.ndarray
    slope: float = 1.0
    shift: float = 0.0
    grams: np.ndarray | None = None

    def logits(self, x: np.ndarray, gram_sums: np.ndarray | None = None) -> np.ndarray:
        """gram_sums: for each row the mean weight of its grams."""
        z = np.einsum("ij,j->i", x.astype(np.float64), self.weights)
        return (z if gram_sums is None else z + gram_sums) * self.slope + self.shift


def gram_buckets(column: pa.Array) -> tuple[np.ndarray, np.ndarray, int]:
    """(row, bucket) of every word and every pair of neighbouring words of the texts, and how many rows there are."""
    w = Words(column, lower=True)
    shift = np.uint64(64 - GRAMS.bit_length() + 1)
    pairs, ok = w.windows(2), w.left >= 2
    buckets = np.concatenate([w.hash >> shift, pairs[ok] >> shift]).astype(np.int64)
    return np.concatenate([w.row, w.row[ok]]), buckets, len(column)


def gram_means(column: pa.Array, weights: np.ndarray) -> np.ndarray:
    """The mean weight of each text's grams, 0 without any."""
    out = np.zeros(len(column))
    for start, stop in slices(column):
        row, bucket, n = gram_buckets(column.slice(start, stop - start))
        sums, counts = np.bincount(row, weights[bucket], n), np.bincount(row, minlength=n)
        out[start:stop] = sums[:n] / np.maximum(1, counts[:n])
    return out


@dataclass
class Grams:
    """Shares of grams of some texts: row, bucket and share of each that is not 0, read in parts of bounded size."""

    row: np.ndarray
    bucket: np.ndarray
    share: np.ndarray
    n: int

    @staticmethod
    def of(lists: list[tuple[np.ndarray, np.ndarray]]) -> Grams:
        """lists: for each text its buckets and their counts."""
        sizes = [len(b) for b, _ in lists]
        share = np.concatenate([c for _, c in lists], dtype=np.float32, casting="unsafe") if lists else np.zeros(0, np.float32)
        row = np.repeat(np.arange(len(lists), dtype=np.int32), sizes)
        at = 0
        for size in sizes:
            share[at : at + size] /= max(1.0, share[at : at + size].sum(dtype=np.float64))
            at += size
        return Grams(row, np.concatenate([b for b, _ in lists]) if lists else np.zeros(0, np.uint16), share, len(lists))

    def take(self, rows: np.ndarray) -> Grams:
        place = np.full(self.n, -1, np.int32)
        place[rows] = np.arange(len(rows), dtype=np.int32)
        own = place[self.row] >= 0
        return Grams(place[self.row[own]], self.bucket[own], self.share[own], len(rows))

    def parts(self) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        for a in range(0, len(self.row), 1 << 18):
            b = a + (1 << 18)
            yield self.row[a:b], self.bucket[a:b].astype(np.int64), self.share[a:b]

    def means(self, weights: np.ndarray) -> np.ndarray:
        out = np.zeros(self.n)
        for row, bucket, share in self.parts():
            out += np.bincount(row, weights[bucket] * share, self.n)
        return out

    def sums(self, values: np.ndarray | None = None) -> np.ndarray:
        """For each gram the sum over the texts of its share times the text's value, or of its squared share."""
        out = np.zeros(GRAMS)
        for row, bucket, share in self.parts():
            out += np.bincount(bucket, share * share if values is None else values[row] * share, GRAMS)
        return out


def fit_grams(grams: Grams, y: np.ndarray) -> np.ndarray:
    """Logistic weights of the grams by accelerated gradient steps; a share's scale is that of its usual spread."""
    w, before = np.zeros(GRAMS), np.zeros(GRAMS)
    scale = 1 / np.sqrt(grams.sums() + 1e-4)
    prior = np.log((y.sum() + 1) / (len(y) - y.sum() + 1))
    for t in range(STEPS):
        look = w + (w - before) * t / (t + 3)
        gap = y - chance(grams.means(look * scale) + prior)
        step = scale * grams.sums(gap) - PULL * look / max(1, len(y)) * 10
        before, w = w, look + step / 4
    return w * scale


def chance(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def fit(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, steps: int = 12, offset: np.ndarray | float = 0.0) -> np.ndarray:
    """Logistic weights by Newton steps; offset: what is known of the logits already."""
    x = x.astype(np.float64)
    w = np.zeros(x.shape[1])
    for _ in range(steps):
        p = chance(x @ w + offset)
        grad = x.T @ (y - p) - ridge * w
        hess = (x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(w))
        step = np.linalg.solve(hess, grad)
        w += step
        if np.abs(step).max() < 1e-6:
            break
    return w


def calibrated(x: np.ndarray, y: np.ndarray, held_x: np.ndarray, held_y: np.ndarray, grams: Grams | None = None, held_grams: Grams | None = None) -> View:
    """A view whose scores are scaled on held-out labels."""
    weights = fit_grams(grams, y) if grams is not None else None
    extra = grams.means(weights) if grams is not None else np.zeros(len(y))
    view = View(fit(x, y, offset=extra), grams=weights)
    z = view.logits(held_x, held_grams.means(weights) if held_grams is not None else None)
    a, b = fit(np.stack([z, np.ones(len(z))], axis=1), held_y, ridge=1e-3)
    if a <= 0:  # held-out labels contradict the view: it knows the classes' shares alone
        a, b = 0.0, np.log((held_y.sum() + 1) / (len(held_y) - held_y.sum() + 1))
    return View(view.weights, float(a), float(b), weights)


@dataclass
class CoTrained:
    text: View | None
    meta: View | None
    prior: float
    #: (view, class) whose claims were right on held-out labels, so that they may teach the other view.
    trusted: tuple = ()

    def score(self, text: np.ndarray, meta: np.ndarray, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Chances of being good: by text, by metadata, and by both as independent evidence."""
        if self.text is None:
            same = np.full(len(text), self.prior)
            return same, same, same
        a, b = self.text.logits(text, gram_means(texts, self.text.grams)), self.meta.logits(meta)
        return chance(a), chance(b), chance(a + b - np.log(self.prior / (1 - self.prior)))


@dataclass
class Sample:
    """Features of some documents by id, and the labels that either view learns from (1 good, 0 bad)."""

    ids: list
    text: np.ndarray
    meta: np.ndarray
    grams: list
    for_text: dict
    for_meta: dict

    def grown(self, rows: list, for_text: dict, for_meta: dict) -> Sample:
        """With the features of more documents (doc_id, t, m, g, c) and pseudo-labels."""
        known = set(self.ids)
        rows = [r for r in rows if r["doc_id"] not in known]
        text, meta, grams = _unpacked(rows)
        return Sample([*self.ids, *[r["doc_id"] for r in rows]], np.concatenate([self.text, text]), np.concatenate([self.meta, meta]), [*self.grams, *grams], self.for_text | for_text, self.for_meta | for_meta)


def _unpacked(rows: list) -> tuple[np.ndarray, np.ndarray, list]:
    text = np.array([np.frombuffer(bytes(r["t"]), np.float32) for r in rows], np.float32).reshape(-1, TEXT)
    meta = np.array([np.frombuffer(bytes(r["m"]), np.float32) for r in rows], np.float32).reshape(-1, META)
    return text, meta, [(np.frombuffer(r["g"], np.uint16), np.frombuffer(r["c"], np.uint32)) for r in rows]


def fit_views(sample: Sample, truth: dict) -> CoTrained:
    """Both views on their own labels; every third true label is held out and scales the scores."""
    known = [i for i in sample.ids if i in truth]
    prior = (sum(truth[i] for i in known) + 1) / (len(known) + 2)
    held = set(known[::3])
    if len({truth[i] for i in known}) < 2:
        return CoTrained(None, None, prior)
    if len({truth[i] for i in held}) < 2 or len({truth[i] for i in known if i not in held}) < 2:
        held = set()
    place = {i: k for k, i in enumerate(sample.ids)}
    tests = sorted(held or known, key=place.get)
    test_rows, test_y = np.array([place[i] for i in tests]), np.array([float(truth[i]) for i in tests])
    grams, views = Grams.of(sample.grams), {}
    for name, x, marks in (("text", sample.text, sample.for_text), ("meta", sample.meta, sample.for_meta)):
        mine = sorted((i for i in marks if i not in held and i in place), key=place.get)
        rows, y = np.array([place[i] for i in mine]), np.array([float(marks[i]) for i in mine])
        own = (grams.take(rows), grams.take(test_rows)) if name == "text" else (None, None)
        views[name] = calibrated(x[rows], y, x[test_rows], test_y, *own)
    model = CoTrained(views["text"], views["meta"], prior)
    z = {"text": model.text.logits(sample.text[test_rows], grams.take(test_rows).means(model.text.grams)), "meta": model.meta.logits(sample.meta[test_rows])}
    for name, own in z.items():
        for good, share in ((True, prior), (False, 1 - prior)):
            lift = own - np.log(prior / (1 - prior))
            claims = lift >= np.log(SURE) if good else lift <= -np.log(SURE)
            right = (test_y[claims] == good).sum() if claims.any() else 0
            if right >= FEWEST and right >= max(0.9, (1 + share) / 2) * claims.sum():
                model.trusted += ((name, good),)
    return model


def _features(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    columns = [batch.column(batch.schema.get_field_index(c)).to_pylist() for c in ("text", "source", "lang", "n_chars")]
    text = np.stack([text_features(t or "") for t in columns[0]]) if batch.num_rows else np.zeros((0, TEXT), np.float32)
    meta = np.stack([meta_features(*m) for m in zip(*columns[1:], strict=True)]) if batch.num_rows else np.zeros((0, META), np.float32)
    return text, meta


def _sample(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        text, meta = _features(batch)
        found = []
        for i in range(batch.num_rows):
            _, bucket, _ = gram_buckets(batch.column(1).slice(i, 1))
            found.append(np.unique(bucket, return_counts=True))
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([r.tobytes() for r in text], pa.binary()), pa.array([r.tobytes() for r in meta], pa.binary()), pa.array([b.astype(np.uint16).tobytes() for b, _ in found], pa.binary()), pa.array([c.astype(np.uint32).tobytes() for _, c in found], pa.binary())], names=["doc_id", "t", "m", "g", "c"])


COLUMNS = ("doc_id", "text", "source", "lang", "n_chars")


def _drawn(docs: DataFrame, ids: DataFrame) -> list:
    """Features of the documents with the given ids, a bounded number; of rows that share an id, one."""
    rows = docs.select(*COLUMNS).join(F.broadcast(ids), "doc_id", "left_semi")
    return rows.mapInArrow(_sample, "doc_id long, t binary, m binary, g binary, c binary").groupBy("doc_id").agg(F.max(F.struct("t", "m", "g", "c")).alias("x")).select("doc_id", "x.*").orderBy(F.xxhash64(F.lit(23), "doc_id")).collect()


def _chances(model: CoTrained):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()
        for whole in batches:
            for start in range(0, whole.num_rows, 500):
                batch = whole.slice(start, 500)
                a, b, _ = model.score(*_features(batch), batch.column(1))
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(a), pa.array(b)], names=["doc_id", "source", "text_p", "meta_p"])

    return run


def _confident(docs: DataFrame, model: CoTrained, known: DataFrame, used: DataFrame, given: int, sure: float) -> DataFrame:
    """(doc_id, giver, good): the surest unlabelled documents of either class in the eyes of each view.

    All documents are scored.  Sources are dealt to SPREAD strata, and each stratum gives
    its `given` surest of a class, so small sources take part; ranks are cut before the
    shuffle (a window with a limit), so no stratum is ever gathered.
    """
    scores = docs.select(*COLUMNS).where("doc_id is not null").mapInArrow(_chances(model), "doc_id long, source string, text_p double, meta_p double")
    stratum = F.pmod(F.xxhash64("source"), F.lit(SPREAD))
    views = F.array(*[F.struct(F.lit(v).alias("giver"), F.col(f"{v}_p").alias("p")) for v in ("text", "meta")])
    odds, floor = model.prior / (1 - model.prior), 1e-9
    lift = (F.col("p") + floor) / (1 - F.col("p") + floor) / odds
    rows = scores.select("doc_id", stratum.alias("stratum"), F.explode(views).alias("v")).select("doc_id", "stratum", "v.giver", "v.p").withColumn("lift", lift)
    rows = rows.where((F.col("lift") >= sure) | (F.col("lift") <= 1 / sure)).withColumns({"good": F.col("lift") >= sure, "doubt": F.least("p", 1 - F.col("p"))})
    may = [(F.col("giver") == v) & (F.col("good") if good else ~F.col("good")) for v, good in model.trusted]
    rows = rows.where(reduce(lambda a, b: a | b, may, F.lit(False)))
    rows = rows.join(known, "doc_id", "left_anti").join(F.broadcast(used), "doc_id", "left_anti")
    nth = F.row_number().over(Window.partitionBy("stratum", "giver", "good").orderBy("doubt", F.xxhash64(F.lit(29), "doc_id"), "doc_id"))
    share = F.when(F.col("good"), F.lit(max(1, round(given * model.prior)))).otherwise(F.lit(max(1, round(given * (1 - model.prior)))))
    return rows.withColumn("nth", nth).where((F.col("nth") <= given) & (F.col("nth") <= share)).select("doc_id", "giver", "good")


def train(docs: DataFrame, labels: DataFrame, labelled: int = LABELLED, rounds: int = ROUNDS, given: int = GIVEN, sure: float = SURE) -> CoTrained:
    """Fits both views on at most `labelled` labelled documents, drawn by a hash of their ids, and lets them
    teach each other: in each round every unlabelled document is scored, and the surest ones of
    one view become training rows of the other."""
    scratch = Scratch(docs.sparkSession)
    order = F.xxhash64(F.lit(23), "doc_id")
    clean = labels.where("quality is not null and doc_id is not null").groupBy("doc_id").agg(F.min("quality").alias("label"))
    clean = scratch.save(clean, "labels")
    drawn = scratch.save(clean.join(docs.select("doc_id").distinct(), "doc_id", "left_semi").orderBy(order).limit(labelled), "drawn")
    truth = {r["doc_id"]: int(r["label"]) for r in drawn.collect()}
    rows = _drawn(docs, drawn.select("doc_id"))
    text, meta, grams = _unpacked(rows)
    sample = Sample([r["doc_id"] for r in rows], text, meta, grams, dict(truth), dict(truth))
    model = fit_views(sample, truth)
    for turn in range(rounds):
        if model.text is None or not model.trusted:
            break
        used = docs.sparkSession.createDataFrame([(i,) for i in sample.ids if i not in truth], "doc_id long")
        chosen = scratch.save(_confident(docs, model, clean.select("doc_id"), used, given, sure), f"chosen-{turn}")
        found = [tuple(r) for r in chosen.collect()]  # at most `given` for each stratum, view and class
        if not found:
            break
        marks = {v: {i: int(good) for i, giver, good in found if giver == v} for v in ("text", "meta")}
        sample = sample.grown(_drawn(docs, chosen.select("doc_id").distinct()), marks["meta"], marks["text"])
        model = fit_views(sample, truth)
    return model


def _scored(model: CoTrained, keep: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        forget()
        for whole in batches:
            for start in range(0, whole.num_rows, 500):
                batch = whole.slice(start, 500)
                texts = batch.column(batch.schema.get_field_index("text"))
                found = [np.round(x, 6) for x in model.score(*_features(batch), texts)]
                yield pa.RecordBatch.from_arrays([*batch.columns, *[pa.array(x) for x in found], pa.array(found[2] >= keep)], names=[*batch.schema.names, "text_score", "meta_score", "score", "kept"])

    return run


def quality_scores(docs: DataFrame, labels: DataFrame, keep: float = KEEP, model: CoTrained | None = None) -> DataFrame:
    """doc_id, text_score, meta_score, score and kept of every document.

    Null texts and fields count as empty.  Where labels lack a class, every score is the
    labels' share of good documents, drawn towards a half, and equal rows score equally.
    """
    model = model or train(docs, labels)
    rows = docs.select("doc_id", "text", "source", "lang", "n_chars")
    schema = "doc_id long, text string, source string, lang string, n_chars long, text_score double, meta_score double, score double, kept boolean"
    return rows.mapInArrow(_scored(model, keep), schema).select("doc_id", "text_score", "meta_score", "score", "kept")


def keep_good(docs: DataFrame, labels: DataFrame, keep: float = KEEP) -> DataFrame:
    """The documents that the classifier keeps, with all their columns, in one pass."""
    model, names = train(docs, labels), docs.columns
    used = {"text", "source", "lang", "n_chars"}
    own = {c: c if c in used else f"c{i}" for i, c in enumerate(names)}
    plain = docs.select([F.col(f"`{c}`").alias(own[c]) for c in names])
    added = [StructField("text_score", DoubleType()), StructField("meta_score", DoubleType()), StructField("score", DoubleType()), StructField("kept", BooleanType())]
    scored = plain.mapInArrow(_scored(model, keep), StructType([*plain.schema.fields, *added]))
    return scored.where("kept").select([F.col(own[c]).alias(c) for c in names])


__all__ = ["CoTrained", "View", "keep_good", "quality_scores", "train"]
