"""Each operator against brute force on rows with nulls, empty and long texts, ties, repeated rows and clashing columns."""

import hashlib
import random
import re
import string
import unicodedata
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from pathmatch.llm import audio, fingerprints, mixing, near_dedup, packing, quality, sharding, substring_dedup, token_counts, tokens, url_filter
from pathmatch.llm.components import components
from pathmatch.llm.common import Scratch

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, node long, kept boolean, h long, key string, row string"


def corpus(n=160, seed=3):
    """Prose with copies, near copies, shared passages, odd blanks, nulls and empty texts."""
    rng = random.Random(seed)
    words = ["".join(rng.choices(string.ascii_letters + "éß", k=rng.randint(1, 8))) for _ in range(400)]
    passage = " ".join(rng.choices(words, k=55))
    long = " ".join(rng.choices(words, k=9000))
    texts = []
    for i in range(n):
        if i % 9 == 4 and texts:
            texts.append(rng.choice(texts))
        elif i % 9 == 5 and texts and texts[-2]:
            parts = (texts[-2] or "a").split(" ")
            parts[rng.randrange(len(parts))] = "changed"
            texts.append(" ".join(parts))
        elif i % 9 == 6:
            texts.append(" ".join(rng.choices(words, k=30)) + "\n" + passage + "\t" + " ".join(rng.choices(words, k=rng.randint(0, 60))))
        elif i == 20:
            texts.append(long)
        elif i == 21:
            texts.append(long + " tail")
        elif i in (30, 31):
            texts.append(None)
        elif i in (40, 41):
            texts.append("")
        elif i in (42, 43):
            texts.append(" \t\x0b\x0c\r\n")
        elif i in (44, 45):
            texts.append("one two")
        elif i == 46:
            texts.append("same " * 100)
        else:
            texts.append(rng.choice([" ", "  ", "\n"]).join(rng.choices(words, k=rng.randint(1, 150))))
    sources = [None if i % 11 == 0 else f"src{rng.choice([0, 0, 0, 1, 2, 10])}" for i in range(n)]
    return [(i * 3, t, "en", s, len(t or ""), 7, 8, True, 9, "k", "r") for i, (t, s) in enumerate(zip(texts, sources, strict=True))]


@pytest.fixture(scope="module")
def rows():
    return corpus()


@pytest.fixture(scope="module")
def docs(spark, rows):
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def union(n):
    up = list(range(n))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    return up, root


def near_brute(rows, words, percent):
    low = str.maketrans(string.ascii_uppercase, string.ascii_lowercase)
    sets = []
    for _, text, *_ in rows:
        w = WORD.findall((text or "").translate(low))
        sets.append(frozenset(zip(*[w[i:] for i in range(words)], strict=False)) if len(w) >= words else frozenset([tuple(w)] if w else []))
    up, root = union(len(rows))
    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * both >= percent * len(sets[i] | sets[j]):
                up[max(root(i), root(j))] = min(root(i), root(j))
    return {r[0]: (len(sets[i]), rows[root(i)][0]) for i, r in enumerate(rows)}


@pytest.mark.parametrize("words", [4, 5])
def test_near_duplicates(docs, rows, words):
    got = {r["doc_id"]: r for r in near_dedup.near_duplicates(docs, words).collect()}
    want = near_brute(rows, words, 80)
    assert {k: (r["n_shingles"], r["component_id"]) for k, r in got.items()} == want
    assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in got.values())


def test_near_duplicates_of_chain_that_the_smallest_member_does_not_link(spark):
    """Members that are linked to each other and not to the smallest of their bucket are found in blocks."""
    rng = random.Random(5)
    base = [f"w{rng.random()}" for _ in range(400)]
    rows = [(0, " ".join(base[:300] + [f"x{i}" for i in range(100)]))]
    for i in range(1, 12):
        own = list(base)
        for _ in range(4):
            own[rng.randrange(400)] = f"y{rng.random()}"
        rows.append((i, " ".join(own)))
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 4).collect()}
    assert got == {k: v[1] for k, v in near_brute(rows, 4, 80).items()}


def test_near_duplicates_of_many_sizes_in_one_bucket(spark, monkeypatch):
    """Crowded buckets are cut by size class; links across the border of two classes stay."""
    monkeypatch.setattr(near_dedup, "SKETCH_ROWS", 6)
    monkeypatch.setattr(near_dedup, "BLOCK_ROWS", 4)
    rng = random.Random(8)
    base = [f"w{rng.random()}" for _ in range(900)]
    rows = []
    for i in range(60):
        own = base[: rng.randint(60, 900)]
        own[rng.randrange(len(own))] = f"y{rng.random()}"
        rows.append((i, " ".join(own + [f"z{i}-{j}" for j in range(rng.choice([0, 0, len(own) // 5]))])))
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 4).collect()}
    assert got == {k: v[1] for k, v in near_brute(rows, 4, 80).items()}


def test_near_copies_of_many_buckets_are_dealt_once(spark, monkeypatch):
    """Members that meet in most of their buckets go to the blocks once, not once for each bucket."""
    base = [f"w{i}" for i in range(300)]
    texts = [[f"c{i}" if j == 20 * i + 5 else w for j, w in enumerate(base)] for i in range(10)]
    texts += [[f"o{i}-{j}" if j % 30 == i else w for j, w in enumerate(base)] for i in range(20)]
    rows, dealt = [(i, " ".join(t)) for i, t in enumerate(texts)], []
    save = near_dedup.Scratch.save

    def seen(self, df, name):
        out = save(self, df, name)
        if name == "rest":
            dealt.extend(r["node"] for r in out.collect())
        return out

    monkeypatch.setattr(near_dedup.Scratch, "save", seen)
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 4).collect()}
    assert got == {i: 0 if i < 10 else i for i in range(30)}
    assert len(set(dealt)) > 10 and len(dealt) <= 3 * len(set(dealt))


def test_blocks_meet_where_sizes_can_link(spark):
    sizes = [1, 2, 3, 4, 5, 80, 99, 100, 101, 124, 125, 126, 1000, 1250, 1251, 2500]
    rows = spark.createDataFrame([(7, i, i, n) for i, n in enumerate(sizes * 3)], "band long, node long, comp long, n long")
    met = {}
    for r in near_dedup._block_pairs(rows, lambda members, _: F.ceil(members / 2), 80).collect():
        met.setdefault((r["left"], r["right"]), set()).add((r["node"], r["block"]))
    found = {(a, b) for (left, right), inside in met.items() for a, x in inside for b, y in inside if a < b and {x, y} == {left, right}}
    number = dict(enumerate(sizes * 3))
    near = {(a, b) for a in number for b in number if a < b and min(number[a], number[b]) * 100 >= 80 * max(number[a], number[b])}
    assert near <= found and len(found) < len(number) * (len(number) - 1) // 4
    whole = near_dedup._block_pairs(rows, lambda members, _: F.ceil(members / 100), 80)
    assert whole.count() == len(number) and whole.select("left", "right").distinct().count() == 1


def test_near_duplicates_odd_rows(spark, none):
    assert near_dedup.near_duplicates(none).count() == 0
    odd = spark.createDataFrame([(None, "a b c d e"), (1, "a b c d e"), (1, "a b c d e"), (2, "a b c d e"), (3, None), (None, None)], "doc_id long, text string")
    got = sorted(tuple(-1 if x is None else x for x in r) for r in near_dedup.near_duplicates(odd, 4).collect())
    assert got == sorted([(-1, 2, -1, True), (1, 2, 1, True), (1, 2, 1, True), (2, 2, 1, False), (3, 0, 3, True), (-1, 0, -1, True)])
    assert near_dedup.keep_first(odd).count() == 5


def test_bands_find_pairs_at_the_threshold():
    rng = np.random.default_rng(1)
    for n in (5, 40, 600):
        both = [rng.integers(0, 2**64, n, dtype=np.uint64) for _ in range(60)]
        cut = round(n * 0.8)
        half = cut + (n - cut) // 2
        tables = [near_dedup.registers(np.concatenate(s), np.repeat(np.arange(60), [len(x) for x in s]), 60) for s in ([np.unique(b[:half]) for b in both], [np.unique(np.concatenate([b[:cut], b[half:]])) for b in both])]
        a, b = map(near_dedup.band_keys, tables)
        assert ((a == b) & (a != 0)).any(axis=1).all()
        assert abs(near_dedup.jaccard_estimate(*tables).mean() - 0.8) < 0.05


def test_components(spark):
    rng = random.Random(2)
    links = [(rng.randrange(300), rng.randrange(300)) for _ in range(250)] + [(i, i + 1) for i in range(400, 470)]
    up, root = union(500)
    for a, b in links:
        up[max(root(a), root(b))] = min(root(a), root(b))
    got = {r["node"]: r["root"] for r in components(spark.createDataFrame(links, "a long, b long"), Scratch(spark), "t").collect()}
    assert got == {x: root(x) for link in links if link[0] != link[1] for x in link}


def cut_brute(rows, length):
    seen, out = set(), {}
    for i, text, *_ in sorted(rows, key=lambda r: r[0]):
        w = WORD.findall(text or "")
        gone = [False] * len(w)
        for k in range(len(w) - length + 1):
            key = tuple(w[k : k + length])
            if key in seen:
                gone[k : k + length] = [True] * length
            seen.add(key)
        kept = [x for x, g in zip(w, gone, strict=True) if not g]
        out[i] = (len(w), len(w) - len(kept), hashlib.sha256(" ".join(kept).encode()).hexdigest())
    return out


@pytest.mark.parametrize("length", [8, 20])
def test_repeated_windows(docs, rows, length):
    got = {r["doc_id"]: tuple(r)[1:] for r in substring_dedup.drop_repeated_windows(docs, length).collect()}
    want = cut_brute(rows, length)
    assert got == want
    assert sum(v[1] for v in want.values()) > 500


def test_repeated_windows_odd_rows(spark, none):
    assert substring_dedup.drop_repeated_windows(none).count() == 0
    text = " ".join(f"w{i}" for i in range(25))
    odd = spark.createDataFrame([(None, text), (5, text), (6, "x " + text), (7, None)], "doc_id long, text string")
    got = {r["doc_id"]: r["n_removed"] for r in substring_dedup.drop_repeated_windows(odd).collect()}
    assert got == {None: 0, 5: 25, 6: 25, 7: 0}
    with pytest.raises(ValueError):
        substring_dedup.drop_repeated_windows(odd, 10)


def test_without_repeats_keeps_columns_and_untouched_texts(docs, rows):
    out = substring_dedup.without_repeats(docs)
    assert out.columns == docs.columns
    want, before = cut_brute(rows, 20), {r[0]: r[1] for r in rows}
    for r in out.collect():
        words = WORD.findall(r["text"] or "")
        assert hashlib.sha256(" ".join(words).encode()).hexdigest() == want[r["doc_id"]][2]
        if not want[r["doc_id"]][1]:
            assert r["text"] == before[r["doc_id"]]


@pytest.mark.parametrize("shards", [1, 7, 40])
def test_shards(docs, rows, shards):
    got = sharding.shard_documents(docs, shards).collect()
    size = {r[0]: len((r[1] or "").encode()) + 16 for r in rows}
    assert {r["doc_id"]: r["size"] for r in got} == size
    assert all(r["text_crc32"] == zlib.crc32((rows[r["doc_id"] // 3][1] or "").encode()) for r in got)
    load, slots = Counter(), defaultdict(list)
    for r in got:
        load[r["shard"]] += r["size"]
        slots[r["shard"]].append(r["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    ideal = sum(size.values()) / shards
    second = sorted(size.values())[-2]
    assert max(load.values()) <= max(max(size.values()), ideal * (1 + sharding.LARGE_SHARE) + min(second, ideal * sharding.LARGE_SHARE))


def test_shards_of_one_hot_key_and_of_nothing(spark, none):
    hot = spark.createDataFrame([(7, "same text") for _ in range(9000)] + [(i, f"text {i}") for i in range(1000)], "doc_id long, text string")
    load = [r[1] for r in sharding.shard_documents(hot, 8).groupBy("shard").agg(F.sum("size")).collect()]
    assert len(load) == 8 and max(load) < 1.02 * min(load)
    assert sharding.shard_documents(none).count() == 0
    nulls = spark.createDataFrame([(None, None), (None, "a")], "doc_id long, text string")
    assert sorted(r["size"] for r in sharding.shard_documents(nulls, 3).collect()) == [16, 17]


def test_mix(docs, rows):
    got = mixing.mixed_sizes(docs).collect()
    words = {r[0]: len(WORD.findall(r[1] or "")) for r in rows}
    by = defaultdict(int)
    for r in rows:
        by[r[3]] += words[r[0]]
    want = mixing.targets(dict(by))
    taken = Counter()
    for r in got:
        assert r["size"] == words[r["doc_id"]] and r["source_size"] == by[r["source"]]
        assert r["target"] == pytest.approx(want[r["source"]]) and r["taken"] <= 2 * r["size"]
        taken[r["source"]] += r["taken"]
    longest = max(words.values())
    assert all(abs(taken[s] - t) <= longest for s, t in want.items())
    assert sum(want.values()) == pytest.approx(1.5 * sum(by.values()))
    assert sorted(map(str, got)) == sorted(map(str, mixing.mixed_sizes(docs.repartition(5)).collect()))
    assert [r["positions"][0] for r in got if r["positions"]] == sorted(r["positions"][0] for r in got if r["positions"])
    order = sorted((s for s in by if s is not None)) + [s for s in by if s is None]
    grid = np.linspace(0, 1, 100001)
    for r in got:
        assert r["taken"] == len(r["positions"]) * r["size"] and list(r["positions"]) == sorted(r["positions"])
    for i, source in enumerate(order):
        knots = mixing.SCHEDULES[i % len(mixing.SCHEDULES)]
        rate = np.interp(grid, [k[0] for k in knots], [k[1] for k in knots])
        demand = want[source] * np.concatenate([[0], np.cumsum((rate[1:] + rate[:-1]) / 2)]) / ((rate[1:] + rate[:-1]) / 2).sum()
        line = sorted((r["positions"][0], r["size"]) for r in got if r["source"] == source and r["positions"])
        so_far = 0
        for at, size in line:
            assert size == 0 or abs(np.interp(at, grid, demand) - (so_far + size / 2)) <= 0.01 * max(1, want[source]) + 1
            so_far += size
    out = mixing.mix(docs)
    assert out.columns == docs.columns
    assert Counter(r["doc_id"] for r in out.collect()) == Counter({r["doc_id"]: c for r in got if (c := r["taken"] // r["size"] if r["size"] else None)}) + Counter(r["doc_id"] for r in out.collect() if not words[r["doc_id"]])


def test_mix_of_shared_ids_and_clashing_names(spark):
    rows = [(None, f"w{i} x y", None, i) for i in range(300)] + [(7, f"v{i} x", "a", i) for i in range(300)] + [(8, None, "a", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, _position long")
    got = mixing.mixed_sizes(docs).collect()
    assert len(got) == 601 and len({r["target"] for r in got}) == 2
    for source in (None, "a"):
        mine = [r for r in got if r["source"] == source]
        assert abs(sum(r["taken"] for r in mine) - mine[0]["target"]) <= 3
    assert mixing.mix(docs).columns == docs.columns
    assert mixing.mix(docs.limit(0)).count() == mixing.mixed_sizes(docs.limit(0)).count() == 0


def test_written_shards_keep_every_record(spark, tmp_path):
    rows = [(1, "same", 5)] * 40 + [(None, None, 6)] * 3 + [(i, "t" * i, 7) for i in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, shard long").repartition(4)
    sharding.write_shards(docs, str(tmp_path / "out"), 5)
    back = spark.read.parquet(str(tmp_path / "out")).collect()
    assert Counter(tuple(r["record"]) for r in back) == Counter(rows)
    slots = defaultdict(list)
    for r in back:
        slots[r["shard"]].append(r["slot"])
    assert len(slots) == 5 and all(sorted(x) == list(range(len(x))) for x in slots.values())


def test_targets_stop_at_twice_the_size_and_reshare():
    assert mixing.targets({"a": 10, "b": 100, None: 100}) == pytest.approx({"a": 20, "b": 295 / 3, None: 590 / 3})
    assert mixing.targets({}) == {}


def test_schedule_is_inverted(spark):
    knots = mixing.SCHEDULES[1]
    row = spark.range(101).select((F.col("id") / 100).alias("p")).select("p", mixing._time(F.col("p"), knots).alias("t")).collect()
    grid = np.linspace(0, 1, 200001)
    rate = np.interp(grid, [k[0] for k in knots], [k[1] for k in knots])
    area = np.cumsum(rate) / rate.sum()
    for r in row[1:-1]:
        assert r["t"] == pytest.approx(np.interp(r["p"], area, grid), abs=1e-3)


def test_audio(docs, rows):
    got = {r["doc_id"]: r for r in audio.audio_digests(docs).collect()}
    by_text = defaultdict(set)
    for i, text, *_ in rows:
        data = (text or "").encode()
        payload = data + bytes(max(64, -(-len(data) // 64) * 64) - len(data))
        r = got[i]
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(data), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))
        media = audio.to_wave(payload)
        assert audio.from_wave(media)[0] == payload and r["media_sha256"] == hashlib.sha256(media).hexdigest() and r["media_bytes"] == len(media)
        by_text[text or ""].add((r["feature"], tuple(r["mel"]), tuple(map(tuple, r["spans"]))))
        frames = int(re.match(r"frames=(\d+)", r["feature"])[1])
        assert len(r["mel"]) == -(-frames // audio.TENSOR_FRAMES) * audio.TENSOR_FRAMES * audio.BANDS
        mel = audio.log_mel(audio.resample((np.frombuffer(payload, np.uint8) - 128.0) / 128, audio.RATE, audio.TARGET_RATE), audio.mel_filters())
        assert mel.shape[0] == frames and np.allclose(mel, np.array(r["mel"]).reshape(-1, audio.BANDS)[:frames], atol=1e-3)
        assert all(a < b <= frames * audio.STEP / audio.TARGET_RATE + 1e-9 for a, b in r["spans"]) and r["spans"]
    assert all(len(x) == 1 for x in by_text.values())


def test_audio_blocks_and_resampling(docs, none):
    blocks = audio.audio_features(audio.stored_audio(docs)).collect()
    assert all(len(b["mel"]) == audio.TENSOR_FRAMES * audio.BANDS and b["start"] < b["end"] for b in blocks)
    assert audio.tensors(np.zeros((70, audio.BANDS))).type == pa.fixed_shape_tensor(pa.float32(), (audio.TENSOR_FRAMES, audio.BANDS))
    for rate, target in ((16000, 12000), (16000, 8000), (8000, 12000), (44100, 8000)):
        noise = np.random.default_rng(rate).normal(size=3000)
        whole = audio.resample(noise, rate, target)
        assert np.allclose(whole, np.concatenate([audio.resample(noise, rate, target, a, min(len(whole), a + 333)) for a in range(0, len(whole), 333)]))
        t = np.arange(rate) / rate
        y = audio.resample(np.sin(2 * np.pi * 440 * t), rate, target)
        u = np.arange(len(y)) / target
        assert np.abs(y - np.sin(2 * np.pi * 440 * u))[200:-200].max() < 5e-3
    loud = np.concatenate([np.zeros(4000), np.ones(4000), np.zeros(4000)]) * np.sin(np.arange(12000))
    assert len(audio.spans(audio.log_mel(loud, audio.mel_filters()))) == 1
    assert audio.audio_digests(none).count() == 0


def test_audio_of_a_very_long_text_needs_little_memory(spark):
    import tracemalloc

    media = audio.to_wave(audio.padded(b"a long text " * (1 << 20)))
    tracemalloc.start()
    payload, mel, found = audio.analyse(media, audio.mel_filters())
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert len(payload) == 12 << 20 and (len(mel) - 1) * audio.STEP + audio.FRAME >= 9 << 20 and found and peak < 100 << 20
    odd = spark.createDataFrame([(None, "a"), (3, "b"), (3, "c"), (3, "c"), (4, None)], "doc_id long, text string")
    rows = audio.audio_digests(odd).collect()
    assert len(rows) == 5 and sorted(r["n_bytes"] for r in rows) == [0, 1, 1, 1, 1]
    column = pa.array([r["mel"] for r in rows], pa.list_(pa.float32()))
    assert audio.as_tensors(column).type == pa.fixed_shape_tensor(pa.float32(), (audio.TENSOR_FRAMES, audio.BANDS))


ODD = ["a<|endoftext|>b  c", "don't 'S it's 12", "\u0301 a \u0301b", "Σας ΣΑΣ", "x\x1cy\x85z \u3000q", "", None, "é" * 50, "!!%% **"]


def test_word_tokenizer_equals_the_library():
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(tokens.default_path())
    mine = tokens.WordTokenizer(tokens.default_path())
    for text in [*ODD, *[r[1] for r in corpus(60, 9)]]:
        want = np.array(library.encode(text or "", add_special_tokens=False).ids, "<u4").tobytes()
        assert mine.ids(text) == want


def test_token_counts(docs, rows, none):
    mine = tokens.WordTokenizer(tokens.default_path())
    lengths = sorted(len(mine.ids(r[1])) // 4 for r in rows)
    totals = token_counts.context_totals(docs).cache()
    for r in totals.collect():
        n = r["length"]
        assert r["documents"] == lengths.count(n) and r["tokens"] == n * lengths.count(n)
        assert r["documents_at_least"] == sum(x >= n for x in lengths) and r["tokens_at_least"] == sum(x for x in lengths if x >= n)
        assert r["truncated_tokens"] == sum(min(x, n) for x in lengths)
    for limit in (0, 1, 77, 1024, 10**6):
        assert token_counts.truncated_total(totals, limit) == sum(min(x, limit) for x in lengths)
    assert token_counts.length_quantile(totals, 0.5) == lengths[(len(lengths) + 1) // 2 - 1]
    assert token_counts.context_totals(none).count() == 0


def canonical_brute(text):
    folded = unicodedata.normalize("NFKC", unicodedata.normalize("NFKC", text or "").casefold())
    return re.sub(r"\s+", " ", folded).strip()


def test_fingerprints(spark, none):
    texts = ["Straße  Ｘ", "STRASSE x ", "strasse\u00a0x", "other", None, "", " \u2003 ", "ﬁne", "FINE", "é", "e\u0301", "a b", "a\tb"]
    rows = [(i, t) for i, t in enumerate(texts)]
    got = {r["doc_id"]: r["fingerprint"] for r in fingerprints.fingerprints(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, a in rows:
        for j, b in rows:
            assert (got[i] == got[j]) == (canonical_brute(a) == canonical_brute(b)), (a, b)
    assert fingerprints.edited_fingerprints(none).count() == 0


def test_unequal_texts_of_one_hash_are_told_apart(spark):
    texts = spark.createDataFrame([((1, 2), "a"), ((1, 2), "b"), ((1, 2), "a"), ((3, 4), "c")], "wide struct<a:bigint,b:bigint>, canon string")
    got = {r["canon"]: r["rank"] for r in fingerprints.collisions(texts, Scratch(spark)).collect()}
    assert got == {"b": 1}
    assert fingerprints.collisions(texts.where("canon <> 'b'"), Scratch(spark)).count() == 0


def test_edited_texts_that_collide_are_told_apart(spark, monkeypatch):
    """With a hash of one value for all, only the bytes tell texts apart, own and edited ones."""
    monkeypatch.setattr(fingerprints, "wide_hash", lambda c: F.struct(F.xxhash64(F.length(c)).alias("a"), F.lit(0).cast("long").alias("b")))
    texts = ["abcdef", "abcdeg", "ABCDEF", "xyzxyz", None, "", "abcdxy"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r for r in fingerprints.edited_fingerprints(docs).collect()}
    form, mark = {}, {}
    for i, text in enumerate(texts):
        text, nxt = text or "", texts[i - 1] or ""
        form[i], form[i, "edited"] = canonical_brute(text), canonical_brute(text[: len(text) - len(text) // 3] + nxt[: len(text) // 3])
        mark[i], mark[i, "edited"] = got[i]["fingerprint"], got[i]["edited_fingerprint"]
        assert got[i]["near_edited"] == float(form[i] == form[i, "edited"]) and got[i]["near_next"] == float(form[i] == canonical_brute(nxt))
    for a in form:
        for b in form:
            assert (mark[a] == mark[b]) == (form[a] == form[b]), (a, b)


def test_edited_fingerprints(docs, rows, monkeypatch):
    monkeypatch.setattr(fingerprints, "ROWS_PER_BLOCK", 20)
    got = {r["doc_id"]: r for r in fingerprints.edited_fingerprints(docs).collect()}
    order = sorted(rows, key=lambda r: -r[0])
    for k, r in enumerate(order):
        text, nxt = r[1] or "", order[(k + 1) % len(order)][1] or ""
        third = len(text) // 3
        edited = text[: len(text) - third] + nxt[:third]
        mine = got[r[0]]
        assert (mine["n_chars"], mine["edited_sha256"]) == (len(text), hashlib.sha256(edited.encode()).hexdigest())
        assert mine["near_edited"] == float(canonical_brute(text) == canonical_brute(edited)) == float(mine["fingerprint"] == mine["edited_fingerprint"])
        assert mine["near_next"] == float(canonical_brute(text) == canonical_brute(nxt))


def test_quality_learns_and_keeps_clean(spark):
    rng = random.Random(4)
    words = ["".join(rng.choices(string.ascii_lowercase, k=5)) for _ in range(300)]
    rows, labels = [], []
    for i in range(700):
        good = rng.random() < 0.8
        text = " ".join(rng.choices(words, k=80))
        rows.append((i, text if good else text.upper().replace(" ", "!! "), "en", rng.choice(["a", "b"]), 400))
        if i % 2:
            labels.append((i, int(good), 0))
    truth = {r[0]: "!!" not in r[1] for r in rows}
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    known = spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    got = {r["doc_id"]: r for r in quality.quality_scores(docs, known).collect()}
    held = [i for i in truth if i % 2 == 0]
    assert sum(got[i]["kept"] == truth[i] for i in held) / len(held) > 0.98
    kept = quality.keep_good(docs.withColumn("score", F.lit("clash")), known)
    assert {r["doc_id"] for r in kept.collect()} == {i for i, r in got.items() if r["kept"]} and kept.columns == [*docs.columns, "score"]


def test_quality_on_held_out_labels(spark):
    """Half of the given labels train, the other half judge; the exchange does no harm."""
    sf = "/root/testdata/sf0.01"
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    known, held = labels.where("doc_id % 2 = 0"), {r["doc_id"]: r["quality"] for r in labels.where("doc_id % 2 = 1").collect()}
    right = {}
    for rounds in (0, quality.ROUNDS):
        model = quality.train(docs, known, rounds=rounds)
        rows = [r for r in quality.quality_scores(docs, known, model=model).collect() if r["doc_id"] in held]
        right[rounds] = sum(r["kept"] == bool(held[r["doc_id"]]) for r in rows) / len(rows)
        assert sum(r["kept"] for r in rows if held[r["doc_id"]]) >= 0.97 * sum(map(bool, held.values()))
    assert min(right.values()) > 0.96 and right[quality.ROUNDS] >= right[0] - 0.005


def test_pseudo_labels_come_from_all_documents(spark):
    """Every stratum gives its surest unlabelled documents, however many there are."""
    rng = random.Random(9)
    words = {True: [f"good{i}" for i in range(40)], False: [f"bad{i}" for i in range(40)]}
    rows = [(i, " ".join(rng.choices(words[i % 4 > 0], k=60)), "en", f"s{i // 4 % 6}", 300) for i in range(3000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(5)
    truth = {i: int(i % 4 > 0) for i in range(0, 400)}
    known = spark.createDataFrame([(i, y) for i, y in truth.items()], "doc_id long, quality int")
    model = quality.train(docs, known, rounds=0)
    none = spark.createDataFrame([], "doc_id long")
    picked = quality._confident(docs, model, known.select("doc_id"), none, 4, quality.SURE).collect()
    assert {r["giver"] for r in picked} == {"text"} and all(r["doc_id"] >= 400 and r["good"] == (r["doc_id"] % 4 > 0) for r in picked)
    assert len({r["doc_id"] // 4 % 6 for r in picked}) >= 4 and max(Counter((r["doc_id"] // 4 % 6, r["good"]) for r in picked).values()) <= 4
    odd = spark.createDataFrame([(None, None, None, None, None), (1, "", None, None, None), (1, "x", "en", "s", 5), (1, "x", "en", "s", 5)], "doc_id long, text string, lang string, source string, n_chars long")
    assert quality.quality_scores(odd, known, model=model).count() == 4


def test_quality_without_labels_or_rows(spark, docs, none):
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert quality.keep_good(docs, labels).count() == docs.count()
    assert quality.quality_scores(none, labels).count() == 0
    one = spark.createDataFrame([(0, 1, 0), (3, 1, 0)], "doc_id long, quality int, toxic int")
    assert quality.quality_scores(docs, one).where("not kept").count() == 0


def check_packing(got, texts, capacity):
    mine = tokens.WordTokenizer(tokens.default_path())
    pieces, fill = defaultdict(dict), defaultdict(list)
    for r in got:
        pieces[r["doc_id"]][r["piece"]] = r
        fill[r["sequence_id"]].append((r["offset"], r["length"]))
    for i, text in texts:
        ids = mine.ids(text) + (1).to_bytes(4, "little")
        own = pieces[i]
        assert len(own) == -(-len(ids) // (4 * capacity))
        for k, r in own.items():
            part = ids[4 * capacity * k : 4 * capacity * (k + 1)]
            assert (r["start"], r["length"], r["ids_crc32"]) == (k * capacity, len(part) // 4, zlib.crc32(part))
    for spots in fill.values():
        at = 0
        for offset, length in sorted(spots):
            assert offset == at
            at += length
        assert at <= capacity
    return len(fill), sum(r["length"] for r in got)


@pytest.mark.parametrize("capacity", [64, 4096])
def test_packing(docs, rows, none, capacity):
    got = packing.pack(docs, capacity).collect()
    used, total = check_packing(got, [r[:2] for r in rows], capacity)
    assert used <= -(-total // capacity) * 1.1 + 1
    assert packing.pack(none).count() == 0


def test_genetic_steps_keep_pieces_and_never_lose_to_best_fit():
    rng = random.Random(7)
    for seed in range(5):
        pieces = Counter(rng.choice([rng.randint(1, 100), rng.randint(30, 60)]) for _ in range(400))
        start = packing.best_fit(pieces, 100)
        found = packing.evolve(pieces, 100, seed, [], 8, 4)
        child = packing.crossover(start, packing.mutate(start, 100, rng), pieces, 100, rng)
        for packed in (start, found, child):
            count = Counter()
            for pattern, copies in packed.items():
                assert packing.room(pattern, 100) >= 0
                for n, k in pattern:
                    count[n] += k * copies
            assert count == pieces
        assert sum(found.values()) <= sum(start.values())


def test_islands_beat_best_fit_where_it_misses_the_optimum(spark):
    """Forty bins of three pieces each: best fit needs 47, the islands come near the optimum."""
    rng, pieces = random.Random(1), Counter()
    for _ in range(40):
        a = rng.randint(380, 490)
        b = rng.randint(250, (1000 - a) // 2)
        pieces.update((a, b, 1000 - a - b))
    plain = sum(packing.best_fit(pieces, 1000).values())
    found = packing.plan_bins(spark, pieces, 1000, islands=3, epochs=3, generations=40, population=6)
    count = Counter()
    for pattern, copies in found.items():
        count.update({n: k * copies for n, k in pattern})
    assert count == pieces and 40 <= sum(found.values()) <= plain - 3


def test_islands_run_where_best_fit_meets_the_bound(spark):
    pieces = Counter({50: 2, 30: 4, 20: 4})
    found = packing.plan_bins(spark, pieces, 100)
    assert sum(found.values()) == 3 and packing.plan_bins(spark, {}, 100) == {}


def rule_brute(host, path):
    best = None
    for h, p, verdict in url_filter.RULES:
        if (host == h or host.endswith("." + h)) and path.startswith(p) and (best is None or len(h + p) > len(best[0])):
            best = (h + p, verdict)
    return best


def test_url_rules(spark):
    urls = ["http://a.example.net/en/1", "http://a.example.net/fr/1", "http://EXAMPLE.net", "x://net/", "http://b.example.com/de/?q=/en/", "http://c.org/fr/#x", "http://c.org?fr/", "nothing", None, "http://", "http://é.NET/EN/", "http://a://b/net", "http://notnet/", "http://h.example.com/de"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r["page_id"]: r for r in url_filter.judge_urls(pages, spark.createDataFrame([(0, 1)], "page_id long, good int")).collect()}
    for i, url in enumerate(urls):
        at = (url or "").find("://")
        rest = url[at + 3 :] if at >= 0 else ""
        host = re.match(r"[^/?#]*", rest).group()
        path = re.match(r"[^?#]*", rest[len(host) :]).group()
        host = host.translate(str.maketrans(string.ascii_uppercase, string.ascii_lowercase))
        assert (got[i]["host"], got[i]["path"]) == (host, path)
        want = rule_brute(host, path)
        assert got[i]["rule"] == (want and want[0])
        assert got[i]["verdict"] == want[1] if want else got[i]["verdict"] in ("allow", "block")


def test_reputation_shrinks_and_bad_hosts_fall(spark):
    rows = [("good.a.com", 1)] * 200 + [("bad.b.com", 0)] * 190 + [("bad.b.com", 1)] * 10 + [("new.a.com", None)] + [("fresh.b.com", None)] + [("one.b.com", 1)]
    got = {r["host"]: r for r in url_filter.host_reputation(spark.createDataFrame(rows, "host string, good int")).collect()}
    assert got["good.a.com"]["bound"] > 0.9 > 0.2 > got["bad.b.com"]["bound"]
    assert got["new.a.com"]["mean"] > got["fresh.b.com"]["mean"]
    assert got["one.b.com"]["mean"] < 1 and got["new.a.com"]["n"] == 0
    assert url_filter.judge_urls(spark.createDataFrame([], "page_id long, url string"), spark.createDataFrame([], "page_id long, good int")).count() == 0


def test_posterior_quantile(spark):
    """Against a fine sum over the density."""
    cases = [(0.05, 3.0), (0.7, 0.4), (1.0, 1.0), (3.0, 0.2), (12.5, 30.0), (400.0, 7.0), (9000.0, 11000.0)]
    rows = spark.createDataFrame(cases, "a double, b double").select("a", "b", url_filter.lower_bound(F.col("a"), F.col("b")).alias("q")).collect()
    for r in rows:
        u = np.linspace(-400, 40, 4_000_001)
        log = -r["a"] * np.logaddexp(0, -u) - r["b"] * np.logaddexp(0, u)
        mass = np.cumsum(np.exp(log - log.max()))
        want = 1 / (1 + np.exp(-u[np.searchsorted(mass, url_filter.BELOW * mass[-1])]))
        assert r["q"] == pytest.approx(want, abs=4e-3), (r["a"], r["b"])
    edge = spark.createDataFrame([(0.0, 2.0), (2.0, 0.0)], "a double, b double").select(url_filter.lower_bound(F.col("a"), F.col("b"))).collect()
    assert [r[0] for r in edge] == [0.0, 1.0]


def test_domains_suffixes_and_odd_pages(spark):
    hosts = {"a.b.co.uk": ("b.co.uk", "co.uk"), "co.uk": ("co.uk", "co.uk"), "x.y.com": ("y.com", "com"), "com": ("com", "com"), "10.0.0.1": ("10.0.0.1", "0-9"), "10.0.0.1:80": ("10.0.0.1:80", "0-9"), "": ("", "")}
    d, x = url_filter.domain_and_suffix(F.col("h"))
    assert {r["h"]: (r["d"], r["x"]) for r in spark.createDataFrame([(h,) for h in hosts], "h string").select("h", d.alias("d"), x.alias("x")).collect()} == hosts
    pages = spark.createDataFrame([(None, "http://a.co.uk/"), (None, None), (1, "http://b.co.uk/"), (1, "http://b.co.uk/")], "page_id long, url string")
    got = url_filter.judge_urls(pages, spark.createDataFrame([(1, 1), (1, 0), (None, 1), (2, None)], "page_id long, good int")).collect()
    assert len(got) == 4 and sorted(r["host"] for r in got) == ["", "a.co.uk", "b.co.uk", "b.co.uk"] and all(r["verdict"] in ("allow", "block") for r in got)
