"""The pipeline's stages against their operators, one after another."""

from collections import Counter

import corpus_pipeline
import pytest

from pathmatch.llm import substring_dedup
from tests.llm.test_operators import cut_brute, near_brute

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark):
    docs, out = spark.read.parquet(f"{SF}/documents.parquet"), []
    for _, stage in corpus_pipeline.STAGES:
        before, docs = docs, stage(spark, docs, SF).cache()
        out.append((before, docs))
    return out


def test_stages_keep_the_columns(stages):
    for before, after in stages[:-1]:
        assert after.columns == before.columns and after.dtypes == before.dtypes


def test_near_duplicates_leave_one_of_each_group(stages):
    before, after = stages[1]
    rows = sorted((r["doc_id"], r["text"]) for r in before.collect())
    want = {k for k, (_, root) in near_brute(rows, 5, 80).items() if k == root}
    assert {r["doc_id"] for r in after.collect()} == want


def test_windows_are_cut(stages):
    before, after = stages[2]
    want = cut_brute([(r["doc_id"], r["text"]) for r in before.collect()], 20)
    got = {r["doc_id"]: len((r["text"] or "").encode().split()) for r in after.collect()}
    assert got == {k: n - m for k, (n, m, _) in want.items() if m < n or not n}
    assert substring_dedup.drop_repeated_windows(after).agg({"n_removed": "sum"}).first()[0] <= sum(m for _, m, _ in want.values())


def test_mix_repeats_rows_and_packing_takes_all(stages):
    before, after = stages[3]
    texts = {(r["doc_id"], r["text"]) for r in before.collect()}
    mixed = Counter((r["doc_id"], r["text"]) for r in after.collect())
    assert set(mixed) <= texts and max(mixed.values()) <= 2
    packed = Counter(r["doc_id"] for r in stages[4][1].where("piece = 0").collect())
    assert packed == Counter(r["doc_id"] for r in after.collect())


def test_run_equals_the_stages(spark, stages):
    got = corpus_pipeline.run(spark, SF).select("doc_id", "piece", "length", "ids_crc32").collect()
    assert Counter(got) == Counter(stages[4][1].select("doc_id", "piece", "length", "ids_crc32").collect())
