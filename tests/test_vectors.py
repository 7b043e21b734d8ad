"""Pairs of alike vectors in blocks, against brute force."""

import numpy as np
import pytest

from pathmatch.model import Pattern
from pathmatch.operators import vectors
from pathmatch.plans import variants

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("upper", [1, 2])
def test_alike_within_equals_brute_force(spark, monkeypatch, upper):
    for name, n in (("SIDE", 20), ("MIDDLES", 50), ("STEP", 16), ("GATHERED", 7)):
        monkeypatch.setattr(vectors, name, n)
    x = np.random.default_rng(3).normal(size=(150, 8)).round(3)
    x[7] = 0
    x[90:100] = x[5]
    rows = spark.createDataFrame([(i * 3, v.tolist()) for i, v in enumerate(x)], "id long, x array<double>")
    ids = lambda own: spark.createDataFrame([(int(i) * 3,) for i in own], "v long")
    left, right = range(0, 100), range(60, 150, 2)
    got = [tuple(r) for r in vectors.alike_within(rows, ids(left), ids(right), upper, 0.7, 150, (len(left), len(right))).collect()]
    unit = x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)
    step = unit @ unit.T >= 0.7
    near = step if upper == 1 else (step.astype(int) @ step.astype(int)) > 0
    assert sorted(got) == sorted((i * 3, j * 3) for i in left for j in right if i != j and near[i, j])


def test_bounded_sim_builds_no_graph(spark, monkeypatch):
    monkeypatch.setattr(variants, "match", None)
    p = Pattern.of(["0", "1", "2"], [(1, 2, 2), (2, 3)])
    assert variants.bounded_similar(spark, SF, p, {1: 0, 2: 1, 3: 2}).count() > 0
