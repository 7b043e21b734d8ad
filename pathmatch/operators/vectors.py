"""Pairs of vectors one or two steps of likeness apart, found from the vectors without the graph of all alike ones."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Vectors of a block of one side, and of a block of middles: a task holds two sides and a block of middles.
SIDE, MIDDLES = 4096, 16384
#: Middles compared at once, and rows of bits gathered at once.
STEP, GATHERED = 2048, 32768
#: Parts in which the pairs of two blocks are made.
PARTS = 16


def _unit(rows: pd.DataFrame) -> np.ndarray:
    x = np.array(rows["x"].tolist(), np.float64).reshape(len(rows), -1)
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)


def _packed(hit: np.ndarray) -> np.ndarray:
    """Each row of a truth matrix as 64-bit words."""
    return np.packbits(np.pad(hit, ((0, 0), (0, -hit.shape[1] % 64))), axis=1).view(np.uint64)


def _joined(left: np.ndarray, right: np.ndarray, middle: np.ndarray, least: float) -> np.ndarray:
    """As bits of each left vector, the right ones that have a middle alike to both."""
    out = np.zeros((len(left), -(-len(right) // 64)), np.uint64)
    for at in range(0, len(middle), STEP):
        some = middle[at : at + STEP]
        i, m = np.nonzero(left @ some.T >= least)
        far = _packed(some @ right.T >= least)
        for k in range(0, len(i), GATHERED):
            own, first = np.unique(i[k : k + GATHERED], return_index=True)
            out[own] |= np.bitwise_or.reduceat(far[m[k : k + GATHERED]], first, axis=0)
    return out


def alike_within(vectors: DataFrame, left: DataFrame, right: DataFrame, upper: int, least: float, total: int, sizes: tuple[int, int]) -> DataFrame:
    """(vi, vj) of left (v) and right (v), vi <> vj, at most one or two steps apart; a step joins vectors (id, x) whose cosine is at least `least`.

    A vector is alike to itself, so that two steps contain one.  Blocks of left, right and middles have bounded sizes;
    what each block of middles joins comes as bits, and these are united before pairs are made.
    """
    if upper not in (1, 2):
        raise ValueError("one or two steps")
    n = {"l": -(-sizes[0] // SIDE) or 1, "r": -(-sizes[1] // SIDE) or 1, "m": (-(-total // MIDDLES) or 1) if upper == 2 else 1}

    def dealt(rows: DataFrame, role: str) -> DataFrame:
        out = rows.select("id", "x", F.lit(role).alias("role"))
        for k, blocks in n.items():
            out = out.withColumn(k, F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int") if k == role else F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
        return out

    side = lambda rows: vectors.join(rows.select(F.col("v").alias("id")), "id", "left_semi")
    rows = dealt(side(left), "l").unionByName(dealt(side(right), "r"))
    rows = rows.unionByName(dealt(vectors, "m")) if upper == 2 else rows

    def compare(key: tuple, own: pd.DataFrame) -> pd.DataFrame:
        own = own.sort_values("id")
        a, b, m = (own[own["role"] == role] for role in "lrm")
        if not len(a) or not len(b):
            return pd.DataFrame({"l": [], "r": [], "v": [], "bits": []})
        bits = _joined(_unit(a), _unit(b), _unit(m), least) if upper == 2 and len(m) else _packed(_unit(a) @ _unit(b).T >= least) if upper == 1 else np.zeros((0, 1), np.uint64)
        some = bits.any(axis=1)
        return pd.DataFrame({"l": key[0], "r": key[1], "v": a["id"].to_numpy()[: len(bits)][some], "bits": [x.tobytes() for x in bits[some]]})

    found = rows.groupBy("l", "r", "m").applyInPandas(compare, "l int, r int, v long, bits binary")
    found = found.withColumn("part", F.pmod(F.xxhash64("v"), F.lit(PARTS)).cast("int"))
    ends = dealt(side(right), "r").where("m = 0").select("id", "l", "r", F.explode(F.sequence(F.lit(0), F.lit(PARTS - 1))).alias("part"))

    def made(bits: pd.DataFrame, ids: pd.DataFrame) -> pd.DataFrame:
        if not len(bits):
            return pd.DataFrame({"vi": [], "vj": []})
        ids = np.sort(ids["id"].to_numpy())
        v, at = np.unique(bits["v"].to_numpy(), return_inverse=True)
        words = np.frombuffer(b"".join(bits["bits"]), np.uint8).reshape(len(bits), -1)
        whole = np.zeros((len(v), words.shape[1]), np.uint8)
        np.bitwise_or.at(whole, at, words)
        i, j = np.nonzero(np.unpackbits(whole, axis=1, count=len(ids)))
        out = pd.DataFrame({"vi": v[i], "vj": ids[j]})
        return out[out["vi"] != out["vj"]]

    return found.groupBy("l", "r", "part").cogroup(ends.groupBy("l", "r", "part")).applyInPandas(made, "vi long, vj long")
