"""Vectorised words, word windows and their hashes over batches of whole texts."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from .common import forget

#: Texts are hashed in slices of about so many bytes, which bounds a worker's memory.
SLICE_BYTES = 512 << 10


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit moves every output bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def slices(column: pa.Array, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """(start, stop) of runs of rows with about limit bytes each; a longer text is a run of its own."""
    from pyarrow import compute as pc

    forget()
    sizes = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    start, total = 0, 0
    for i, n in enumerate(sizes):
        if total and total + n > limit:
            yield start, i
            start, total = i, 0
        total += n
    if start < len(sizes):
        yield start, len(sizes)
    pa.default_memory_pool().release_unused()


class Words:
    """The words of a run of texts, divided by the six ASCII blanks.

    hash: of each word; row: the text each belongs to; first, count: of each text's words.
    seed: another one gives hashes that are independent of the first.
    """

    def __init__(self, column: pa.Array, lower: bool = False, seed: int = 20240607):
        from pyarrow import compute as pc

        column = pc.fill_null(column.cast(pa.large_string()), "")
        offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1]
        data = np.frombuffer(column.buffers()[2] or b"", dtype=np.uint8)[offsets[0] : offsets[-1]]
        edge = (offsets - offsets[0]).astype(np.int64)
        n, rows = len(data), len(column)
        blank = np.zeros(256, bool)
        blank[[9, 10, 11, 12, 13, 32]] = True
        inside = ~blank[data]
        begins = inside.copy()
        begins[1:] &= ~inside[:-1]
        starts_of_texts = edge[:-1][edge[:-1] < n]
        begins[starts_of_texts] = inside[starts_of_texts]
        ends = np.zeros(n + 1, bool)
        ends[1:] = inside
        ends[1:-1] &= ~inside[1:]
        cut = edge[1:][edge[1:] > 0]
        ends[cut] = inside[cut - 1]
        begin, end = np.flatnonzero(begins), np.flatnonzero(ends)
        codes = np.random.default_rng(seed).integers(1, 2**63, 256, dtype=np.uint64) | np.uint64(1)
        if lower:
            codes[65:91] = codes[97:123]
        powers, inverse = _powers(n + 1)
        total = np.empty(n + 1, np.uint64)
        total[0] = 0
        np.cumsum(codes[data] * powers[:n], out=total[1:])
        self.hash = mix((total[end] - total[begin]) * inverse[begin] + (end - begin).astype(np.uint64))
        self.row = np.searchsorted(edge, begin, side="right") - 1
        self.count = np.bincount(self.row, minlength=rows)[:rows] if rows else np.zeros(0, np.int64)
        self.first = np.concatenate([[0], np.cumsum(self.count)[:-1]]).astype(np.int64) if rows else np.zeros(0, np.int64)
        self.left = self.count[self.row] - (np.arange(len(begin)) - self.first[self.row])  # words from here to the text's end

    def windows(self, length: int) -> np.ndarray:
        """The hash of the window that starts at each word; of use only where ``left`` >= length."""
        h, n = self.hash, len(self.hash)
        if n < length:
            return np.zeros(n, np.uint64)
        out = np.zeros(n, np.uint64)
        part = out[: n - length + 1]
        for j in range(length):
            part *= np.uint64(0x9E3779B97F4A7C15)
            part += h[j : n - length + 1 + j]
        out[: n - length + 1] = mix(part)
        return out


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of an odd number and of its inverse modulo 2**64."""
    import sys
    import types

    kept = sys.modules.setdefault("_pathmatch_powers", types.ModuleType("powers")).__dict__
    if len(kept.get("up", ())) < n:
        size = max(n, 4 * SLICE_BYTES // 3)
        base = 0xD6E8FEB86659FD93
        for name, b in (("up", base), ("down", pow(base, -1, 1 << 64))):
            table = np.empty(size, np.uint64)
            table[0], done = 1, 1
            while done < size:
                step = min(done, size - done)
                table[done : done + step] = table[:step] * np.uint64(pow(b, done, 1 << 64))
                done += step
            kept[name] = table
    return kept["up"], kept["down"]
