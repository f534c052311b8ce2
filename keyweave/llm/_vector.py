"""Vectorised reading of Arrow text batches: byte slices, words and their hashes.

All hashes are 64-bit polynomial sums over random byte values, finished by a mixing step; two
independent ones are drawn where a digest must stand for a text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Text bytes that one numpy step holds; a longer single text is a step of its own.
STEP_BYTES = 1 << 19

_rng = np.random.Generator(np.random.PCG64(20240917))
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def _odd() -> np.uint64:
    return np.uint64(int(_rng.integers(0, 2**63, dtype=np.uint64)) * 2 + 1)


class Poly:
    """Hash of byte ranges: differences of running sums of value[byte] * base**position."""

    def __init__(self, lower: bool):
        self.value = _rng.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        if lower:
            self.value[65:91] = self.value[97:123]
        self.base = int(_odd())
        self.inverse = pow(self.base, -1, 2**64)
        self.up = self.down = np.ones(1, np.uint64)

    def _powers(self, n: int) -> None:
        if len(self.up) < n:
            n = max(n, STEP_BYTES + STEP_BYTES // 4)
            for name, base in (("up", self.base), ("down", self.inverse)):
                p = np.ones(n, np.uint64)
                p[1:] = np.uint64(base)
                with np.errstate(over="ignore"):
                    setattr(self, name, np.multiply.accumulate(p))

    def ranges(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        self._powers(len(data) + 1)
        run = np.zeros(len(data) + 1, np.uint64)
        np.cumsum(self.value[data] * self.up[: len(data)], out=run[1:])
        return mix((run[ends] - run[starts]) * self.down[starts] + (ends - starts).astype(np.uint64))


def mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


GRAM_KEYS = np.array([_odd() for _ in range(64)], np.uint64)
EXACT, EXACT2, FOLDED = Poly(False), Poly(False), Poly(True)


def steps(batch: pa.RecordBatch, column: int, size: int = STEP_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, row after the last, bytes, row offsets in them) for runs of rows of about ``size`` bytes; nulls are empty."""
    text = batch.column(column).cast(pa.large_string())
    if text.null_count:
        text = pc.fill_null(text, "")
    offsets = np.frombuffer(text.buffers()[1], np.int64, len(text) + 1, 8 * text.offset)
    raw = text.buffers()[2]
    data = np.frombuffer(raw, np.uint8) if raw is not None and raw.size else np.zeros(0, np.uint8)
    row = 0
    while row < len(text):
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + size, "right")) - 1)
        end = min(end, len(text))
        yield row, end, data[offsets[row] : offsets[end]], offsets[row : end + 1] - offsets[row]
        row = end


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Byte starts and ends of all words, and for each row the number of words before it (rows + 1 entries)."""
    solid = ~_SPACE[data]
    before = np.empty(len(data), bool)
    if len(data):
        before[0] = False
        before[1:] = solid[:-1]
    edge = offsets[1:-1]
    edge = edge[edge < len(data)]
    before[edge] = False
    starts = np.flatnonzero(solid & ~before)
    follows = np.empty(len(data), bool)
    if len(data):
        follows[-1] = False
        follows[:-1] = solid[1:]
    follows[edge[edge > 0] - 1] = False
    ends = np.flatnonzero(solid & ~follows) + 1
    return starts, ends, np.searchsorted(starts, offsets).astype(np.int64)


def grams(word_hash: np.ndarray, first: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all k-word runs inside rows, and for each row the number of runs before it."""
    n = len(word_hash)
    counts = np.maximum(np.diff(first) - (k - 1), 0)
    bounds = np.concatenate([[0], np.cumsum(counts)])
    if n < k or not bounds[-1]:
        return np.zeros(0, np.uint64), bounds
    total = word_hash[: n - k + 1] * GRAM_KEYS[0]
    for j in range(1, k):
        total += word_hash[j : n - k + 1 + j] * GRAM_KEYS[j]
    at = np.repeat(first[:-1] - bounds[:-1], counts) + np.arange(bounds[-1])
    return mix(total[at]), bounds
