"""Whole Arrow columns of text as one array of bytes, with rolling hashes of any stretch.

A stretch's hash is a polynomial over a random value for each byte, modulo 2**64, brought to a common power and mixed.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64
LIBC = ctypes.CDLL(None)
BASE = 0x9E3779B97F4A7C15 | 1
#: Bytes that are hashed at a time; a longer text is a block of its own.
BLOCK = 2_000_000
#: Values of bytes, two independent sets.
TABLES = np.random.Generator(np.random.PCG64(20240229)).integers(1, 2**63, (2, 256), dtype=np.uint64) * U(2) + U(1)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def trim() -> None:
    """Give memory that this worker has freed back to the system; workers live on between tasks."""
    pa.default_memory_pool().release_unused()
    if hasattr(LIBC, "malloc_trim"):
        LIBC.malloc_trim(0)


class Powers:
    """BASE**i and BASE**-i, as far as needed so far."""

    def __init__(self):
        self.up = self.down = np.ones(1, dtype=U)

    def upto(self, n: int) -> Powers:
        if len(self.up) < n:
            size = max(n, 1 << 16)
            one = np.full(size, U(BASE), dtype=U)
            one[0] = 1
            inverse = np.full(size, U(pow(BASE, -1, 1 << 64)), dtype=U)
            inverse[0] = 1
            self.up, self.down = np.multiply.accumulate(one), np.multiply.accumulate(inverse)
        return self


class Rolling:
    """Hashes of stretches [s, e) of one block of bytes; table: which of the independent ones."""

    def __init__(self, data: np.ndarray, powers: Powers, table: int = 0):
        self.powers = powers.upto(len(data) + 1)
        self.sums = np.zeros(len(data) + 1, dtype=U)
        np.cumsum(TABLES[table][data] * self.powers.up[: len(data)], out=self.sums[1:])

    def each(self, n: int) -> np.ndarray:
        """Hashes of all stretches of n bytes."""
        return mix((self.sums[n:] - self.sums[:-n]) * self.powers.down[: len(self.sums) - n] + U(n))

    def of(self, s: np.ndarray, e: np.ndarray) -> np.ndarray:
        return mix((self.sums[e] - self.sums[s]) * self.powers.down[s] + (e - s).astype(U))


def columns(batch: pa.RecordBatch, text: int) -> tuple[np.ndarray, np.ndarray]:
    """(bytes of all texts, offsets); a null text is empty."""
    col = batch.column(text)
    col = col.cast(pa.large_binary()) if not pa.types.is_large_binary(col.type) else col
    col = col.fill_null(b"") if col.null_count else col
    offsets = np.frombuffer(col.buffers()[1], dtype=np.int64)[col.offset : col.offset + len(col) + 1]
    data = np.frombuffer(col.buffers()[2] or b"", dtype=np.uint8)
    return data, offsets


def blocks(offsets: np.ndarray, size: int = BLOCK) -> Iterator[tuple[int, int]]:
    """Ranges of rows whose texts take about size bytes together."""
    at, n = 0, len(offsets) - 1
    while at < n:
        end = int(np.searchsorted(offsets, offsets[at] + size, side="right")) - 1
        end = min(max(end, at + 1), n)
        yield at, end
        at = end
