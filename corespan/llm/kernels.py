"""NumPy kernels shared by the text operators: rolling hashes, word hashes, sliding minima.

Hashes are sums of random symbol codes times powers of an odd base, modulo 2**64.  A range
hash is a difference of prefix sums, brought to a common origin by the inverse power, so
that all ranges of a buffer are hashed with a few vector operations.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

CHUNK_BYTES, CHUNK_ROWS = 1 << 20, 4000
BASES = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93)


def symbol_codes(seed: int) -> np.ndarray:
    """256 random odd 64-bit codes, the same in every process."""
    return np.random.Generator(np.random.PCG64(seed)).integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def powers(n: int, base: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i modulo 2**64 for i < n."""
    out = []
    for b in (base, pow(base, -1, 1 << 64)):
        p = np.full(n, b, dtype=np.uint64)
        if n:
            p[0] = 1
        out.append(np.multiply.accumulate(p) if n else p)
    return out[0], out[1]


class Roller:
    """Prefix sums of one buffer of 64-bit codes; hashes of any of its ranges."""

    def __init__(self, codes: np.ndarray, tables: tuple[np.ndarray, np.ndarray]):
        self.inverse = tables[1]
        self.sums = np.zeros(len(codes) + 1, dtype=np.uint64)
        np.cumsum(codes * tables[0][: len(codes)], out=self.sums[1:])

    def ranges(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return mix((self.sums[end] - self.sums[start]) * self.inverse[start])

    def grams(self, k: int) -> np.ndarray:
        n = len(self.sums) - k
        return mix((self.sums[k:] - self.sums[:n]) * self.inverse[:n]) if n > 0 else np.zeros(0, np.uint64)


class PowerCache:
    """Power tables that grow to the longest buffer seen."""

    def __init__(self):
        self.size, self.tables = 0, ()

    def __call__(self, n: int) -> tuple:
        if n >= self.size:
            self.size = max(n + 1, int(self.size * 1.5), 1 << 16)
            self.tables = tuple(powers(self.size, b) for b in BASES)
        return self.tables


def mix(x: np.ndarray) -> np.ndarray:
    """Spread 64-bit values so that any bits of them can serve as keys (a bijection)."""
    x = x ^ (x >> np.uint64(30))
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def sliding_min(a: np.ndarray, w: int) -> np.ndarray:
    """Minimum of every w consecutive values: running minima of blocks from both ends."""
    n = len(a)
    if n < w:
        return a[:0]
    blocks = -(-n // w)
    padded = np.full(blocks * w, np.iinfo(a.dtype).max, dtype=a.dtype)
    padded[:n] = a
    padded = padded.reshape(blocks, w)
    ahead = np.minimum.accumulate(padded, axis=1).ravel()
    behind = np.minimum.accumulate(padded[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[: n - w + 1], ahead[w - 1 : n])


def utf8_chunks(column: pa.Array, limit: int = CHUNK_BYTES, rows: int = CHUNK_ROWS) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Rows [lo, hi) of a string column with their UTF-8 bytes back to back and the hi-lo+1
    offsets into them.  Null counts as empty.  A row longer than the limit comes alone."""
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string()) if not pa.types.is_large_string(column.type) else column
    if not len(column):
        return
    at = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(column.buffers()[2] or b"", dtype=np.uint8)
    lo = 0
    while lo < len(column):
        hi = max(lo + 1, int(np.searchsorted(at, at[lo] + limit, side="right")) - 1)
        hi = min(hi, len(column), lo + rows)
        yield lo, hi, data[at[lo] : at[hi]], at[lo : hi + 1] - at[lo]
        lo = hi


def is_space(data: np.ndarray) -> np.ndarray:
    """Bytes 0x20 and 0x09 to 0x0D, which separate words."""
    return (data == 32) | ((data >= 9) & (data <= 13))


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end byte of every word, and for each row the index of its first word
    (len(offsets) values)."""
    n = len(data)
    ink = np.zeros(n + 1, dtype=bool)
    ink[:n] = ~is_space(data)
    begins, ends = ink[:n].copy(), ink[:n].copy()
    begins[1:] &= ~ink[: n - 1]
    ends &= ~ink[1:]
    inner = offsets[1:-1]
    inner = inner[(inner > 0) & (inner < n)]
    if len(inner):  # a word ends where its row ends
        begins[inner] |= ink[inner]
        ends[inner - 1] |= ink[inner - 1]
    start, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    return start, end, np.searchsorted(start, offsets)
