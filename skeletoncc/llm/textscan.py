"""Vectorised scans of text columns: words, word hashes and hashes of word runs.

All functions work on the UTF-8 bytes of many texts at once. A word is a maximal
run of bytes other than the six ASCII separators 0x20 and 0x09 to 0x0D.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U64 = np.uint64
SEPARATORS = b"\x20\x09\x0a\x0b\x0c\x0d"
IS_SEPARATOR = np.zeros(256, bool)
IS_SEPARATOR[list(SEPARATORS)] = True


def mix(x: np.ndarray) -> np.ndarray:
    """The splitmix64 finaliser, a bijection of 64-bit words."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


class RunHasher:
    """One family of 64-bit hashes over bytes of words and over runs of words.

    A polynomial in an odd base modulo 2**64 is read off prefix sums, so that the
    hash of any span costs two look-ups; the finaliser spreads it over all bits.
    """

    def __init__(self, seed: int):
        draws = mix(np.arange(1, 260, dtype=U64) * U64(0x9E3779B97F4A7C15) + U64(seed))
        self.table = draws[:256]
        self.byte_base = int(draws[256]) & ~7 | 5
        self.word_base = int(draws[257]) & ~7 | 3
        self.powers: dict[int, np.ndarray] = {}

    def _powers(self, base: int, n: int) -> np.ndarray:
        kept = self.powers.get(base)
        if kept is None or len(kept) < n:
            full = np.full(max(n, 1 << 16), base, U64)
            full[0] = 1
            kept = self.powers[base] = np.multiply.accumulate(full)
        return kept[:n]

    def _spans(self, values: np.ndarray, base: int, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        total = np.zeros(len(values) + 1, U64)
        np.cumsum(values * self._powers(base, len(values)), out=total[1:])
        down = self._powers(pow(base, -1, 1 << 64), len(values) + 1)
        return mix((total[end] - total[start]) * down[start] + (end - start).astype(U64))

    def words(self, data: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Hash of each word data[start:end]."""
        return self._spans(self.table[data], self.byte_base, start, end)

    def runs(self, words: np.ndarray, k: int) -> np.ndarray:
        """Hash of each run of k consecutive words (len(words) - k + 1 of them)."""
        at = np.arange(max(0, len(words) - k + 1))
        return self._spans(words, self.word_base, at, at + k)


def word_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end byte of every word, and the index of the text it lies in."""
    if not len(data):
        none = np.zeros(0, np.int64)
        return none, none, none
    inside = ~IS_SEPARATOR[data]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    edges = offsets[1:-1]
    edges = edges[(edges > 0) & (edges < len(data))]
    first[edges] = inside[edges]
    last[edges - 1] = inside[edges - 1]
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    return start, end, np.searchsorted(offsets, start, "right") - 1


def text_chunks(batch: pa.RecordBatch, column: str, max_bytes: int = 1 << 22) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Cut a batch into slices of about max_bytes of text (one text at least).

    Yields the slice, the bytes of its texts laid end to end, and their offsets.
    A null text counts as empty.
    """
    texts = batch.column(column).fill_null("")
    if pa.types.is_large_string(texts.type):
        texts = texts.cast(pa.string())
    n = len(texts)
    if not n:
        return
    _, index, data = texts.buffers()
    offsets = np.frombuffer(index, np.int32)[texts.offset : texts.offset + n + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    at = 0
    while at < n:
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + max_bytes, "right")) - 1)
        to = min(to, n)
        yield batch.slice(at, to - at), raw[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
        at = to
