"""Word and shingle hashes of whole texts, computed on the bytes of Arrow batches without a Python loop over words."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

PIECE = 1 << 20
_SEED = np.random.default_rng(20240229)
BYTE_CODES = _SEED.integers(1, 2**63, 256, dtype=np.uint64)
BASE = np.uint64(0x9E3779B97F4A7C15 | 5)
BASE_INVERSE = np.uint64(pow(int(BASE), -1, 2**64))
SPACES = np.zeros(256, dtype=bool)
SPACES[[0x20, *range(0x09, 0x0E)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
_powers = {"up": np.ones(1, dtype=np.uint64), "down": np.ones(1, dtype=np.uint64)}


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE and its inverse to the powers 0..n-1, modulo 2^64."""
    if len(_powers["up"]) < n:
        n = max(n, PIECE + 1024)
        for k, base in (("up", BASE), ("down", BASE_INVERSE)):
            x = np.full(n, base, dtype=np.uint64)
            x[0] = 1
            _powers[k] = np.multiply.accumulate(x)
    return _powers["up"], _powers["down"]


class Rolling:
    """A second polynomial hash of byte runs, with codes and a base of its own."""

    def __init__(self, seed: int):
        rng = np.random.default_rng(seed)
        self.codes = rng.integers(1, 2**63, 256, dtype=np.uint64)
        self.base = int(rng.integers(2**40, 2**62)) | 5
        self.up = self.down = np.ones(1, dtype=np.uint64)

    def _powers(self, n: int) -> None:
        if len(self.up) < n:
            n = max(n, PIECE + 1024)
            for name, base in (("up", self.base), ("down", pow(self.base, -1, 2**64))):
                x = np.full(n, base, dtype=np.uint64)
                x[0] = 1
                setattr(self, name, np.multiply.accumulate(x))

    def sums(self, data: np.ndarray) -> np.ndarray:
        """Running sums from which `of` takes the hash of any run."""
        self._powers(len(data) + 1)
        total = np.zeros(len(data) + 1, dtype=np.uint64)
        np.cumsum(self.codes[data] * self.up[: len(data)], out=total[1:])
        return total

    def of(self, total: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
        return mix((total[stop] - total[start]) * self.down[start])


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finalizer: all input bits reach all output bits."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _hash_piece(data: np.ndarray, heads: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words of data and their starts; no word crosses one of `heads`, the starts of texts."""
    blank = SPACES[data]
    before = np.empty(len(data), dtype=bool)
    before[0] = True
    before[1:] = blank[:-1]
    before[heads] = True
    starts = np.flatnonzero(~blank & before)
    after = np.empty(len(data), dtype=bool)
    after[-1] = True
    after[:-1] = blank[1:]
    after[heads[heads > 0] - 1] = True
    ends = np.flatnonzero(~blank & after) + 1
    up, down = powers(len(data) + 1)
    total = np.zeros(len(data) + 1, dtype=np.uint64)
    np.cumsum(BYTE_CODES[LOWER[data]] * up[: len(data)], out=total[1:])
    return mix((total[ends] - total[starts]) * down[starts]), starts


def word_hashes(data: np.ndarray, offsets: np.ndarray) -> Iterator[np.ndarray]:
    """The word hashes of each text; texts are data[offsets[i]:offsets[i + 1]], in UTF-8, words in lower case (A-Z only)."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = i + 1
        while j < n and offsets[j + 1] - offsets[i] <= PIECE:
            j += 1
        lo, hi = int(offsets[i]), int(offsets[j])
        if hi == lo:
            for _ in range(i, j):
                yield np.zeros(0, dtype=np.uint64)
        elif j == i + 1 and hi - lo > 4 * PIECE:
            yield np.concatenate(list(_long_text(data[lo:hi])))
        else:
            bounds = offsets[i : j + 1] - lo
            heads = bounds[:-1][bounds[:-1] < hi - lo]
            hashes, starts = _hash_piece(data[lo:hi], np.unique(heads))
            cuts = np.searchsorted(starts, bounds)
            for k in range(j - i):
                yield hashes[cuts[k] : cuts[k + 1]]
        i = j


def _long_text(data: np.ndarray) -> Iterator[np.ndarray]:
    """A very long text in pieces that end at white space, so that memory stays bounded by the longest word."""
    at = 0
    while at < len(data):
        end = min(len(data), at + PIECE)
        while end < len(data):
            gaps = np.flatnonzero(SPACES[data[end : end + PIECE]])
            if len(gaps):
                end += int(gaps[0])
                break
            end = min(len(data), end + PIECE)
        yield _hash_piece(data[at:end], np.zeros(1, dtype=np.int64))[0]
        at = end


def shingle_set(words: np.ndarray, size: int) -> np.ndarray:
    """Sorted distinct hashes of runs of `size` words; a shorter text is one shingle; none without words."""
    n = len(words)
    if not n:
        return words
    width = min(size, n)
    out = np.full(n - width + 1, width, dtype=np.uint64)
    for k in range(width):
        out = out * np.uint64(0xD6E8FEB86659FD93) + words[k : n - width + 1 + k]
    return np.unique(mix(out))


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string column; nulls count as empty texts."""
    column = column.cast(pa.large_binary()) if not isinstance(column, pa.ChunkedArray) else column.combine_chunks().cast(pa.large_binary())
    if column.null_count:
        column = column.fill_null(b"")
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    return (np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, dtype=np.uint8)), offsets
