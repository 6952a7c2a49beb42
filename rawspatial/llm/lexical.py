"""Per-word rows kept between batches, and hashed character features."""

from __future__ import annotations

import zlib
from collections.abc import Callable

import numpy as np
import regex

from . import common

LETTERS = regex.compile(r"\p{L}+")


class Table:
    """Rows computed once a distinct word; forgotten when more than `most` words are held."""

    def __init__(self, make: Callable[[list[str]], np.ndarray], width: int, most: int = 1 << 18):
        self.make, self.most = make, most
        self.at: dict[str, int] = {}
        self.rows = np.zeros((1024, width), np.float32)

    def ids(self, words: list[str]) -> np.ndarray:
        if len(self.at) > self.most:
            self.at.clear()
        out = list(map(self.at.get, words))
        if None in out:
            new = list(dict.fromkeys(w for w, i in zip(words, out, strict=True) if i is None))
            base = len(self.at)
            self.at.update(zip(new, range(base, base + len(new)), strict=True))
            if len(self.at) > len(self.rows):
                wider = np.zeros((max(len(self.at), 2 * len(self.rows)), self.rows.shape[1]), np.float32)
                wider[:base] = self.rows[:base]
                self.rows = wider
            self.rows[base : len(self.at)] = self.make(new)
            out = list(map(self.at.get, words))
        return np.array(out, np.int64)

    def look(self, words: list[str]) -> np.ndarray:
        at = self.ids(words)
        return self.rows[at]


def grams(word: bytes, low: int, high: int) -> list[int]:
    """Hashes of the grams of low to high bytes of a word between its marks."""
    marked = b"^" + word + b"$"
    n = len(marked)
    return [zlib.crc32(marked[i : i + k]) for k in range(low, high + 1) for i in range(n - k + 1)]


def ragged(rows: list[list[int]], buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """Feature numbers one after the other, and how many each row has."""
    sizes = np.array([len(r) for r in rows], np.int64)
    flat = np.fromiter((x for r in rows for x in r), np.int64, int(sizes.sum()))
    return flat % buckets, sizes


#: crc32's step for each low byte; the sum of one byte b is ~(step[b ^ 0xFF] ^ 0xFFFFFF).
_STEP = np.array([~zlib.crc32(bytes([b ^ 0xFF])) & 0xFFFFFFFF ^ 0xFFFFFF for b in range(256)], np.uint32)


def gram_rows(words: list[bytes], low: int, high: int, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """`ragged` of the `grams` of many words, with all sums of bytes run side by side."""
    length = np.array([len(w) + 2 for w in words], np.int64)
    counts = [np.maximum(length - k + 1, 0) for k in range(low, high + 1)]
    sizes = sum(counts, np.zeros(len(words), np.int64))
    out, at = np.zeros(int(sizes.sum()), np.int64), common.offsets(sizes)[:-1]
    text = np.frombuffer(b"".join(b"^" + w + b"$" for w in words), np.uint8)
    begin = common.offsets(length)[:-1]
    running = np.full(len(text), 0xFFFFFFFF, np.uint32)
    for k in range(1, high + 1):
        running = running[: max(len(text) - k + 1, 0)]
        running = _STEP[(running ^ text[k - 1 :]) & 0xFF] ^ (running >> 8)
        if k >= low:
            n = counts[k - low]
            inner = np.arange(int(n.sum())) - np.repeat(common.offsets(n)[:-1], n)
            out[np.repeat(at, n) + inner] = ~running[np.repeat(begin, n) + inner]
            at = at + n
    return out % buckets, sizes


def summed(weights: np.ndarray, flat: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Sum of the weights of each row's features over the root of their number."""
    out = np.zeros((len(sizes), weights.shape[1]), weights.dtype)
    full = np.flatnonzero(sizes)
    if len(full):
        starts = np.concatenate([[0], np.cumsum(sizes[full])[:-1]])
        out[full] = np.add.reduceat(weights[flat], starts, axis=0) / np.sqrt(sizes[full])[:, None]
    return out


def spread(gradient: np.ndarray, flat: np.ndarray, sizes: np.ndarray, buckets: int) -> np.ndarray:
    """The gradient of `summed` by the weights."""
    scaled = gradient / np.sqrt(np.maximum(sizes, 1))[:, None]
    out = np.empty((buckets, gradient.shape[1]), gradient.dtype)
    for k in range(gradient.shape[1]):
        out[:, k] = np.bincount(flat, np.repeat(scaled[:, k], sizes), buckets)
    return out
