"""Vectorised words of many texts at once: a word is a run of bytes outside 0x20 and 0x09-0x0D.

All separators are ASCII, so cutting UTF-8 bytes cuts at the same places as cutting code points.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

SPACE = np.zeros(256, bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
WORD = "[^\\x20\\x09-\\x0D]+"


@dataclass
class Words:
    """start, end: byte range of each word; first: index of each text's first word, n + 1 of them."""

    start: np.ndarray
    end: np.ndarray
    first: np.ndarray

    @property
    def per_text(self) -> np.ndarray:
        return np.diff(self.first)


def words(raw: np.ndarray, offsets: np.ndarray) -> Words:
    inside = ~SPACE[raw]
    start = inside.copy()
    start[1:] &= ~inside[:-1]
    end = inside.copy()
    end[:-1] &= ~inside[1:]
    cuts = offsets[1:-1]
    cuts = cuts[(cuts > 0) & (cuts < len(raw))]
    start[cuts] = inside[cuts]  # a text's end ends a word
    end[cuts - 1] = inside[cuts - 1]
    s = np.flatnonzero(start)
    return Words(s, np.flatnonzero(end) + 1, np.searchsorted(s, offsets))


def joined(raw: np.ndarray, w: Words) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The words with one space after each, and the words' ranges in that."""
    size = w.end - w.start
    at = np.cumsum(size + 1) - size - 1
    out = np.full(int((size + 1).sum()), 32, np.uint8)
    shift = np.repeat(at - w.start, size)
    source = np.arange(len(shift)) + np.repeat(w.start - (np.cumsum(size) - size), size)
    out[source + shift] = raw[source]
    return out, at, at + size


def shingles(w: Words, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First and last word of each k-word shingle, and per text how many; fewer words: the whole sequence."""
    n = w.per_text
    count = np.where(n >= k, n - k + 1, np.minimum(n, 1))
    first = np.repeat(w.first[:-1] - (np.cumsum(count) - count), count) + np.arange(int(count.sum()))
    last = first + np.repeat(np.minimum(n, k), count) - 1
    return first, last, count


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser."""
    x = x.astype(np.uint64)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


_POW = np.ones(1, np.uint64)


def word_hashes(raw: np.ndarray, w: Words) -> np.ndarray:
    """A 64-bit polynomial hash of each word's bytes, mixed."""
    global _POW
    size = w.end - w.start
    if not len(size):
        return np.zeros(0, np.uint64)
    if (most := int(size.max())) > len(_POW):
        _POW = np.cumprod(np.concatenate([[np.uint64(1)], np.full(most * 2, 0x9E3779B97F4A7C15, np.uint64)]), dtype=np.uint64)
    place = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
    term = (raw[place + np.repeat(w.start, size)].astype(np.uint64) + np.uint64(1)) * _POW[place]
    return mixed(np.add.reduceat(term, np.cumsum(size) - size) + size.astype(np.uint64))
