"""Hashes of the words of many texts at a time, and of runs of words, with numpy alone."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

LOWER = np.arange(128, dtype=np.uint32)
LOWER[65:91] += 32
PLACE = np.random.default_rng(96).integers(0, 1 << 63, 4096, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
STEP = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)  # odd multipliers of common integer hashes
#: Characters whose words are hashed at a time.
SLAB = 1 << 19


def mixed(h: np.ndarray, multiplier: int = STEP[0]) -> np.ndarray:
    h = (h ^ (h >> np.uint64(32))) * np.uint64(multiplier)
    return h ^ (h >> np.uint64(29))


def powers(base: int, n: int) -> np.ndarray:
    out = np.full(n + 1, base, np.uint64)
    out[0] = 1
    return np.cumprod(out, dtype=np.uint64)


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4")


def word_hashes(code: np.ndarray, inside: np.ndarray, slab: int = SLAB) -> tuple[np.ndarray, np.ndarray]:
    """The character that each word starts at, and its hash with A-Z lower-cased; inside marks the characters of words.

    A hash is a sum over characters, each times a factor of its place in the word.
    """
    turns = np.flatnonzero(np.diff(inside, prepend=False, append=False))
    begin, end = turns[::2], turns[1::2]
    words = np.empty(len(begin), np.uint64)
    lo = 0
    while lo < len(begin):
        hi = max(lo + 1, int(np.searchsorted(begin, begin[lo] + slab)))
        a, b = begin[lo], end[hi - 1]
        own = begin[lo:hi] - a
        place = np.arange(b - a) - np.repeat(own, np.diff(own, append=b - a))
        c = code[a:b]
        c = np.where(c < 128, LOWER[c & 127], c).astype(np.uint64) * np.uint64(STEP[1]) + np.uint64(STEP[0])
        words[lo:hi] = np.add.reduceat(np.where(inside[a:b], c * PLACE[place & 4095], 0), own)
        lo = hi
    return begin, mixed(words)


def grouped(texts: list[str], most: int = SLAB) -> Iterator[tuple[int, list[str]]]:
    """Neighbouring texts together, up to some characters: the number of the first, and they."""
    begin, size = 0, 0
    for i, t in enumerate(texts):
        if size and size + len(t) > most:
            yield begin, texts[begin:i]
            begin, size = i, 0
        size += len(t) + 1
    if begin < len(texts):
        yield begin, texts[begin:]
