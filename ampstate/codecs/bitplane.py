"""Truncated bit planes and leading bytes shared with the value before, then a general-purpose compressor.

Values are cut to their leading bits first, as cut values share at least as many bytes with their predecessor as whole ones
do. A two-bit code tells how many leading bytes (0 to 3) are the predecessor's, and only the others up to the cut are kept.
Truncation goes toward zero: a result is never larger than its value, and coding it again at the same bound changes
nothing. Values below the normal range have fewer true bits than the cut assumes, so they are listed exactly.
"""

from __future__ import annotations

import numpy as np

from ampstate.codecs.base import Bound, Codec, keep_bits


def cut(x: np.ndarray, keep: int) -> np.ndarray:
    """x with all but the leading bits zero, as unsigned words."""
    width = x.dtype.itemsize * 8
    word = np.uint64 if width == 64 else np.uint32
    mask = word(((1 << width) - 1) ^ ((1 << (width - keep)) - 1))
    return x.view(word) & mask


def shared_bytes(words: np.ndarray) -> np.ndarray:
    """Leading bytes, 3 at most, that each word has in common with the one before; the first one's is zero."""
    width = words.dtype.itemsize * 8
    diff = words ^ np.concatenate([np.zeros(1, words.dtype), words[:-1]])
    one = words.dtype.type(1)
    return sum((diff < (one << words.dtype.type(width - 8 * k))).astype(np.uint8) for k in (1, 2, 3))


class BitPlane(Codec):
    name, number = "bitplane", 2

    def __init__(self, keep: int | None = None, level: int = 3):
        super().__init__(level)
        self.keep = keep

    def supports(self, bound: Bound) -> bool:
        return bound.kind in ("lossless", "rel", "precision")

    def bits(self, bound: Bound, width: int) -> int:
        if self.keep is not None:
            return self.keep
        return int(bound.value) if bound.kind == "precision" else keep_bits(bound.value, width)

    def order(self, x: np.ndarray) -> np.ndarray:
        return x

    def back(self, x: np.ndarray) -> np.ndarray:
        return x

    def parts(self, x: np.ndarray, bound: Bound) -> tuple[float, list[bytes]]:
        x = np.ascontiguousarray(self.order(x))
        width = x.dtype.itemsize * 8
        keep = self.bits(bound, width)
        tiny = np.flatnonzero((np.abs(x) < np.finfo(x.dtype).tiny) & (x != 0)) if keep < width else np.array([], np.int64)
        words = cut(x, keep)
        codes, used = shared_bytes(words), -(-keep // 8)
        pad = np.concatenate([codes, np.zeros(-len(codes) % 4, np.uint8)]).reshape(-1, 4)
        packed = (pad << np.array([0, 2, 4, 6], np.uint8)).sum(axis=1, dtype=np.uint8)
        rows = words.astype(words.dtype.newbyteorder(">")).view(np.uint8).reshape(len(words), width // 8)[:, :used]
        kept = rows[np.arange(used)[None, :] >= codes[:, None]]
        return float(keep), [packed.tobytes(), kept.tobytes(), tiny.astype("<i8").tobytes(), x[tiny].tobytes()]

    def whole(self, sections, n, width, parameter):
        dtype = np.dtype(f"<f{width // 8}")
        if not n:
            return np.array([], dtype)
        packed, kept, tiny, exact = (*sections, *[b""] * (4 - len(sections)))
        keep = int(parameter)
        used = -(-keep // 8)
        codes = ((np.frombuffer(packed, np.uint8)[:, None] >> np.array([0, 2, 4, 6], np.uint8)) & 3).reshape(-1)[:n]
        have = np.arange(used)[None, :] >= codes[:, None]
        rows = np.zeros((n, width // 8), np.uint8)
        rows[:, :used][have] = np.frombuffer(kept, np.uint8)
        for k in range(min(3, used)):  # a byte that is not here is the last one that was
            at = np.maximum.accumulate(np.where(have[:, k], np.arange(n), -1))
            rows[:, k] = np.where(at >= 0, rows[np.maximum(at, 0), k], 0)
        x = rows.reshape(-1).view(dtype.newbyteorder(">")).astype(dtype)
        where = np.frombuffer(tiny, "<i8")
        x[where] = np.frombuffer(exact, dtype)
        return self.back(x)


class SplitBitPlane(BitPlane):
    """The same after all real parts were put before all imaginary parts."""

    name, number = "bitplane_split", 3

    def order(self, x: np.ndarray) -> np.ndarray:
        return np.concatenate([x[0::2], x[1::2]])

    def back(self, x: np.ndarray) -> np.ndarray:
        out = np.empty_like(x)
        half = (len(x) + 1) // 2
        out[0::2], out[1::2] = x[:half], x[half:]
        return out


CODECS = {"bitplane": BitPlane, "bitplane_split": SplitBitPlane}
