"""Prediction and quantisation, Huffman codes, then a general-purpose compressor.

For a relative bound the logarithms of the magnitudes are quantised, signs and zeros in bitmaps; for a bound of the value
range the values are. A value is predicted by the one before, so symbols are differences of quantised neighbours; those
outside the bins are escaped, and any value that rounding would take over the bound is listed exactly.
"""

from __future__ import annotations

import numpy as np

from ampstate.codecs import huffman
from ampstate.codecs.base import Bound, Codec

#: log2 of 1 to 2 in equal steps, for the faster logarithm.
STEPS = 1 << 14
TABLE = np.log2(1 + (np.arange(STEPS) + 0.5) / STEPS)


def log2(x: np.ndarray, exact: bool) -> np.ndarray:
    if exact:
        return np.log2(x)
    m, e = np.frexp(x)
    return e - 1 + TABLE[np.minimum(((2 * m - 1) * STEPS).astype(np.int64), STEPS - 1)]


def quantised(y: np.ndarray, eb: float, bins: int) -> list[bytes]:
    """Sections of the differences of round(y / 2 eb): Huffman coded, those outside the bins as they are."""
    k = np.rint(y / (2 * eb)).astype(np.int64)
    d = np.diff(k, prepend=0)
    far = np.abs(d) >= bins // 2
    symbols = np.where(far, -(bins // 2), d).astype(np.int32)
    return [*huffman.encode(symbols), d[far].astype("<i8").tobytes()]


def restored(sections: list[bytes], n: int, eb: float, bins: int) -> np.ndarray:
    d = huffman.decode(sections[:4], n).astype(np.int64)
    far = d == -(bins // 2)
    d[far] = np.frombuffer(sections[4], "<i8")
    return np.cumsum(d) * (2 * eb)


class LogQuantised(Codec):
    name, number, streams = "logq", 4, 1

    def __init__(self, bins: int = 65536, log_mode: str = "table", level: int = 3):
        super().__init__(level)
        self.bins, self.exact = bins, log_mode == "exact"

    def supports(self, bound: Bound) -> bool:
        return bound.kind in ("rel", "abs_range")

    def parts(self, x: np.ndarray, bound: Bound) -> tuple[float, list[bytes]]:
        sections = [np.array([bound.kind == "rel", self.bins], "<i8").tobytes()]
        for i in range(self.streams):
            s = x[i :: self.streams].astype(np.float64)
            if bound.kind == "rel":
                full = s != 0
                eb = np.log2(1 + bound.value)
                coded = quantised(log2(np.abs(s[full]), self.exact), eb, self.bins)
                maps = [np.packbits(s < 0).tobytes(), np.packbits(full).tobytes()]
            else:
                span = float(s.max() - s.min()) if len(s) else 0.0
                eb = bound.value * span or 1.0
                coded, maps = quantised(s, eb, self.bins), [b"", b""]
            out = self.stream([*maps, *coded], len(s), eb, bound.kind == "rel", self.bins).astype(x.dtype).astype(np.float64)
            most = bound.value * np.abs(s) if bound.kind == "rel" else np.full(len(s), bound.value * span)
            wrong = np.flatnonzero(~(np.abs(out - s) <= most))
            sections += [np.array([eb], "<f8").tobytes(), *maps, *coded, wrong.astype("<i8").tobytes(), s[wrong].tobytes()]
        return bound.value, sections

    @staticmethod
    def stream(sections: list[bytes], n: int, eb: float, relative: bool, bins: int) -> np.ndarray:
        if not relative:
            return restored(sections[2:7], n, eb, bins)
        negative = np.unpackbits(np.frombuffer(sections[0], np.uint8), count=n).astype(bool)
        full = np.unpackbits(np.frombuffer(sections[1], np.uint8), count=n).astype(bool)
        out = np.zeros(n)
        out[full] = np.exp2(restored(sections[2:7], int(full.sum()), eb, bins))
        return np.where(negative, -out, out)

    def whole(self, sections, n, width, parameter):
        relative, bins = np.frombuffer(sections[0], "<i8")
        x = np.zeros(n, f"<f{width // 8}")
        for i in range(self.streams):
            own = sections[1 + 10 * i : 11 + 10 * i]
            m = len(x[i :: self.streams])
            s = self.stream(own[1:8], m, np.frombuffer(own[0], "<f8")[0], bool(relative), int(bins))
            s[np.frombuffer(own[8], "<i8")] = np.frombuffer(own[9], "<f8")
            x[i :: self.streams] = s
        return x


class ComplexLogQuantised(LogQuantised):
    """Real and imaginary parts are predicted each from their own kind, with fewer bins."""

    name, number, streams = "logq_complex", 5, 2

    def __init__(self, bins: int = 16384, log_mode: str = "table", level: int = 3):
        super().__init__(bins, log_mode, level)


CODECS = {"logq": LogQuantised, "logq_complex": ComplexLogQuantised}
