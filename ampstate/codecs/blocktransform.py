"""Groups of four values: a common exponent, an integer lifting transform, and bit planes cut where the bound allows."""

from __future__ import annotations

import numpy as np

from ampstate.codecs import huffman
from ampstate.codecs.base import Bound, Codec

POINT = 56  # bits of the fixed-point form; the transform needs head room
ALTERNATE = np.uint64(0xAAAAAAAAAAAAAAAA)


def forward(v: np.ndarray) -> np.ndarray:
    """Two levels of (mean, difference) lifting over the columns of (groups, 4) integers; exactly invertible."""
    a, b, c, d = (v[:, i].copy() for i in range(4))
    b -= a
    a += b >> 1
    d -= c
    c += d >> 1
    c -= a
    a += c >> 1
    return np.stack([a, c, b, d], axis=1)


def inverse(v: np.ndarray) -> np.ndarray:
    a, c, b, d = (v[:, i].copy() for i in range(4))
    a -= c >> 1
    c += a
    c -= d >> 1
    d += c
    a -= b >> 1
    b += a
    return np.stack([a, b, c, d], axis=1)


def negabinary(v: np.ndarray) -> np.ndarray:
    return (v.view(np.uint64) + ALTERNATE) ^ ALTERNATE


def binary(u: np.ndarray) -> np.ndarray:
    return ((u ^ ALTERNATE) - ALTERNATE).view(np.int64)


class BlockTransform(Codec):
    name, number = "blocktransform", 6
    packs = False

    def supports(self, bound: Bound) -> bool:
        return bound.kind in ("rel", "abs_range")

    def parts(self, x: np.ndarray, bound: Bound) -> tuple[float, list[bytes]]:
        s = x.astype(np.float64)
        if bound.kind == "rel":
            full = s != 0
            y, tol = np.log2(np.abs(s[full])), float(np.log2(1 + bound.value)) * 0.999
            maps = [np.packbits(s < 0).tobytes(), np.packbits(full).tobytes()]
        else:
            y, tol, maps = s, bound.value * float(s.max() - s.min()) if len(s) else 0.0, [b"", b""]
        return bound.value, [np.array([bound.kind == "rel", len(y)], "<i8").tobytes(), *maps, *self.planes(y, tol)]

    @staticmethod
    def planes(y: np.ndarray, tol: float) -> list[bytes]:
        g = np.concatenate([y, np.repeat(y[-1:], -len(y) % 4)]).reshape(-1, 4)
        top = np.abs(g).max(axis=1, initial=0.0)
        e = np.where(top > 0, np.frexp(top)[1], 0)
        u = negabinary(forward(np.rint(np.ldexp(g, (POINT - e)[:, None])).astype(np.int64)))
        low = np.clip(np.floor(np.log2(tol / 4)) + POINT - e if tol > 0 else np.zeros(len(g)), 0, 62).astype(np.int64)
        for _ in range(64):  # one plane more wherever the decoded group is off
            shift = low.astype(np.uint64)[:, None]
            back = np.ldexp(inverse(binary((u >> shift) << shift)).astype(np.float64), (e - POINT)[:, None])
            off = (np.abs(back - g).max(axis=1, initial=0.0) > tol) & (low > 0)
            if not off.any():
                break
            low[off] -= 1
        kept = u >> low.astype(np.uint64)[:, None]
        size = np.where(kept.max(axis=1, initial=0) > 0, np.floor(np.log2(np.maximum(kept.max(axis=1, initial=0), 1).astype(np.float64))).astype(np.int64) + 2, 0)
        size = np.minimum(size, 64)
        return [e.astype("<i2").tobytes(), low.astype(np.uint8).tobytes(), size.astype(np.uint8).tobytes(), huffman.pack_bits(kept.reshape(-1), np.repeat(size, 4))]

    def whole(self, sections, n, width, parameter):
        relative, m = np.frombuffer(sections[0], "<i8")
        e, low, size = np.frombuffer(sections[3], "<i2").astype(np.int64), np.frombuffer(sections[4], np.uint8), np.frombuffer(sections[5], np.uint8)
        kept = huffman.unpack_bits(sections[6], np.repeat(size, 4)).reshape(-1, 4)
        y = np.ldexp(inverse(binary(kept << low.astype(np.uint64)[:, None])).astype(np.float64), (e - POINT)[:, None]).reshape(-1)[:m]
        if not relative:
            return y.astype(f"<f{width // 8}")
        out = np.zeros(n)
        out[np.unpackbits(np.frombuffer(sections[2], np.uint8), count=n).astype(bool)] = np.exp2(y)
        return np.where(np.unpackbits(np.frombuffer(sections[1], np.uint8), count=n).astype(bool), -out, out).astype(f"<f{width // 8}")


CODECS = {"blocktransform": BlockTransform}
