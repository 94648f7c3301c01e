"""Leading bits by number: words in numeric order, cut, as differences to the word before."""

from __future__ import annotations

import numpy as np

from ampstate.codecs import huffman
from ampstate.codecs.base import PRECISIONS, Bound, Codec


class Precision(Codec):
    name, number = "precision", 7
    packs = False

    def supports(self, bound: Bound) -> bool:
        return bound.kind == "precision" or bound.kind == "rel" and bound.value in PRECISIONS

    def parts(self, x: np.ndarray, bound: Bound) -> tuple[float, list[bytes]]:
        width = x.dtype.itemsize * 8
        p = int(bound.value) if bound.kind == "precision" else PRECISIONS[bound.value]
        p = min(p, width)
        w = x.view(np.uint64 if width == 64 else np.uint32).astype(np.uint64)
        w &= np.uint64(((1 << width) - 1) ^ ((1 << (width - p)) - 1))  # toward zero, before the order turns negatives round
        w = np.where(w >> np.uint64(width - 1), ~w & np.uint64((1 << width) - 1), w | np.uint64(1 << (width - 1)))
        k = (w >> np.uint64(width - p)).astype(np.int64)
        d = np.diff(k, prepend=0)
        z = (d.astype(np.uint64) << np.uint64(1)) ^ (d >> 63).astype(np.uint64)
        size = np.where(z > 0, np.frexp(z.astype(np.float64))[1], 0).astype(np.int64)
        return float(p), [*huffman.encode(size.astype(np.int32)), huffman.pack_bits(z, size)]

    def whole(self, sections, n, width, parameter):
        p = int(parameter)
        z = huffman.unpack_bits(sections[4], huffman.decode(sections[:4], n))
        d = (z >> np.uint64(1)).astype(np.int64) ^ -((z & np.uint64(1)).astype(np.int64))
        w = np.cumsum(d).astype(np.uint64) << np.uint64(width - p)
        positive = (w >> np.uint64(width - 1)).astype(bool)
        whole = np.uint64((1 << width) - 1)
        cut = np.uint64(((1 << width) - 1) ^ ((1 << (width - p)) - 1))
        w = np.where(positive, w & np.uint64((1 << (width - 1)) - 1), ~w & whole & cut)
        return w.astype(np.uint64 if width == 64 else np.uint32).view(f"<f{width // 8}").copy()


CODECS = {"precision": Precision}
