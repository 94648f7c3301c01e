"""Uncompressed and lossless blocks."""

from __future__ import annotations

import numpy as np

from ampstate.codecs.base import Bound, Codec


class Raw(Codec):
    name, number, packs = "raw", 0, False

    def parts(self, x: np.ndarray, bound: Bound) -> tuple[float, list[bytes]]:
        return 0.0, [x.tobytes()]

    def whole(self, sections, n, width, parameter):
        return np.frombuffer(sections[0] if sections else b"", f"<f{width // 8}").copy()


class Lossless(Raw):
    name, number, packs = "lossless", 1, True


class Constant(Raw):
    """One amplitude, re and im, that all of a block's are; exact."""

    name, number, packs = "constant", 8, False

    @staticmethod
    def fits(x: np.ndarray) -> bool:
        return len(x) > 2 and len(x) % 2 == 0 and bool((x[0::2] == x[0]).all() and (x[1::2] == x[1]).all())

    def parts(self, x: np.ndarray, bound: Bound) -> tuple[float, list[bytes]]:
        if not self.fits(x):
            raise ValueError("the amplitudes are not all the same")
        return 0.0, [x[:2].tobytes()]

    def whole(self, sections, n, width, parameter):
        return np.tile(np.frombuffer(sections[0], f"<f{width // 8}"), n // 2)


CODECS = {"raw": Raw, "lossless": Lossless, "constant": Constant}
