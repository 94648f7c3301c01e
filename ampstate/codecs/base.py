"""Bounds, frames and the codec registry."""

from __future__ import annotations

import functools
import importlib
import math
import struct
import sys
import zlib
from dataclasses import dataclass

import numpy as np

try:
    import zstandard
except ImportError:  # frames name what compressed them
    zstandard = None


@dataclass(frozen=True)
class Bound:
    """lossless; rel: |x' - x| <= value |x|; abs_range: |x' - x| <= value (max - min); precision: value leading bits."""

    kind: str
    value: float = 0.0

    @staticmethod
    def lossless() -> Bound:
        return Bound("lossless")

    @staticmethod
    def rel(delta: float) -> Bound:
        if not 0 <= delta < 1:
            raise ValueError("a relative bound lies in [0, 1)")
        return Bound("rel", delta) if delta else Bound("lossless")

    @staticmethod
    def abs_range(eps: float) -> Bound:
        return Bound("abs_range", eps)

    @staticmethod
    def precision(p: int) -> Bound:
        return Bound("precision", p)


#: Bits of sign and exponent by width; precision numbers that stand for 1e-1 to 1e-5.
SIGN_EXP = {64: 12, 32: 9}
PRECISIONS = {1e-1: 16, 1e-2: 18, 1e-3: 22, 1e-4: 24, 1e-5: 28}


def keep_bits(delta: float, width: int = 64) -> int:
    """Leading bits whose truncation error stays within a relative bound."""
    if delta <= 0:
        return width
    return min(width, SIGN_EXP[width] - math.floor(math.log2(delta)))


FRAME = "<2sBBBBdQ"  # magic, version, codec, width, packer, parameter, values
PACK = {0: "none", 1: "zstd", 2: "zlib"}


@functools.lru_cache(maxsize=8)
def compressor(level: int):
    """One for all frames of a process: making one costs more than a small frame does."""
    return zstandard.ZstdCompressor(level=level)


@functools.lru_cache(maxsize=1)
def decompressor():
    return zstandard.ZstdDecompressor()


def pack_body(sections: list[bytes], packer: int, level: int) -> bytes:
    body = b"".join(struct.pack("<Q", len(s)) + s for s in sections)
    if packer == 1:
        return compressor(level).compress(body)
    return zlib.compress(body, level) if packer == 2 else body


def unpack_body(body: bytes, packer: int) -> list[bytes]:
    if packer == 1:
        body = decompressor().decompress(body, max_output_size=1 << 31)
    elif packer == 2:
        body = zlib.decompress(body)
    out, at = [], 0
    while at < len(body):
        n = struct.unpack_from("<Q", body, at)[0]
        out.append(body[at + 8 : at + 8 + n])
        at += 8 + n
    return out


class Codec:
    """Subclasses give name, number, supports(), and the sections of a body both ways."""

    name, number, packs = "", 0, True

    def __init__(self, level: int = 3):
        self.level = level

    def supports(self, bound: Bound) -> bool:
        return bound.kind == "lossless"

    def parts(self, x: np.ndarray, bound: Bound) -> tuple[float, list[bytes]]:
        raise NotImplementedError

    def whole(self, sections: list[bytes], n: int, width: int, parameter: float) -> np.ndarray:
        raise NotImplementedError

    def encode(self, x: np.ndarray, bound: Bound) -> bytes:
        x = np.ascontiguousarray(x)
        if x.dtype not in (np.float64, np.float32):
            x = x.astype(np.float64)
        if not self.supports(bound):
            raise ValueError(f"{self.name} has no {bound.kind} mode")
        if bound.kind != "lossless" and not np.isfinite(x).all():
            raise ValueError("only finite values can be coded within a bound")
        parameter, sections = self.parts(x, bound)
        packer = 0 if not self.packs else 1 if zstandard else 2
        return struct.pack(FRAME, b"AC", 1, self.number, x.dtype.itemsize * 8, packer, parameter, len(x)) + pack_body(sections, packer, self.level)

    def decode(self, buf: bytes) -> np.ndarray:
        magic, version, number, width, packer, parameter, n = struct.unpack_from(FRAME, buf)
        if magic != b"AC" or version != 1 or number != self.number:
            raise ValueError("not a frame of this codec")
        return self.whole(unpack_body(buf[struct.calcsize(FRAME) :], packer), n, width, parameter)


MODULES = {"raw": "plain", "lossless": "plain", "constant": "plain", "bitplane": "bitplane", "bitplane_split": "bitplane", "logq": "logq", "logq_complex": "logq", "blocktransform": "blocktransform", "precision": "precision"}
NUMBERS = {"raw": 0, "lossless": 1, "constant": 8, "bitplane": 2, "bitplane_split": 3, "logq": 4, "logq_complex": 5, "blocktransform": 6, "precision": 7}


def names() -> list[str]:
    """Codecs that take any values."""
    return [n for n in MODULES if n != "constant"]


def get(name: str, **options) -> Codec:
    if name not in MODULES:
        raise ValueError(f"{name}: not one of {', '.join(MODULES)}")
    module = sys.modules.get(f"ampstate.codecs.{MODULES[name]}") or importlib.import_module(f"ampstate.codecs.{MODULES[name]}")
    return module.CODECS[name](**options)


def decode_any(buf: bytes) -> np.ndarray:
    """Decodes a frame by the codec that it names."""
    by_number = {v: k for k, v in NUMBERS.items()}
    return get(by_number[buf[3]]).decode(buf)
