"""Qubit k of an index is its bit k, of weight 2^k."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def bit(q: int) -> Column:
    return F.lit(1 << q).cast("long")


def get(idx: Column, q: int) -> Column:
    return F.shiftright(idx, q).bitwiseAND(1)


def flip(idx: Column, q: int) -> Column:
    return idx.bitwiseXOR(bit(q))


def put(idx: Column, q: int) -> Column:
    return idx.bitwiseOR(bit(q))


def clear(idx: Column, q: int) -> Column:
    return idx.bitwiseAND(F.lit(~(1 << q)).cast("long"))


def mask(qubits: tuple[int, ...]) -> int:
    return sum(1 << q for q in set(qubits))


def all_ones(idx: Column, qubits: tuple[int, ...]) -> Column:
    """Whether all of these qubits are 1."""
    m = mask(qubits)
    return idx.bitwiseAND(F.lit(m).cast("long")) == m


def permute(idx: Column, to: list[int]) -> Column:
    """The index whose bit to[q] is bit q of idx."""
    out = F.lit(0).cast("long")
    for q, p in enumerate(to):
        out = out.bitwiseOR(F.shiftleft(get(idx, q).cast("long"), p))
    return out


def text(idx: Column, n: int) -> Column:
    """Bit string, highest qubit first."""
    return F.lpad(F.bin(idx), n, "0")


def parity(idx: Column, m: int) -> Column:
    return F.bit_count(idx.bitwiseAND(F.lit(m).cast("long"))) % 2
