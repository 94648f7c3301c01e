"""Where a qubit lies: inside a block, among a rank's blocks, or among ranks."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from ampstate.operators.gates import Gate


@dataclass(frozen=True)
class Layout:
    """n qubits, blocks of 2^log2_b amplitudes, 2^log2_r ranks by the highest bits unless rank_bits names others."""

    n: int
    log2_b: int
    log2_r: int
    rank_bits: tuple[int, ...] | None = None

    def __post_init__(self):
        if not (0 <= self.log2_b <= self.n and 0 <= self.log2_r <= self.n - self.log2_b):
            raise ValueError(f"{self}: block and rank bits don't fit the register")

    @property
    def block(self) -> int:
        return 1 << self.log2_b

    @property
    def ranks(self) -> tuple[int, ...]:
        """The qubits whose bits make the rank."""
        return tuple(range(self.n - self.log2_r, self.n)) if self.rank_bits is None else self.rank_bits


def classify(q: int, layout: Layout) -> str:
    """'offset', 'block' or 'rank'."""
    if not 0 <= q < layout.n:
        raise ValueError(f"qubit {q} is outside the register")
    return "offset" if q < layout.log2_b else "rank" if q in layout.ranks else "block"


def partner(block_id: Column, q: int, layout: Layout) -> Column:
    """The block with the other half of the amplitude pairs of a target that is not inside blocks."""
    return block_id.bitwiseXOR(F.lit(1 << (q - layout.log2_b)).cast("long"))


def rank_of(block_id: Column, layout: Layout) -> Column:
    out = F.lit(0)
    for k, q in enumerate(layout.ranks):
        out = out.bitwiseOR(F.shiftleft(F.shiftright(block_id, q - layout.log2_b).bitwiseAND(1).cast("int"), k))
    return out.cast("int")


def control_mask(gate: Gate, layout: Layout) -> int:
    """The bits that a block's id must have for the gate to touch the block."""
    return sum(1 << (c - layout.log2_b) for c in gate.controls if c >= layout.log2_b)


def control_predicate(gate: Gate, layout: Layout) -> Column:
    m = control_mask(gate, layout)
    return F.col("block_id").bitwiseAND(F.lit(m).cast("long")) == m if m else F.lit(True)
