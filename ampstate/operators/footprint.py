"""Memory: of a full state, of a rank, and what compression gains in qubits."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ampstate.plans.segments import Layout, rank_of


def full_bytes(n: int) -> int:
    """2^n amplitudes of two doubles."""
    return 1 << (n + 4)


def max_qubits(memory: int, ratio: float = 1.0) -> int:
    """The widest state that fits a memory of so many bytes at a compression ratio."""
    room = int(memory * ratio) if ratio != 1.0 else memory
    return max(0, room.bit_length() - 1 - 4)


def max_qubits_column(memory: Column) -> Column:
    """The same for a column of bytes."""
    n = F.floor(F.log2(memory.cast("double"))).cast("int") - 4
    exact = lambda k: F.pow(F.lit(2.0), k + 4)
    return F.when(exact(n + 1) <= memory, n + 1).when(exact(n) > memory, n - 1).otherwise(n)


def qubit_gain(ratio: float) -> int:
    """Qubits that a compression ratio adds."""
    return max(0, int(ratio).bit_length() - 1)


def qubit_gain_column(ratio: Column) -> Column:
    """The same for a column of ratios."""
    return F.when(ratio < 1, 0).otherwise(F.length(F.bin(F.floor(ratio))) - 1)


def rank_bytes(blocks: DataFrame, layout: Layout) -> DataFrame:
    """rank, bytes: compressed blocks and two raw ones."""
    return blocks.groupBy(rank_of(F.col("block_id"), layout).alias("rank")).agg((F.sum("cb_bytes") + 2 * 16 * layout.block).cast("long").alias("bytes"))
