"""Circuits: ordered gates on n qubits, and their table form."""

from __future__ import annotations

import hashlib
import json
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from ampstate.operators.gates import Gate
from ampstate.schema import GATE_ROW, MAX_QUBITS


@dataclass(frozen=True)
class Circuit:
    n: int
    gates: tuple[Gate, ...] = ()
    name: str = "circuit"
    initial: int = field(default=0)

    def __post_init__(self):
        if not 1 <= self.n <= MAX_QUBITS:
            raise ValueError(f"{self.n} qubits: 1 to {MAX_QUBITS} are possible")
        if any(q >= self.n for g in self.gates for q in g.qubits):
            raise ValueError("a gate's qubit is outside the register")

    @property
    def digest(self) -> str:
        return hashlib.sha256(json.dumps([self.n, self.initial, [[g.name, g.target, g.controls, g.params, [str(x) for x in g.matrix]] for g in self.gates]]).encode()).hexdigest()

    def to_df(self, spark: SparkSession) -> DataFrame:
        rows = [(self.name, i, g.name, g.target, list(g.controls), [float(p) for p in g.params], [f for x in g.matrix for f in (complex(x).real, complex(x).imag)]) for i, g in enumerate(self.gates)]
        return spark.createDataFrame(rows, GATE_ROW)


def from_df(df: DataFrame, n: int, name: str = "circuit", most: int = 1_000_000) -> Circuit:
    """A circuit from GATE_ROW rows; it is driver data, so their number is checked first."""
    rows = df.orderBy("step").limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"more than {most} gates")
    made = []
    for r in rows:
        m = r["matrix"]
        given = tuple(complex(m[2 * i], m[2 * i + 1]) for i in range(4)) if r["name"] == "MATRIX" else None
        made.append(Gate(r["name"], r["target"], tuple(r["controls"] or ()), tuple(r["params"] or ()), given))
    return Circuit(n, tuple(made), name)
