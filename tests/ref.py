"""Dense reference: numpy on the whole vector, for small registers."""

from __future__ import annotations

import numpy as np

from ampstate.operators.circuit import Circuit
from ampstate.operators.gates import Gate


def apply(state: np.ndarray, gate: Gate) -> np.ndarray:
    out = state.copy()
    i = np.arange(len(state))
    mask = sum(1 << c for c in gate.controls)
    low = i[((i >> gate.target) & 1 == 0) & (i & mask == mask)]
    a, b, c, d = gate.matrix
    x, y = state[low], state[low | (1 << gate.target)]
    out[low], out[low | (1 << gate.target)] = a * x + b * y, c * x + d * y
    return out


def run(circuit: Circuit) -> np.ndarray:
    state = np.zeros(1 << circuit.n, np.complex128)
    state[circuit.initial] = 1
    for g in circuit.gates:
        state = apply(state, g)
    return state


def dense(df, n: int) -> np.ndarray:
    out = np.zeros(1 << n, np.complex128)
    for r in df.collect():
        out[r["idx"]] += complex(r["re"], r["im"])
    return out
