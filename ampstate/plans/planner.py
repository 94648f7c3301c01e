"""Stages: gates that one exchange can serve.

The rank may be made of any block bits. A stage is a run of gates none of which mixes across its rank bits: targets inside
blocks or among a rank's own blocks, diagonal gates anywhere and controls anywhere cost no exchange. The next stage's rank
bits are those whose next mixing gate is farthest away.
"""

from __future__ import annotations

from dataclasses import dataclass

from ampstate.operators.circuit import Circuit
from ampstate.operators.gates import Gate
from ampstate.plans.segments import Layout


@dataclass(frozen=True)
class Stage:
    layout: Layout
    gates: tuple[Gate, ...]
    first: int


def needs(gate: Gate, layout: Layout) -> bool:
    """Whether the gate's pairs must stand in one rank: its target is a block bit and it isn't diagonal."""
    return gate.target >= layout.log2_b and gate.kind != "diagonal"


def choose(gates: tuple[Gate, ...], at: int, layout: Layout) -> tuple[int, ...]:
    """Rank bits for a stage from gate at on: the block bits whose next use as a mixing target is farthest."""
    distance = {}
    for q in range(layout.log2_b, layout.n):
        distance[q] = next((i for i in range(at, len(gates)) if gates[i].target == q and needs(gates[i], layout)), len(gates))
    return tuple(sorted(sorted(distance, key=lambda q: (-distance[q], -q))[: layout.log2_r]))


def plan(circuit: Circuit, layout: Layout, mode: str = "stages") -> list[Stage]:
    """'stages' as above; 'per_gate' keeps the highest bits as ranks and gives every gate a stage of its own."""
    if mode == "per_gate":
        out = []
        for i, g in enumerate(circuit.gates):
            bits = layout.ranks
            if g.target in bits and needs(g, layout):  # the two ranks' blocks meet under the id without the target's bit
                bits = tuple(b for b in bits if b != g.target)
            out.append(Stage(Layout(layout.n, layout.log2_b, len(bits), bits), (g,), i))
        return out
    out, at = [], 0
    while at < len(circuit.gates):
        bits = choose(circuit.gates, at, layout)
        if circuit.gates[at].target in bits and needs(circuit.gates[at], layout):  # every block bit is a rank bit
            bits = tuple(b for b in bits if b != circuit.gates[at].target)
        end = at
        while end < len(circuit.gates) and not (circuit.gates[end].target in bits and needs(circuit.gates[end], layout)):
            end += 1
        out.append(Stage(Layout(layout.n, layout.log2_b, len(bits), bits), circuit.gates[at:end], at))
        at = end
    return out


def fused(gates: tuple[Gate, ...]) -> tuple[Gate, ...]:
    """Neighbouring uncontrolled gates on one target as one matrix; other gates between end a run on their qubits."""
    out: list[Gate] = []
    last: dict[int, int] = {}
    for g in gates:
        k = last.get(g.target)
        if not g.controls and k is not None and not out[k].controls and out[k].target == g.target:
            a, b, c, d = g.matrix
            e, f, h, i = out[k].matrix
            out[k] = Gate("MATRIX", g.target, (), (), (a * e + b * h, a * f + b * i, c * e + d * h, c * f + d * i))
            continue
        out.append(g)
        for q in g.qubits:
            last[q] = len(out) - 1
    return tuple(out)


def exchanges(stages: list[Stage]) -> int:
    return len(stages)
