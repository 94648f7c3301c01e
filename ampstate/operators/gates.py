"""Gates: a 2x2 unitary on a target qubit where all control qubits are 1."""

from __future__ import annotations

import cmath
import math
from dataclasses import dataclass

Matrix = tuple[complex, complex, complex, complex]  # u11, u12, u21, u22
R = math.sqrt(0.5)


def _rotation(axis: str, t: float) -> Matrix:
    c, s = math.cos(t / 2), math.sin(t / 2)
    if axis == "x":
        return c, -1j * s, -1j * s, c
    if axis == "y":
        return c, -s, s, c
    return cmath.exp(-0.5j * t), 0, 0, cmath.exp(0.5j * t)


def _u3(t: float, p: float, l: float) -> Matrix:  # noqa: E741
    c, s = math.cos(t / 2), math.sin(t / 2)
    return c, -cmath.exp(1j * l) * s, cmath.exp(1j * p) * s, cmath.exp(1j * (p + l)) * c


#: Single-qubit matrices by name; with parameters as functions of them.
REGISTRY = {
    "I": (1, 0, 0, 1), "X": (0, 1, 1, 0), "Y": (0, -1j, 1j, 0), "Z": (1, 0, 0, -1), "H": (R, R, R, -R), "S": (1, 0, 0, 1j), "SDG": (1, 0, 0, -1j),
    "T": (1, 0, 0, complex(R, R)), "TDG": (1, 0, 0, complex(R, -R)), "SX": (0.5 + 0.5j, 0.5 - 0.5j, 0.5 - 0.5j, 0.5 + 0.5j), "SY": (0.5 + 0.5j, -0.5 - 0.5j, 0.5 + 0.5j, 0.5 + 0.5j),
    "RX": lambda t: _rotation("x", t), "RY": lambda t: _rotation("y", t), "RZ": lambda t: _rotation("z", t), "P": lambda t: (1, 0, 0, cmath.exp(1j * t)), "U3": _u3,
}


@dataclass(frozen=True)
class Gate:
    name: str
    target: int
    controls: tuple[int, ...] = ()
    params: tuple[float, ...] = ()
    given: Matrix | None = None

    def __post_init__(self):
        if self.target in self.controls or len(set(self.controls)) != len(self.controls) or min((self.target, *self.controls)) < 0:
            raise ValueError(f"{self}: target and controls must be different qubits")
        if self.name == "MATRIX":
            a, b, c, d = self.given or (0, 0, 0, 0)
            off = max(abs(abs(a) ** 2 + abs(c) ** 2 - 1), abs(abs(b) ** 2 + abs(d) ** 2 - 1), abs(a.conjugate() * b + c.conjugate() * d))
            if off > 1e-9:
                raise ValueError(f"{self}: not unitary")
        elif self.name not in REGISTRY:
            raise ValueError(f"{self.name}: not a known gate")

    @property
    def matrix(self) -> Matrix:
        if self.name == "MATRIX":
            return self.given
        m = REGISTRY[self.name]
        return tuple(complex(x) for x in (m(*self.params) if callable(m) else m))

    @property
    def kind(self) -> str:
        """diagonal, permutation (0 and 1 swap) or mixing."""
        a, b, c, d = self.matrix
        return "diagonal" if b == c == 0 else "permutation" if a == d == 0 and b == c == 1 else "mixing"

    @property
    def qubits(self) -> tuple[int, ...]:
        return (self.target, *self.controls)

    def inverse(self) -> Gate:
        a, b, c, d = (complex(x).conjugate() for x in self.matrix)
        return Gate("MATRIX", self.target, self.controls, (), (a, c, b, d))


def cx(c: int, t: int) -> Gate:
    return Gate("X", t, (c,))


def cz(c: int, t: int) -> Gate:
    return Gate("Z", t, (c,))


def cp(c: int, t: int, angle: float) -> Gate:
    return Gate("P", t, (c,), (angle,))


def ccx(a: int, b: int, t: int) -> Gate:
    return Gate("X", t, (a, b))


def swap(a: int, b: int) -> list[Gate]:
    return [cx(a, b), cx(b, a), cx(a, b)]


def rzz(a: int, b: int, angle: float) -> list[Gate]:
    return [cx(a, b), Gate("RZ", b, (), (angle,)), cx(a, b)]
