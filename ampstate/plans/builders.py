"""The benchmark circuits."""

from __future__ import annotations

import hashlib
import math
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ampstate.functions.hashing import h
from ampstate.operators.circuit import Circuit
from ampstate.operators.gates import Gate, ccx, cp, cx, cz, rzz, swap


def hadamard_all(n: int) -> Circuit:
    return Circuit(n, tuple(Gate("H", q) for q in range(n)), "hadamard_all")


def phase_parts(c: int, t: int, angle: float) -> list[Gate]:
    """A controlled phase as three phases and two controlled flips."""
    return [Gate("P", c, (), (angle / 2,)), cx(c, t), Gate("P", t, (), (-angle / 2,)), cx(c, t), Gate("P", t, (), (angle / 2,))]


def qft(n: int, x_mask: int = 0, decompose: str = "none", swaps: bool = True) -> Circuit:
    """Fourier transform of a basis state whose ones the mask sets by X gates; 'basic' has only one-qubit gates and CX."""
    gates = [Gate("X", q) for q in range(n) if x_mask >> q & 1]
    for j in range(n - 1, -1, -1):
        gates.append(Gate("H", j))
        for m in range(j - 1, -1, -1):
            angle = math.pi / (1 << (j - m))
            gates += phase_parts(m, j, angle) if decompose == "basic" else [cp(m, j, angle)]
    if swaps:
        for q in range(n // 2):
            gates += swap(q, n - 1 - q)
    return Circuit(n, tuple(gates), "qft")


def qaoa(n: int, edges: Iterable[tuple[int, int, float]], gammas: list[float], betas: list[float], decompose: bool = True) -> Circuit:
    """MAXCUT layers: a phase of gamma for each cut edge, then a rotation of beta about X on each qubit."""
    gates = [Gate("H", q) for q in range(n)]
    edges = list(edges)
    for g, b in zip(gammas, betas, strict=True):
        for u, v, w in edges:
            gates += rzz(u, v, -g * w) if decompose else [cx(u, v), Gate("RZ", v, (), (-g * w,)), cx(u, v)]
        gates += [Gate("RX", q, (), (2 * b,)) for q in range(n)]
    return Circuit(n, tuple(gates), "qaoa")


def circulant_edges(nation: DataFrame, n: int) -> DataFrame:
    """A simple 4-regular graph: the first n names by hash on a circle, joined at distance 1 and 2."""
    from pyspark.sql import Window

    order = nation.select(F.row_number().over(Window.orderBy(F.md5("n_name"), "n_name")).alias("place")).where(F.col("place") <= n)  # 25 rows
    at = order.select((F.col("place") - 1).alias("u"), F.explode(F.array(F.lit(1), F.lit(2))).alias("step"))
    v = (F.col("u") + F.col("step")) % n
    return at.select(F.least("u", v).cast("int").alias("u"), F.greatest("u", v).cast("int").alias("v"), F.lit(1.0).alias("w"))


def pairing_graph(n: int, degree: int = 4, seed: str = "pairing", most: int = 10_000, names: list | None = None) -> list[tuple[int, int, float]]:
    """A random regular graph: half edges are paired by hash order until no pair is a loop or double. names are hashed for the
    vertices, their numbers if not given."""
    names = list(range(n)) if names is None else names
    if len(names) != n:
        raise ValueError(f"{len(names)} names for {n} vertices")
    for attempt in range(most):
        stubs = sorted(((hashlib.md5(f"{seed}/{attempt}/{names[v]}/{k}".encode()).hexdigest(), v) for v in range(n) for k in range(degree)))
        pairs = {tuple(sorted((stubs[i][1], stubs[i + 1][1]))) for i in range(0, len(stubs), 2)}
        if len(pairs) == n * degree // 2 and all(u != v for u, v in pairs):
            return [(u, v, 1.0) for u, v in sorted(pairs)]
    raise RuntimeError("no simple graph was found")


def ladder(controls: list[int], ancillas: list[int]) -> list[Gate]:
    """Toffoli gates that put the AND of the controls into the last ancilla used."""
    gates = [ccx(controls[0], controls[1], ancillas[0])]
    for k in range(2, len(controls)):
        gates.append(ccx(controls[k], ancillas[k - 2], ancillas[k - 1]))
    return gates


def flip_marked(qubits: list[int], index: int, ancillas: list[int]) -> list[Gate]:
    """A sign on one basis state of some qubits: X on its zeros, a Toffoli ladder, CZ, and all undone."""
    zeros = [Gate("X", q) for k, q in enumerate(qubits) if not index >> k & 1]
    if len(qubits) == 1:
        return [*zeros, Gate("Z", qubits[0]), *zeros]
    if len(qubits) == 2:
        return [*zeros, cz(*qubits), *zeros]
    up = ladder(qubits[:-1], ancillas)
    return [*zeros, *up, cz(up[-1].target, qubits[-1]), *up[::-1], *zeros]


def iterations_for(n: int, marked: int = 1) -> int:
    return max(1, math.floor(math.pi / 4 * math.sqrt((1 << n) / marked)))


def search(n: int, marked: int, iterations: int | None = None) -> Circuit:
    """Search for one index on n qubits with n - 2 ancillas, the oracle of X and Toffoli gates."""
    qubits, ancillas = list(range(n)), list(range(n, n + max(0, n - 2)))
    around = [Gate("H", q) for q in qubits]
    one = [*flip_marked(qubits, marked, ancillas), *around, *flip_marked(qubits, 0, ancillas), *around]
    return Circuit(n + len(ancillas), tuple(around + one * (iterations or iterations_for(n))), "search")


def adder_of_products(bits: int, out: int) -> list[Gate]:
    """Adds x^2 of the qubits 0 to bits - 1 into 2 bits qubits from out on, by controlled increments."""
    gates = []
    for i in range(bits):
        for j in range(bits):
            for k in range(2 * bits - 1, i + j - 1, -1):  # carries from the top down
                controls = tuple(sorted({i, j, *range(out + i + j, out + k)}))
                gates.append(Gate("X", out + k, controls))
    return gates


def search_sqrt(bits: int, target: int, iterations: int | None = None) -> Circuit:
    """Search for x with x^2 = target: square, compare, sign, undo."""
    out, n = bits, 3 * bits
    square = adder_of_products(bits, out)
    places = list(range(out, out + 2 * bits))
    zeros = [Gate("X", q) for k, q in enumerate(places) if not target >> k & 1]
    sign = [*zeros, Gate("Z", places[-1], tuple(places[:-1])), *zeros]
    qubits = list(range(bits))
    flips = [Gate("X", q) for q in qubits]
    about = [*[Gate("H", q) for q in qubits], *flips, Gate("Z", qubits[-1], tuple(qubits[:-1])), *flips, *[Gate("H", q) for q in qubits]]
    one = [*square, *sign, *square[::-1], *about]
    return Circuit(n, tuple([Gate("H", q) for q in qubits] + one * (iterations or iterations_for(bits))), "search_sqrt")


def cz_pattern(rows: int, cols: int, cycle: int) -> list[tuple[int, int]]:
    """Pairs of neighbours of a grid that one of eight alternating patterns joins."""
    k = cycle % 8
    out = []
    for r in range(rows):
        for c in range(cols):
            q = r * cols + c
            if k % 2 == 0 and c + 1 < cols and (c + 2 * r) % 4 == k // 2:
                out.append((q, q + 1))
            if k % 2 == 1 and r + 1 < rows and (r + 2 * c) % 4 == k // 2:
                out.append((q, q + cols))
    return out


def random_grid(rows: int, cols: int, depth: int = 11, choose: Callable[[int, int], int] | None = None) -> Circuit:
    """Random circuit on a grid: H everywhere, then CZ patterns and, on qubits that leave a CZ, T first and then one of T,
    the root of X and the root of Y that differs from the last; choose(cycle, qubit) is a hash."""
    n = rows * cols
    choose = choose or (lambda cycle, q: int(hashlib.md5(f"{cycle}/{q}".encode()).hexdigest()[:8], 16))
    gates = [Gate("H", q) for q in range(n)]
    last: dict[int, str] = {}
    busy: set[int] = set()
    for cycle in range(depth):
        pairs = cz_pattern(rows, cols, cycle)
        now = {q for p in pairs for q in p}
        for q in sorted(busy - now):
            options = ["T"] if q not in last else [x for x in ("T", "SX", "SY") if x != last[q]]
            last[q] = options[choose(cycle, q) % len(options)]
            gates.append(Gate(last[q], q))
        gates += [cz(a, b) for a, b in pairs]
        busy = now
    return Circuit(n, tuple(gates), "random_grid")


def event_choices(events: DataFrame, cells: int) -> dict[int, int]:
    """Hashes of the first events for random_grid; as many rows as the circuit has cells."""
    rows = events.where(F.col("event_id") < cells).select("event_id", h(F.concat("event_type", F.col("event_id").cast("string"))).alias("h")).collect()
    return {r["event_id"]: r["h"] for r in rows}


#: Event types as gates, and how many qubits they take.
EVENT_GATES = {"view": "H", "click": "CX", "signup": "T", "purchase": "SX", "error": "X"}


def event_gates(events: DataFrame, n: int) -> DataFrame:
    """GATE_ROW-like rows of a stream or table of events; a CX whose control is its target is left out."""
    kind = F.element_at(F.create_map(*(F.lit(x) for kv in EVENT_GATES.items() for x in kv)), F.col("event_type"))
    target = F.pmod("user_id", F.lit(n)).cast("int")
    control = F.pmod(F.get_json_object("props", "$.k").cast("long"), F.lit(n)).cast("int")
    rows = events.select("event_id", "ts", "user_id", kind.alias("kind"), target.alias("target"), control.alias("control"))
    rows = rows.where((F.col("kind") != "CX") | (F.col("target") != F.col("control")))
    return rows.select("event_id", "ts", "user_id", F.when(F.col("kind") == "CX", "X").otherwise(F.col("kind")).alias("name"), "target", F.when(F.col("kind") == "CX", F.array("control")).otherwise(F.array().cast("array<int>")).alias("controls"))
