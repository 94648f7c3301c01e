"""Amplitudes without a state: a sum over paths, and contraction of a network of small tensors.

Both cost little memory and grow exponentially, the first in the mixing gates of a circuit, the second in how far the order of
contraction lets tensors grow.
"""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ampstate.functions import bits, cx
from ampstate.operators.circuit import Circuit
from ampstate.sources.shared import written


def path_amplitudes(spark: SparkSession, circuit: Circuit, outputs: list[int] | DataFrame, cut_every: int = 8) -> DataFrame:
    """idx, re, im of the outputs asked for, a list or a table (idx) without repeats: paths run from them back to the initial index, two from each mixing gate.

    Paths that meet are not joined, so a path is a row; only the last sum brings them together.
    """
    if not isinstance(outputs, DataFrame):
        outputs = spark.createDataFrame([(o,) for o in outputs], "idx long")
    paths = outputs.select(F.col("idx").alias("out"), "idx", F.lit(1.0).alias("re"), F.lit(0.0).alias("im"))
    mixing = 0
    for gate in reversed(circuit.gates):
        a, b, c, d = map(complex, gate.matrix)
        one, on = bits.get(F.col("idx"), gate.target) == 1, bits.all_ones(F.col("idx"), gate.controls) if gate.controls else F.lit(True)
        re, im = F.col("re"), F.col("im")

        def taken(low: complex, high: complex, idx=F.col("idx"), one=one, re=re, im=im):
            """The path through idx before the gate, by whether the bit after it is 0 or 1."""
            (r0, i0), (r1, i1) = cx.times(low, re, im), cx.times(high, re, im)
            return F.struct(idx.alias("idx"), F.when(one, r1).otherwise(r0).alias("re"), F.when(one, i1).otherwise(i0).alias("im"))

        same, other = taken(a, d), taken(b, c, bits.flip(F.col("idx"), gate.target))
        by = F.struct(F.col("idx"), re, im)
        some = [same] * (gate.kind != "permutation") + [other] * (gate.kind != "diagonal")
        paths = paths.select("out", F.inline(F.when(on, F.array(*some)).otherwise(F.array(by))))
        mixing += gate.kind == "mixing"
        if gate.kind == "mixing" and mixing % cut_every == 0:
            paths = written(spark, paths, "paths")
    found = paths.where(F.col("idx") == circuit.initial)
    return found.groupBy(F.col("out").alias("idx")).agg(F.sum("re").alias("re"), F.sum("im").alias("im"))


Tensor = tuple[tuple[str, ...], list[tuple]]


def network(circuit: Circuit) -> tuple[list[Tensor], list[str]]:
    """Tensors (names of indices, rows of their bits with re and im) of a circuit, and the index that each qubit ends with.

    A qubit's index changes where a gate mixes it; controls and diagonal gates share it.
    """
    now = [f"q{q}_0" for q in range(circuit.n)]
    out: list[Tensor] = [((x,), [(circuit.initial >> q & 1, 1.0, 0.0)]) for q, x in enumerate(now)]
    for i, g in enumerate(circuit.gates):
        controls = tuple(now[c] for c in g.controls)
        before = now[g.target]
        after = before if g.kind == "diagonal" else f"q{g.target}_{i + 1}"
        rows = []
        for on in itertools.product((0, 1), repeat=len(controls)):
            m = [complex(x) for x in g.matrix] if all(on) else [1, 0, 0, 1]
            for x in (0, 1):
                for y in (x,) if after == before else (0, 1):
                    z = complex(m[2 * y + x])
                    if z != 0:
                        rows.append((*on, x, *(() if after == before else (y,)), z.real, z.imag))
        out.append(((*controls, before, *(() if after == before else (after,))), rows))
        now[g.target] = after
    return out, now


def elimination_order(tensors: list[Tensor], keep: set[str]) -> list[str]:
    """Indices to sum out, each time the one whose tensors together have the fewest indices."""
    groups = [set(names) for names, _ in tensors]
    left, order = sorted(set().union(*groups) - keep), []
    while left:
        best = min(left, key=lambda x: (len(set().union(*(g for g in groups if x in g))), x))
        joined = set().union(*(g for g in groups if best in g)) - {best}
        groups = [g for g in groups if best not in g] + [joined]
        left.remove(best)
        order.append(best)
    return order


def contracted_amplitudes(spark: SparkSession, circuit: Circuit, outputs: list[int], cut_every: int = 6) -> DataFrame:
    """idx, re, im of the outputs asked for: the last indices are fixed to them, all others are summed out one by one, each by a
    join of the tensors that have it."""
    tensors, ends = network(circuit)
    wanted = spark.createDataFrame([(o, *(o >> q & 1 for q in range(circuit.n))) for o in outputs], f"out long, {', '.join(f'{x} int' for x in ends)}")
    order = elimination_order(tensors, set(ends))
    made = [(set(names), spark.createDataFrame(rows, f"{', '.join(f'{x} int' for x in names)}, re double, im double")) for names, rows in tensors]

    def product(a: tuple[set, DataFrame], b: tuple[set, DataFrame]) -> tuple[set, DataFrame]:
        shared = sorted(a[0] & b[0])
        left, right = a[1].withColumnsRenamed({"re": "ar", "im": "ai"}), b[1].withColumnsRenamed({"re": "br", "im": "bi"})
        both = left.join(right, shared) if shared else left.join(F.broadcast(right), F.lit(True))  # a tensor of few rows
        re, im = cx.mul((F.col("ar"), F.col("ai")), (F.col("br"), F.col("bi")))
        names = a[0] | b[0]
        return names, both.select(*sorted(names), re.alias("re"), im.alias("im"))

    for i, name in enumerate(order):
        own, made = [t for t in made if name in t[0]], [t for t in made if name not in t[0]]
        one = own[0]
        for t in own[1:]:
            one = product(one, t)
        names = one[0] - {name}
        total = one[1].groupBy(*sorted(names)).agg(F.sum("re").alias("re"), F.sum("im").alias("im"))
        made.append((names, written(spark, total, "tensor") if i % cut_every == cut_every - 1 else total))
    rest = wanted.select(F.col("out"), *ends, F.lit(1.0).alias("re"), F.lit(0.0).alias("im"))
    names = {"out", *ends}
    for t in made:
        names, rest = product((names, rest), t)
    return rest.groupBy(F.col("out").alias("idx")).agg(F.sum("re").alias("re"), F.sum("im").alias("im"))
