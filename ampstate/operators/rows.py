"""The row engine: a gate is a projection, or one grouped aggregate and an explode."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ampstate.functions import bits, cx
from ampstate.operators import states
from ampstate.operators.circuit import Circuit
from ampstate.operators.gates import Gate
from ampstate.sources.shared import written


def apply(state: DataFrame, gate: Gate) -> DataFrame:
    """The state after a gate. Diagonal gates and bit flips are projections; others shuffle once, by the index without
    the target bit; rows whose controls are not all 1 pass by."""
    touched = bits.all_ones(F.col("idx"), gate.controls) if gate.controls else F.lit(True)
    a, b, c, d = gate.matrix
    if gate.kind == "permutation":
        return state.select(F.when(touched, bits.flip(F.col("idx"), gate.target)).otherwise(F.col("idx")).alias("idx"), "re", "im")
    if gate.kind == "diagonal":
        one = bits.get(F.col("idx"), gate.target) == 1
        (r0, i0), (r1, i1) = cx.times(a, F.col("re"), F.col("im")), cx.times(d, F.col("re"), F.col("im"))
        re, im = F.when(one, r1).otherwise(r0), F.when(one, i1).otherwise(i0)
        return state.select("idx", F.when(touched, re).otherwise(F.col("re")).alias("re"), F.when(touched, im).otherwise(F.col("im")).alias("im"))
    mixed = pair_update(state.where(touched) if gate.controls else state, gate)
    return mixed.unionByName(state.where(~touched)) if gate.controls else mixed


def pair_update(state: DataFrame, gate: Gate) -> DataFrame:
    a, b, c, d = gate.matrix
    one = bits.get(F.col("idx"), gate.target) == 1
    part = lambda x, on: F.sum(F.when(on, x).otherwise(0.0))
    pairs = state.groupBy(bits.clear(F.col("idx"), gate.target).alias("low")).agg(part(F.col("re"), ~one).alias("r0"), part(F.col("im"), ~one).alias("i0"), part(F.col("re"), one).alias("r1"), part(F.col("im"), one).alias("i1"))
    add = lambda x, y: (x[0] + y[0], x[1] + y[1])
    zero, first = (F.col("r0"), F.col("i0")), (F.col("r1"), F.col("i1"))
    top, bottom = add(cx.times(a, *zero), cx.times(b, *first)), add(cx.times(c, *zero), cx.times(d, *first))
    two = F.array(F.struct(F.col("low").alias("idx"), top[0].alias("re"), top[1].alias("im")), F.struct(bits.put(F.col("low"), gate.target).alias("idx"), bottom[0].alias("re"), bottom[1].alias("im")))
    return drop_zeros(pairs.select(F.inline(two)))


def drop_zeros(state: DataFrame, tol: float = 0.0) -> DataFrame:
    return state.where((F.abs(F.col("re")) > tol) | (F.abs(F.col("im")) > tol))


def apply_join(state: DataFrame, gate: Gate) -> DataFrame:
    """A mixing gate as a self-join on the partner index: two shuffles, kept to compare with."""
    if gate.controls:
        raise ValueError("only without controls")
    a, b, c, d = gate.matrix
    other = state.select(bits.flip(F.col("idx"), gate.target).alias("idx"), F.col("re").alias("pr"), F.col("im").alias("pi"))
    both = state.join(other, "idx", "full_outer").na.fill(0.0)
    one = bits.get(F.col("idx"), gate.target) == 1
    add = lambda x, y: (x[0] + y[0], x[1] + y[1])
    own, far = (F.col("re"), F.col("im")), (F.col("pr"), F.col("pi"))
    top, bottom = add(cx.times(a, *own), cx.times(b, *far)), add(cx.times(c, *far), cx.times(d, *own))
    return drop_zeros(both.select("idx", F.when(one, bottom[0]).otherwise(top[0]).alias("re"), F.when(one, bottom[1]).otherwise(top[1]).alias("im")))


def apply_kron(state: DataFrame, gate: Gate, n: int) -> DataFrame:
    """The baseline that builds the whole operator: a sparse 2^n x 2^n matrix as columns of at most two entries, then a join and
    a sum. Its cost is that of 2^n rows whatever the state holds."""
    spark = state.sparkSession
    a, b, c, d = gate.matrix
    column = F.col("id")
    one = bits.get(column, gate.target) == 1
    on = bits.all_ones(column, gate.controls) if gate.controls else F.lit(True)
    value = lambda x, y: F.struct(F.when(one, F.lit(complex(y).real)).otherwise(F.lit(complex(x).real)).alias("mr"), F.when(one, F.lit(complex(y).imag)).otherwise(F.lit(complex(x).imag)).alias("mi"))
    own = F.when(on, value(a, d)).otherwise(F.struct(F.lit(1.0).alias("mr"), F.lit(0.0).alias("mi")))
    far = F.when(on, value(c, b)).otherwise(F.struct(F.lit(0.0).alias("mr"), F.lit(0.0).alias("mi")))
    entries = F.array(F.struct(column.alias("row"), own.alias("m")), F.struct(bits.flip(column, gate.target).alias("row"), far.alias("m")))
    matrix = spark.range(1 << n).select(column.alias("idx"), F.inline(entries)).select("idx", "row", "m.mr", "m.mi").where("mr <> 0 or mi <> 0")
    re, im = cx.mul((F.col("mr"), F.col("mi")), (F.col("re"), F.col("im")))
    return drop_zeros(matrix.join(state, "idx").groupBy(F.col("row").alias("idx")).agg(F.sum(re).alias("re"), F.sum(im).alias("im")))


def run(spark, circuit: Circuit, state: DataFrame | None = None, cut_every: int = 24) -> DataFrame:
    """The state after a circuit; every so many shuffling gates a written table cuts the lineage."""
    now = states.basis(spark, circuit.n, circuit.initial) if state is None else state
    mixing = 0
    for gate in circuit.gates:
        now = apply(now, gate)
        mixing += gate.kind == "mixing"
        if mixing and mixing % cut_every == 0 and gate.kind == "mixing":
            now = written(spark, now, "state")
    return now


def sql_of(gate: Gate, source: str, bit: str | None = None, mask: str | None = None) -> str:
    """The gate as one SELECT over (idx, re, im), in a dialect that Spark and DuckDB share but for the name of xor.

    bit and mask are SQL for the target's bit and the controls' bits where these depend on a table.
    """
    (a, b, c, d), t = (tuple(map(complex, gate.matrix))), bit or 1 << gate.target
    m = mask or bits.mask(gate.controls)
    entry = lambda z, r, i: (f"({z.real!r} * {r} - {z.imag!r} * {i})", f"({z.real!r} * {i} + {z.imag!r} * {r})")
    own = [entry(x, "s.re", "s.im") for x in (a, d)]
    far = [entry(x, "coalesce(p.re, 0)", "coalesce(p.im, 0)") for x in (b, c)]
    pick = lambda k: f"CASE WHEN (s.idx & {m}) <> {m} THEN s.{('re', 'im')[k]} WHEN (s.idx & {t}) = 0 THEN {own[0][k]} + {far[0][k]} ELSE {own[1][k]} + {far[1][k]} END"
    every = f"(SELECT idx, sum(re) AS re, sum(im) AS im FROM (SELECT idx, re, im FROM {source} UNION ALL SELECT xor(idx, {t}), 0.0, 0.0 FROM {source}) AS u GROUP BY idx)"
    return f"SELECT s.idx AS idx, {pick(0)} AS re, {pick(1)} AS im FROM {every} AS s LEFT JOIN {source} AS p ON p.idx = xor(s.idx, {t})"
