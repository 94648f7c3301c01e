"""Measurement, sampling, assertions and expectations on row states."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ampstate.functions import bits, cx
from ampstate.sources.shared import written


def weight() -> Column:
    """Probability of a row."""
    return cx.abs2(F.col("re"), F.col("im"))


def norm(state: DataFrame) -> DataFrame:
    return state.agg(F.sum(weight()).alias("norm2"))


def prob(state: DataFrame, q: int) -> DataFrame:
    """p0 and p1 of a qubit."""
    one = bits.get(F.col("idx"), q) == 1
    return state.agg(F.coalesce(F.sum(F.when(~one, weight())), F.lit(0.0)).alias("p0"), F.coalesce(F.sum(F.when(one, weight())), F.lit(0.0)).alias("p1"))


def collapse(state: DataFrame, q: int, outcome: int) -> DataFrame:
    """The state after a qubit was found as outcome, with norm 1."""
    kept = state.where(bits.get(F.col("idx"), q) == outcome)
    scale = kept.agg(F.sqrt(F.sum(weight())).alias("scale"))
    return kept.join(F.broadcast(scale), F.lit(True)).select("idx", (F.col("re") / F.col("scale")).alias("re"), (F.col("im") / F.col("scale")).alias("im"))


def measure(state: DataFrame, q: int, u: float) -> tuple[int, DataFrame]:
    """Outcome of a qubit for a uniform number u in [0, 1), and the collapsed state."""
    p = prob(state, q).first()
    outcome = int(u * (p["p0"] + p["p1"]) >= p["p0"])
    return outcome, collapse(state, q, outcome)


def top_outcomes(state: DataFrame, k: int) -> DataFrame:
    return state.select("idx", weight().alias("prob")).orderBy(F.desc("prob"), "idx").limit(k)


def sample(state: DataFrame, uniforms: DataFrame, fan_bits: int = 8, top: int = 1 << 12) -> DataFrame:
    """shot, idx for uniforms (shot, u in [0, 1)): the outcome whose interval of the distribution function has u.

    The masses of index ranges are summed level by level, 2^fan_bits ranges to the next longer one. A shot finds its range on
    the first level, of at most top ranges, and goes down by joins on the range it is in, whose parts are one row; so no level is
    ordered in one task, and a shot stays one row on each level.
    """
    spark = state.sparkSession
    levels = [written(spark, state.select("idx", weight().alias("p")).where("p > 0"), "masses").select(F.col("idx").alias("at"), "p")]
    while levels[-1].agg(F.count("*")).first()[0] > top:
        levels.append(written(spark, levels[-1].groupBy(F.shiftright("at", fan_bits).alias("at")).agg(F.sum("p").alias("p")), "masses"))
    total = levels[-1].agg(F.sum("p").alias("total"))
    shots = uniforms.join(F.broadcast(total), F.lit(True)).select("shot", (F.col("u") * F.col("total")).alias("x"), F.lit(0.0).alias("base"))
    first = parts_of(levels[-1], F.lit(0).cast("long"))
    placed = in_parts(shots.join(F.broadcast(first), F.lit(True)), top.bit_length())
    for rows in reversed(levels[:-1]):
        placed = in_parts(placed.join(parts_of(rows, F.shiftright("at", fan_bits)), F.col("range") == F.col("parent")), fan_bits)
    return placed.select("shot", F.col("range").alias("idx"))


def parts_of(masses: DataFrame, parent: Column) -> DataFrame:
    """parent, and as arrays in order of at: ats, and ends, the sums of p up to each."""
    within = Window.partitionBy("parent").orderBy("at").rowsBetween(Window.unboundedPreceding, 0)
    ends = masses.select("at", parent.alias("parent"), "p").withColumn("end", F.sum("p").over(within))
    made = ends.groupBy("parent").agg(F.array_sort(F.collect_list(F.struct("at", "end"))).alias("parts"))
    return made.select("parent", F.col("parts.at").alias("ats"), F.col("parts.end").alias("ends"))


def in_parts(met: DataFrame, steps: int) -> DataFrame:
    """shot, x, and the part (range, base) that x lies in, of rows with base, ats and ends: by halving, for 2^steps parts at most.

    What rounding leaves between a range's sum and its parts' falls to the last part.
    """
    halves = F.array(*(F.lit(1 << k) for k in reversed(range(steps))))
    over = lambda i: F.coalesce(F.col("base") + F.get("ends", i) <= F.col("x"), F.lit(False))
    at = F.least(F.aggregate(halves, F.lit(0), lambda i, half: F.when(over(i + half - 1), i + half).otherwise(i)), F.size("ends") - 1)
    found = met.select("shot", "x", "base", "ats", "ends", at.alias("part"))
    return found.select("shot", "x", F.get("ats", F.col("part")).alias("range"), F.when(F.col("part") > 0, F.col("base") + F.get("ends", F.col("part") - 1)).otherwise(F.col("base")).alias("base"))


def purity(state: DataFrame, q: int) -> DataFrame:
    """Trace of the squared reduced state of one qubit: 1 for a product, 1/2 if fully entangled."""
    low, one = bits.clear(F.col("idx"), q).alias("low"), bits.get(F.col("idx"), q) == 1
    part = lambda c, on: F.sum(F.when(on, F.col(c)).otherwise(0.0))
    pairs = state.groupBy(low).agg(part("re", ~one).alias("a"), part("im", ~one).alias("b"), part("re", one).alias("c"), part("im", one).alias("d"))
    s = pairs.agg(F.sum(F.expr("a * a + b * b")).alias("p0"), F.sum(F.expr("c * c + d * d")).alias("p1"), F.sum(F.expr("a * c + b * d")).alias("x"), F.sum(F.expr("a * d - b * c")).alias("y"))
    return s.select(F.expr("p0 * p0 + p1 * p1 + 2 * (x * x + y * y)").alias("purity"))


def expect_z(state: DataFrame, masks: list[int]) -> DataFrame:
    """mask, value: the mean of the product of Z over each mask's qubits."""
    value = lambda m: F.sum(weight() * (1 - 2 * bits.parity(F.col("idx"), m))).alias(str(m))
    row = state.agg(*(value(m) for m in masks))
    return row.select(F.inline(F.array(*(F.struct(F.lit(m).cast("long").alias("mask"), F.col(str(m)).alias("value")) for m in masks))))


def expect_cut(state: DataFrame, edges: list[tuple[int, int, float]]) -> DataFrame:
    """The mean weight of the cut that a bit string makes of a graph; one pass, the edges as one expression."""
    cut = F.lit(0.0)
    for u, v, w in edges:
        cut = cut + w * bits.parity(F.col("idx"), (1 << u) | (1 << v))
    return state.agg(F.sum(weight() * cut).alias("cut"))


def is_classical(state: DataFrame, index: int, tol: float = 1e-9) -> bool:
    row = state.agg(F.sum(F.when(F.col("idx") == index, weight())).alias("own"), F.sum(weight()).alias("all")).first()
    return row["own"] is not None and abs(row["own"] - 1) <= tol and abs(row["all"] - 1) <= tol


def is_uniform(state: DataFrame, qubits: list[int], tol: float = 1e-9) -> bool:
    """Whether all values of these qubits are equally likely."""
    key = F.lit(0).cast("long")
    for k, q in enumerate(qubits):
        key = key.bitwiseOR(F.shiftleft(bits.get(F.col("idx"), q).cast("long"), k))
    row = state.groupBy(key.alias("k")).agg(F.sum(weight()).alias("p")).agg(F.count("*").alias("n"), F.min("p").alias("low"), F.max("p").alias("high")).first()
    return row["n"] == 1 << len(qubits) and row["high"] - row["low"] <= tol


def is_product(state: DataFrame, q: int, tol: float = 1e-9) -> bool:
    """Whether a qubit is in a product with the rest."""
    return abs(purity(state, q).first()[0] - 1) <= tol
