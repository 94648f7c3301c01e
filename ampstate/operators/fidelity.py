"""Fidelity of a state, measured and bounded."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def exact(ideal: DataFrame, sim: DataFrame, normalise: bool = False, strategy: str | None = None) -> DataFrame:
    """One row: the magnitude of the overlap of two states, by a join on idx.

    strategy names a join for Spark, as SHUFFLE_HASH where one state is far sparser, or MERGE for two that are large.
    """
    a, b = ideal.select("idx", F.col("re").alias("ar"), F.col("im").alias("ai")), sim.select("idx", "re", "im")
    out = a.join(b.hint(strategy) if strategy else b, "idx").agg(F.coalesce(F.sum(F.col("ar") * F.col("re") + F.col("ai") * F.col("im")), F.lit(0.0)).alias("x"), F.coalesce(F.sum(F.col("ar") * F.col("im") - F.col("ai") * F.col("re")), F.lit(0.0)).alias("y"))
    out = out.select(F.sqrt(F.col("x") ** 2 + F.col("y") ** 2).alias("fidelity"))
    if normalise:
        norms = [d.agg(F.sqrt(F.sum(F.col(r) ** 2 + F.col(i) ** 2)).alias(f"n{k}")) for k, (d, r, i) in enumerate(((a, "ar", "ai"), (b, "re", "im")))]
        for d in norms:
            out = out.join(F.broadcast(d), F.lit(True))
        out = out.select((F.col("fidelity") / F.col("n0") / F.col("n1")).alias("fidelity"))
    return out


def step_bound(delta: float) -> float:
    return 1.0 - delta


def lower_bound(deltas: list[float], method: str = "product") -> float:
    """'product' of 1 - delta over the steps; 'linear', 1 less their sum, holds even where states already differ."""
    if method == "linear":
        return max(0.0, 1.0 - sum(deltas))
    out = 1.0
    for d in deltas:
        out *= 1.0 - d
    return out


def lower_bound_df(steps: DataFrame, method: str = "product") -> DataFrame:
    """The same over a table with a column delta."""
    if method == "linear":
        return steps.agg(F.greatest(F.lit(0.0), 1 - F.sum("delta")).alias("bound"))
    return steps.agg(F.product(1 - F.col("delta")).alias("bound"))


def curve(counts: DataFrame, deltas: tuple[float, ...]) -> DataFrame:
    """delta, gates, bound for each number of gates in counts (gates) and each level."""
    levels = F.explode(F.array(*map(F.lit, deltas))).alias("delta")
    return counts.select("gates", levels).select("delta", "gates", F.pow(1 - F.col("delta"), F.col("gates")).alias("bound"))


def running(steps: DataFrame) -> DataFrame:
    """step, bound: the bound after each step of one run (as many rows as the run has gates)."""
    w = Window.orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    return steps.select("step", F.exp(F.sum(F.log(1 - F.col("delta"))).over(w)).alias("bound"))


def as_noise(state: DataFrame, truncated: DataFrame) -> DataFrame:
    """What truncation takes away, as a state of its own: idx, re, im of the difference."""
    b = truncated.select("idx", F.col("re").alias("br"), F.col("im").alias("bi"))
    both = state.join(b, "idx", "full_outer").na.fill(0.0)
    return both.select("idx", (F.col("re") - F.col("br")).alias("re"), (F.col("im") - F.col("bi")).alias("im")).where("re <> 0 or im <> 0")
