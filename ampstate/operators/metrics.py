"""Measures over block and metric tables: none of them reads a payload."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def ratio(blocks: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    return blocks.groupBy(*by).agg((F.sum("raw_bytes") / F.sum("cb_bytes")).alias("ratio"))


def ratio_cube(blocks: DataFrame, by: tuple[str, ...]) -> DataFrame:
    return blocks.cube(*by).agg(F.sum("raw_bytes").alias("raw_bytes"), F.sum("cb_bytes").alias("cb_bytes"), F.grouping_id().alias("grouping"))


def min_ratio(run: DataFrame, required_bytes: int | None = None) -> DataFrame:
    """The least ratio over a run's steps and the step it falls in; absent (zero) blocks count if the state's size is given."""
    raw = F.lit(float(required_bytes)) if required_bytes else F.sum("raw_bytes")
    steps = run.groupBy("step").agg((raw / F.sum("cb_bytes")).alias("ratio"))
    return steps.agg(F.min("ratio").alias("min_ratio"), F.min_by("step", "ratio").alias("step"))


def per_gate(seconds: float, gates: int) -> float:
    return seconds / gates


def cache_stats(run: DataFrame) -> DataFrame:
    return run.groupBy("rank").agg(F.sum("cache_lookups").alias("lookups"), F.sum("cache_hits").alias("hits")).withColumn("hit_rate", F.try_divide("hits", "lookups"))


def normalised(df: DataFrame, value: str, least: bool = True) -> DataFrame:
    """value over the least (or first) value, for tables of a few configurations."""
    base = df.agg((F.min if least else F.first)(value).alias("base"))
    return df.join(F.broadcast(base), F.lit(True)).withColumn("normalised", F.col(value) / F.col("base")).drop("base")


def mean_fidelity(runs: DataFrame) -> DataFrame:
    """One row: the mean fidelity of runs, and their least and largest gain in qubits."""
    return runs.agg(F.avg("fidelity").alias("mean_fidelity"), F.min("gain").alias("least_gain"), F.max("gain").alias("largest_gain"), F.count("*").alias("runs"))


def exchange_seconds(spark: SparkSession, group: str) -> float:
    """What the tasks of a job group took to write and to fetch shuffled rows, by the longest stage each way."""
    context = spark.sparkContext
    store, wrote, fetched = context._jsc.sc().statusStore(), 0, 0
    tracker = context.statusTracker()
    for job in tracker.getJobIdsForGroup(group):
        for stage in tracker.getJobInfo(job).stageIds:
            try:
                s = store.lastStageAttempt(stage)
            except Exception:  # noqa: BLE001  no longer kept, or never run
                continue
            tasks = max(1, s.numCompleteTasks())
            wrote, fetched = max(wrote, s.shuffleWriteTime() / 1e9 / tasks), max(fetched, s.shuffleFetchWaitTime() / 1e3 / tasks)
    return wrote + fetched
