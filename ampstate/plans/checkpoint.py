"""Saving a run's compressed blocks and going on from them later."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ampstate.operators.circuit import Circuit
from ampstate.plans import blocks
from ampstate.plans.segments import Layout, rank_of


def save(spark: SparkSession, result: blocks.Run, circuit: Circuit, path: str) -> None:
    """Blocks by rank, uncompressed by Parquet as they are compressed already, then the manifest, written last."""
    layout = result.layout
    kept = result.blocks.withColumn("rank", rank_of(F.col("block_id"), Layout(layout.n, layout.log2_b, layout.log2_r)))
    kept.write.mode("overwrite").option("compression", "uncompressed").partitionBy("rank").parquet(f"{path}/blocks")
    manifest = {"circuit": circuit.digest, "n": layout.n, "log2_b": layout.log2_b, "log2_r": layout.log2_r, "next_step": result.next_step, "level": result.level}
    spark.createDataFrame([(json.dumps(manifest),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def load(spark: SparkSession, circuit: Circuit, path: str) -> tuple[DataFrame, Layout, int, int]:
    """Blocks, layout, next step and level; another circuit than the saved one is refused."""
    manifest = json.loads(spark.read.text(f"{path}/manifest").first()[0])
    if manifest["circuit"] != circuit.digest:
        raise ValueError("the checkpoint is of another circuit")
    state = spark.read.parquet(f"{path}/blocks").select(*blocks.BLOCK_COLUMNS)
    return state, Layout(manifest["n"], manifest["log2_b"], manifest["log2_r"]), manifest["next_step"], manifest["level"]


def resume(spark: SparkSession, circuit: Circuit, path: str, **options) -> blocks.Run:
    state, layout, step, level = load(spark, circuit, path)
    return blocks.run(spark, circuit, layout, state=state, first_step=step, level=level, **options)
