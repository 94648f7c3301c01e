"""Gates from a stream of events, and what is kept of them while they come."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ampstate.operators.circuit import Circuit
from ampstate.operators.gates import Gate
from ampstate.plans import blocks
from ampstate.plans.adaptive import Policy
from ampstate.plans.builders import event_gates
from ampstate.plans.segments import Layout
from ampstate.schema import BLOCK_ROW

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, pattern: str = "events*.parquet") -> DataFrame:
    return spark.readStream.schema(EVENTS).option("pathGlobFilter", pattern).parquet(folder)


def timed(df: DataFrame) -> DataFrame:
    """ts as a point in time: a watermark cannot stand on one without a zone."""
    return df.withColumn("ts", F.col("ts").cast("timestamp"))


def read_gates(spark: SparkSession, folder: str, n: int) -> DataFrame:
    return timed(event_gates(read_events(spark, folder), n))


def with_lateness(df: DataFrame, delay: str = "10 minutes") -> DataFrame:
    """Gates do not commute, so those later than the watermark are dropped by what follows."""
    return df.withWatermark("ts", delay)


def layers(df: DataFrame, size: str = "1 hour") -> DataFrame:
    """A layer of gates, in order, for each tumbling window."""
    return df.groupBy(F.window("ts", size)).agg(F.array_sort(F.collect_list(F.struct("ts", "event_id", "name", "target", "controls"))).alias("gates"))


def gate_mix(df: DataFrame, size: str = "2 hours", slide: str = "30 minutes") -> DataFrame:
    return df.groupBy(F.window("ts", size, slide), "name").count()


def sessions(df: DataFrame, gap: str = "30 minutes") -> DataFrame:
    return df.groupBy("user_id", F.session_window("ts", gap)).count()


def dedup(df: DataFrame) -> DataFrame:
    return df.dropDuplicatesWithinWatermark(["event_id"])


def resolve(df: DataFrame, registry: DataFrame) -> DataFrame:
    """Gates beside their registry row; the registry has a row a gate name."""
    return df.join(F.broadcast(registry), "name")


def match_requests(gates: DataFrame, requests: DataFrame, within: str = "10 minutes") -> DataFrame:
    """Gates with the measurement requests (request_ts, qubit) that follow on their target within a time."""
    on = (F.col("target") == F.col("qubit")) & (F.col("request_ts") >= F.col("ts")) & (F.col("request_ts") <= F.col("ts") + F.expr(f"INTERVAL {within}"))
    return gates.join(requests, on)


def rolling_bytes(df: DataFrame, size: str = "1 hour", slide: str = "15 minutes") -> DataFrame:
    """Bytes and ratio of written blocks (ts, raw_bytes, cb_bytes) over a sliding window: the footprint while a run goes on."""
    return df.groupBy(F.window("ts", size, slide)).agg(F.sum("cb_bytes").alias("bytes"), (F.sum("raw_bytes") / F.sum("cb_bytes")).alias("ratio"))


def late_rows(df: DataFrame, until: str) -> DataFrame:
    """Rows of a batch that a watermark at until leaves out, to be counted or kept aside."""
    return df.where(F.col("ts") < F.lit(until).cast("timestamp"))


def each_batch(df: DataFrame, apply: Callable[[DataFrame, int], None], checkpoint: str):
    """Runs apply on every micro-batch in order; what is there is taken and the stream ends."""
    return df.writeStream.foreachBatch(apply).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def committed(spark: SparkSession, folder: str) -> tuple[int, DataFrame | None]:
    """The last batch whose state stands in a folder, and that state's blocks; -1 and None before the first."""
    place = spark._jvm.org.apache.hadoop.fs.Path(folder)
    fs = place.getFileSystem(spark._jsc.hadoopConfiguration())
    names = [x.getPath().getName() for x in fs.listStatus(place)] if fs.exists(place) else []
    done = [int(n.split("-")[1]) for n in names if n.startswith("done-")]
    if not done:
        return -1, None
    return max(done), spark.read.schema(BLOCK_ROW).parquet(f"{folder}/state-{max(done)}")


def commit_batch(batch: DataFrame, batch_id: int, n: int, layout: Layout, folder: str, policy: Policy | None = None, most: int = 100_000) -> bool:
    """Applies a batch's gates, in order of (ts, event_id), to the state in a folder; False if this batch was committed before.

    The new state stands beside the old one and counts once its mark is written, so a batch that is run again after a failure
    is applied exactly once. A batch has at most most gates, as they come to the driver.
    """
    spark = batch.sparkSession
    last, state = committed(spark, folder)
    if last >= batch_id:
        return False
    rows = batch.orderBy("ts", "event_id").select("name", "target", "controls").limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"more than {most} gates in a batch")
    circuit = Circuit(n, tuple(Gate(r["name"], r["target"], tuple(r["controls"])) for r in rows))
    state = blocks.basis(spark, layout) if state is None else state
    after = blocks.run(spark, circuit, layout, policy=policy, state=state).blocks if rows else state
    after.write.mode("overwrite").option("compression", "uncompressed").parquet(f"{folder}/state-{batch_id}")
    spark.createDataFrame([(batch_id, len(rows))], "batch long, gates long").coalesce(1).write.mode("overwrite").parquet(f"{folder}/done-{batch_id}")
    return True


def run_blocks(gates: DataFrame, n: int, layout: Layout, folder: str, checkpoint: str, policy: Policy | None = None):
    """A shared state kept by a stream of gates: each micro-batch is committed under its number."""
    return each_batch(gates, lambda batch, batch_id: commit_batch(batch, batch_id, n, layout, folder, policy) and None, checkpoint)
