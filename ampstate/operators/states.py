"""States as rows: (idx, re, im), absent indices are zero."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ampstate.functions import cx
from ampstate.schema import STATE_ROW
from ampstate.sources.shared import written


def basis(spark: SparkSession, n: int, index: int = 0) -> DataFrame:
    if not 0 <= index < 1 << n:
        raise ValueError(f"index {index} is outside {n} qubits")
    return spark.createDataFrame([(index, 1.0, 0.0)], STATE_ROW)


def uniform(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(1 << n).select(F.col("id").alias("idx"), F.lit(2.0 ** (-n / 2)).alias("re"), F.lit(0.0).alias("im"))


def view(state: DataFrame, name: str = "state") -> DataFrame:
    """The state under a name that SQL can read."""
    state.createOrReplaceTempView(name)
    return state


def numbered(df: DataFrame, order: list[str], name: str = "idx", keep: list[str] | None = None) -> DataFrame:
    """df with 0, 1, 2 ... in the order of some columns, without gathering it: range partitions are sorted and written,
    counted, and each gets the rows before it as an offset. keep names the columns still wanted then, all if not given."""
    spark = df.sparkSession
    cut = df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("part__", F.spark_partition_id()).withColumn("at__", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1))
    cut = written(spark, cut.select(*(keep or df.columns), "part__", "at__"), "numbered")
    before = Window.orderBy("part__").rowsBetween(Window.unboundedPreceding, -1)  # a row a partition
    offsets = cut.groupBy("part__").count().select("part__", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("offset__"))
    return cut.join(F.broadcast(offsets), "part__").withColumn(name, F.col("at__") + F.col("offset__")).drop("part__", "at__", "offset__")


def from_table(df: DataFrame, re: Column, im: Column | None = None, order: list[str] | None = None, n: int | None = None, dense: str | None = None, pad: str = "truncate", zeros: bool = False) -> DataFrame:
    """Amplitude encoding: the rows' values in an order, divided by their norm.

    dense names a column that already counts 0, 1, 2 ...; else order gives the place. With pad 'truncate' rows from 2^n on
    are left out, with 'zero' n must have room for all, and absent rows are zero. n is taken from the rows if not given. zeros keeps the
    rows whose amplitude is zero.
    """
    re, im = re.cast("double"), F.lit(0.0) if im is None else im.cast("double")
    if dense:
        rows = df.select(F.col(dense).cast("long").alias("idx"), re.alias("re"), im.alias("im"))
    else:
        rows = numbered(df.select(*order, re.alias("re__"), im.alias("im__")), order, keep=["re__", "im__"]).select("idx", F.col("re__").alias("re"), F.col("im__").alias("im"))
    if n is None:
        count = rows.count()
        n = max(1, (count.bit_length() - 1 if pad == "truncate" else (max(count, 2) - 1).bit_length()))
    rows = rows.where(F.col("idx") < (1 << n))
    if not zeros:
        rows = rows.where((F.col("re") != 0) | (F.col("im") != 0))
    bad = F.isnan("re") | F.isnan("im") | (F.abs("re") == float("inf")) | (F.abs("im") == float("inf"))
    rows = rows.withColumn("re", F.when(bad, F.raise_error(F.lit("an amplitude is not finite"))).otherwise(F.col("re")))
    norm = rows.agg(F.sqrt(F.sum(cx.abs2(F.col("re"), F.col("im")))).alias("norm"))
    return rows.join(F.broadcast(norm), F.lit(True)).select("idx", (F.col("re") / F.col("norm")).alias("re"), (F.col("im") / F.col("norm")).alias("im"))
