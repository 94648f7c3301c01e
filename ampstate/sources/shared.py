"""Tables in the folder that driver and executors share."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


#: Temporary folders of local sessions that name none, by application.
OWN: dict[str, str] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that the driver and all executors see: spark.checkpoint.dir.

    Only where that is unset, and only in local mode, a temporary folder takes its place.
    """
    context = spark.sparkContext
    path = spark.conf.get("spark.checkpoint.dir", None) or context.getConf().get("spark.checkpoint.dir") or OWN.get(context.applicationId)
    if not path:
        if not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        path = OWN[context.applicationId] = tempfile.mkdtemp(prefix="ampstate-")
    place = spark._jvm.org.apache.hadoop.fs.Path(path)
    full = place.getFileSystem(spark._jsc.hadoopConfiguration()).makeQualified(place).toString()
    return re.sub("^file:/+", "file:///", full.rstrip("/"))


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def written(spark: SparkSession, df: DataFrame, name: str, rows: int | None = None, each: int = 100_000) -> DataFrame:
    """df as a Parquet table in the shared folder: cuts the lineage, and a lost executor loses none of it.

    rows, an upper bound that the caller knows, keeps a small table from being dealt over as many files as a shuffle has
    partitions: a file for every each rows.
    """
    if rows is not None:
        df = df.coalesce(max(1, -(-rows // each)))
    return written_at(spark, df, name)[0]


def written_at(spark: SparkSession, df: DataFrame, name: str) -> tuple[DataFrame, str]:
    """The same, with its path, for dropped()."""
    path = fresh_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path), path


def dropped(spark: SparkSession, path: str | None) -> None:
    """Removes a table that written_at() made and that nothing will read again."""
    if path:
        place = spark._jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
