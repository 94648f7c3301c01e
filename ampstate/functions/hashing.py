"""A hash that Spark and other SQL engines compute alike: the first eight hex digits of md5."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def h(text: Column) -> Column:
    return F.conv(F.substring(F.md5(text.cast("string")), 1, 8), 16, 10).cast("long")


def h_sql(text: str) -> str:
    return f"('0x' || substr(md5({text}), 1, 8))::BIGINT"
