"""What a codec's truncation does to values, with SQL functions, and measures of the errors."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType

from ampstate.codecs.base import keep_bits


@F.pandas_udf(LongType())
def bits_of(x: pd.Series) -> pd.Series:
    """The IEEE 754 word of a double, as a long; an Arrow batch at a time, as SQL has no function for it."""
    return pd.Series(x.to_numpy(np.float64).view(np.int64))


@F.pandas_udf(DoubleType())
def cut_to(x: pd.Series, keep: pd.Series) -> pd.Series:
    """x with its leading bits alone, as many as keep."""
    mask = np.int64(-1) << (64 - keep.to_numpy(np.int64))
    return pd.Series((x.to_numpy(np.float64).view(np.int64) & mask).view(np.float64))


def truncated(x: Column, delta: float) -> Column:
    """x with only the leading bits that a relative bound asks for."""
    return cut_to(x, F.lit(keep_bits(delta))) if delta > 0 else x


def pairs(values: DataFrame, delta: float, block: int) -> DataFrame:
    """block_id, pos, x, x_hat, rel_err, norm_err from (idx, x); zeros are left out of relative errors."""
    hat = truncated(F.col("x"), delta)
    rows = values.select(F.floor(F.col("idx") / block).cast("long").alias("block_id"), (F.col("idx") % block).cast("int").alias("pos"), "x", hat.alias("x_hat"))
    rel = F.when(F.col("x") != 0, F.abs((F.col("x") - F.col("x_hat")) / F.col("x")))
    return rows.select("*", rel.alias("rel_err"), (rel / delta).alias("norm_err"))


def max_by_block(errors: DataFrame) -> DataFrame:
    return errors.groupBy("block_id").agg(F.max("rel_err").alias("max_rel_err"))


def cdf(df: DataFrame, value: str, by: str | None = None) -> DataFrame:
    """Rows with the share of values up to theirs."""
    w = Window.partitionBy(by).orderBy(value) if by else Window.orderBy(value)
    return df.withColumn("share", F.cume_dist().over(w))


def normalised_cdf(errors: DataFrame, block_id: int, points: tuple[float, ...]) -> DataFrame:
    """point, share: of one block's errors over the bound, the share up to each point."""
    own = errors.where((F.col("block_id") == block_id) & F.col("norm_err").isNotNull())
    row = own.agg(F.count("*").alias("n"), *(F.count_if(F.col("norm_err") <= p).alias(f"p{i}") for i, p in enumerate(points)))
    return row.select(F.inline(F.array(*(F.struct(F.lit(p).alias("point"), (F.col(f"p{i}") / F.col("n")).alias("share")) for i, p in enumerate(points)))))


def lag1_autocorr(errors: DataFrame) -> DataFrame:
    """block_id, corr: of neighbouring relative errors in a block."""
    nxt = F.lead("rel_err").over(Window.partitionBy("block_id").orderBy("pos")).alias("following")
    return errors.where("rel_err is not null").select("block_id", "rel_err", nxt).where("following is not null").groupBy("block_id").agg(F.corr("rel_err", "following").alias("corr"))


def ks_uniform(errors: DataFrame) -> DataFrame:
    """block_id, ks: the largest gap between the errors' distribution and a uniform one up to their largest."""
    top = F.max("rel_err").over(Window.partitionBy("block_id"))
    rank = F.cume_dist().over(Window.partitionBy("block_id").orderBy("rel_err"))
    rows = errors.where("rel_err is not null").select("block_id", (F.col("rel_err") / top).alias("u"), rank.alias("share"))
    return rows.groupBy("block_id").agg(F.max(F.abs(F.col("share") - F.col("u"))).alias("ks"))


def spikiness(values: DataFrame, by: str = "block_id") -> DataFrame:
    """by, spike, corr from (by, idx, x): mean step between neighbours over the range, and their correlation."""
    before = F.lag("x").over(Window.partitionBy(by).orderBy("idx")).alias("before")
    rows = values.select(by, "x", before)
    return rows.groupBy(by).agg((F.avg(F.abs(F.col("x") - F.col("before"))) / (F.max("x") - F.min("x"))).alias("spike"), F.corr("x", "before").alias("corr"))


def shared_byte_codes(values: DataFrame, delta: float, by: str = "block_id") -> DataFrame:
    """by, code, n: how many leading bytes, 3 at most, truncated words share with the one before (first: with zero)."""
    keep = keep_bits(delta)
    mask = -(1 << (64 - keep)) if keep < 64 else -1
    word = bits_of(F.col("x")).bitwiseAND(F.lit(mask).cast("long"))
    rows = values.select(by, "idx", word.alias("word"))
    before = F.coalesce(F.lag("word").over(Window.partitionBy(by).orderBy("idx")), F.lit(0).cast("long"))
    rows = rows.select(by, F.col("word").bitwiseXOR(before).alias("diff"))
    same = lambda k: (F.shiftrightunsigned("diff", 64 - 8 * k) == 0).cast("int")
    return rows.select(by, (same(1) + same(2) + same(3)).alias("code")).groupBy(by, "code").agg(F.count("*").alias("n"))


def pre_entropy_bytes(codes: DataFrame, delta: float, by: str = "block_id") -> DataFrame:
    """by, bytes: codes and kept bytes before the general-purpose compressor, from shared_byte_codes."""
    used = -(-keep_bits(delta) // 8)
    n = F.sum("n")
    return codes.groupBy(by).agg((F.ceil(n / 4) + F.sum(F.col("n") * F.greatest(F.lit(0), used - F.col("code")))).cast("long").alias("bytes"))
