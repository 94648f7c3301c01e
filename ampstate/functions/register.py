"""SQL functions and table functions: ampstate.functions.register.all(spark)."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, BinaryType, DoubleType, IntegerType

from ampstate.codecs import Bound, get
from ampstate.codecs.base import decode_any, keep_bits
from ampstate.plans import builders

GATES = "step int, name string, target int, controls array<int>, params array<double>"


def encode_udf(codec: str, delta: float):
    @F.pandas_udf(BinaryType())
    def encode(values: pd.Series) -> pd.Series:
        c, bound = get(codec), Bound.rel(delta)
        return values.map(lambda v: None if v is None else c.encode(np.asarray(v, np.float64), bound))

    return encode


@F.pandas_udf(ArrayType(DoubleType()))
def amp_decode(frames: pd.Series) -> pd.Series:
    return frames.map(lambda b: None if b is None else decode_any(bytes(b)).tolist())


@F.pandas_udf(BinaryType())
def amp_encode(values: pd.Series, codec: pd.Series, delta: pd.Series) -> pd.Series:
    made = [None if v is None else get(c).encode(np.asarray(v, np.float64), Bound.rel(float(d))) for v, c, d in zip(values, codec, delta, strict=True)]
    return pd.Series(made, dtype=object)


@F.pandas_udf(IntegerType())
def xor_code(value: pd.Series, before: pd.Series) -> pd.Series:
    """Leading bytes, 3 at most, that a double shares with another one."""
    diff = value.to_numpy(np.float64).view(np.uint64) ^ before.to_numpy(np.float64).view(np.uint64)
    return pd.Series(sum((diff < np.uint64(1) << np.uint64(64 - 8 * k)).astype(np.int32) for k in (1, 2, 3)))


@F.pandas_udf(DoubleType())
def amp_truncate(values: pd.Series, delta: pd.Series) -> pd.Series:
    from ampstate.codecs.bitplane import cut

    x = values.to_numpy(np.float64)
    out = np.empty_like(x)
    for d in np.unique(delta):
        at = delta.to_numpy() == d
        out[at] = cut(np.ascontiguousarray(x[at]), keep_bits(float(d))).view(np.float64)
    return pd.Series(out)


def rows_of(circuit):
    for i, g in enumerate(circuit.gates):
        yield i, g.name, g.target, list(g.controls), [float(p) for p in g.params]


@F.udtf(returnType=GATES)
class QftGates:
    def eval(self, n: int):
        yield from rows_of(builders.qft(n))


@F.udtf(returnType=GATES)
class SearchGates:
    def eval(self, n: int, marked: int, iterations: int):
        yield from rows_of(builders.search(n, marked, iterations))


@F.udtf(returnType=GATES)
class RandomGates:
    def eval(self, rows: int, cols: int, depth: int):
        yield from rows_of(builders.random_grid(rows, cols, depth))


@F.udtf(returnType=GATES)
class QaoaGates:
    """One layer on the circle where each qubit is joined with the next two."""

    def eval(self, n: int, gamma: float, beta: float):
        edges = sorted({(min(i, (i + d) % n), max(i, (i + d) % n), 1.0) for i in range(n) for d in (1, 2)})
        yield from rows_of(builders.qaoa(n, edges, [gamma], [beta]))


@F.udtf(returnType="pos int, value double")
class BlockValues:
    def eval(self, payload: bytes):
        yield from enumerate(decode_any(bytes(payload)).tolist())


def all(spark: SparkSession) -> None:  # noqa: A001
    from ampstate.sources.gatelist import GateList

    spark.udf.register("amp_encode", amp_encode)
    spark.udf.register("amp_decode", amp_decode)
    spark.udf.register("xor_code", xor_code)
    spark.udf.register("amp_truncate", amp_truncate)
    for name, f in (("qft_gates", QftGates), ("search_gates", SearchGates), ("random_gates", RandomGates), ("qaoa_gates", QaoaGates), ("block_values", BlockValues)):
        spark.udtf.register(name, f)
    spark.dataSource.register(GateList)
