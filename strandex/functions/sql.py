"""Coders for SQL: Arrow functions run_encode, run_decode, run_size and the table functions run_intervals, run_explain."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import arrow_udf, udtf

from strandex.functions.coders import CODERS


@arrow_udf(T.BinaryType())
def run_encode(codec: pa.Array, docs: pa.Array) -> pa.Array:
    """The bytes of sorted numbers from 1. A list given here is one value, so it should be short; indexes cut blocks."""
    return pa.array([None if d is None else CODERS[c].encode(np.array(d, np.int64)) for c, d in zip(codec.to_pylist(), docs.to_pylist())], pa.binary())


@arrow_udf(T.ArrayType(T.LongType()))
def run_decode(codec: pa.Array, data: pa.Array, n: pa.Array) -> pa.Array:
    return pa.array([None if d is None else CODERS[c].decode(d, k).tolist() for c, d, k in zip(codec.to_pylist(), data.to_pylist(), n.to_pylist())], pa.list_(pa.int64()))


@arrow_udf(T.LongType())
def run_size(codec: pa.Array, docs: pa.Array) -> pa.Array:
    return pa.array([None if d is None else CODERS[c].bits(np.array(d, np.int64)) for c, d in zip(codec.to_pylist(), docs.to_pylist())], pa.int64())


@udtf(returnType=T.StructType().add("start", "long").add("stop", "long"))
class RunIntervals:
    """Rows (start, stop) of coded numbers, runs not written out."""

    def eval(self, codec: str, data: bytes, n: int) -> Iterator[tuple[int, int]]:
        if data is not None:
            a, b = CODERS[codec].intervals(data, n)
            yield from zip(a.tolist(), b.tolist())


@udtf(returnType=T.StructType().add("word_no", "integer").add("header", "integer").add("word", "string"))
class RunExplain:
    """The 32-bit words of a coded list: place, header and hexadecimal form."""

    def eval(self, data: bytes) -> Iterator[tuple[int, int, str]]:
        for i in range(0, len(data or b"") // 4 * 4, 4):
            yield i // 4, data[i] >> 4, data[i : i + 4].hex()


def register(spark: SparkSession) -> None:
    for name, f in (("run_encode", run_encode), ("run_decode", run_decode), ("run_size", run_size)):
        spark.udf.register(name, f)
    for name, f in (("run_intervals", RunIntervals), ("run_explain", RunExplain)):
        spark.udtf.register(name, f)
