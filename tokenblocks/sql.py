"""SQL entry points: functions for packing and measures, an aggregate, and table functions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .functions.kernels import bwt as _bwt
from .functions.kernels import coders
from .operators import codecs


def _bytes(x: bytes | None) -> np.ndarray:
    return np.frombuffer(x or b"", np.uint8)


@F.pandas_udf(T.BinaryType())
def pack(data: pd.Series, codec: pd.Series) -> pd.Series:
    return pd.Series([None if d is None else codecs.encode(pa.array([d], pa.binary()), c, "length_prefixed", want_perm=False).data for d, c in zip(data, codec)])


@F.pandas_udf(T.BinaryType())
def unpack(data: pd.Series) -> pd.Series:
    return pd.Series([None if d is None else codecs.decode(d, pa.binary(), want_perm=False)[0][0].as_py() for d in data])


@F.pandas_udf(T.BinaryType())
def mtf(data: pd.Series) -> pd.Series:
    return data.map(lambda d: None if d is None else coders.mtf_encode(_bytes(d)).tobytes())


@F.pandas_udf(T.ArrayType(T.IntegerType()))
def zrle(data: pd.Series) -> pd.Series:
    return data.map(lambda d: None if d is None else coders.zrle_encode(_bytes(d)).astype(np.int32))


@F.pandas_udf(T.DoubleType())
def h0(data: pd.Series) -> pd.Series:
    return data.map(lambda d: None if d is None else coders.entropy(_bytes(d)))


@F.pandas_udf(T.BinaryType())
def bwt(data: pd.Series) -> pd.Series:
    return data.map(lambda d: None if d is None else _bwt.bwt_encode(_bytes(d))[0].tobytes())


@F.pandas_udf(T.BinaryType())
def pack_agg(token: pd.Series, rid: pd.Series, codec: pd.Series) -> bytes:
    """One packed stream of the tokens of a group, in the order of rid."""
    values = pa.array(token.iloc[np.argsort(rid.to_numpy(), kind="stable")], pa.string())
    return codecs.encode(values, codec.iloc[0] if len(codec) else "cot", want_perm=False).data


@F.udtf(returnType=T.StructType([T.StructField("rid", T.IntegerType()), T.StructField("token", T.StringType())]))
class decode_block:  # noqa: N801
    def eval(self, payload: bytes) -> Iterator[tuple]:
        for rid, token in enumerate(codecs.decode(payload, pa.string(), want_perm=False)[0].to_pylist()):
            yield rid, token


@F.udtf(returnType=T.StructType([T.StructField("pos", T.IntegerType()), T.StructField("byte", T.IntegerType())]))
class byte_columns:  # noqa: N801
    def eval(self, token: str) -> Iterator[tuple]:
        yield from enumerate((token or "").encode(), 1)


def register(spark: SparkSession) -> None:
    for name, f in (("pack", pack), ("unpack", unpack), ("mtf", mtf), ("zrle", zrle), ("h0", h0), ("bwt", bwt), ("pack_agg", pack_agg)):
        spark.udf.register(name, f)
    spark.udtf.register("decode_block", decode_block)
    spark.udtf.register("byte_columns", byte_columns)
