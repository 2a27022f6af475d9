"""Functions for SQL: encode, decode, price and unpack lists."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import kernels as K

ENCODED = T.StructType([T.StructField("n", T.IntegerType()), T.StructField("field", T.IntegerType()), T.StructField("header", T.BinaryType()), T.StructField("payload", T.BinaryType()), T.StructField("residual", T.BinaryType())])


@F.pandas_udf(ENCODED)
def lp_encode(gaps: pd.Series, codec: pd.Series) -> pd.DataFrame:
    rows = [K.obp_encode([np.asarray(g, dtype=np.int64)], c)[0] for g, c in zip(gaps, codec)]
    return pd.DataFrame([(len(g), e["field"], e["header"], e["payload"], e["residual"]) for g, e in zip(gaps, rows)], columns=ENCODED.names)


@F.pandas_udf(T.ArrayType(T.LongType()))
def lp_decode(encoded: pd.DataFrame, codec: pd.Series) -> pd.Series:
    return pd.Series([K.obp_decode(int(n), c, int(f), h, p, r) for n, f, h, p, r, c in zip(*(encoded[x] for x in ENCODED.names), codec)])


@F.pandas_udf(T.LongType())
def lp_bits(gaps: pd.Series, codec: pd.Series) -> pd.Series:
    rows = [K.obp_encode([np.asarray(g, dtype=np.int64)], c)[0] for g, c in zip(gaps, codec)]
    return pd.Series([e["cost"] + e["resid"] for e in rows])


@F.pandas_udf(T.BinaryType())
def lp_pack(ids: pd.Series) -> bytes:
    """An aggregate for small groups: the ids of a group, sorted, as variable bytes of their gaps."""
    own = np.sort(ids.to_numpy(dtype=np.int64))
    return K.vbyte_encode(np.diff(own, prepend=0)) if len(own) else b""


@F.udtf(returnType="ordinal int, id long")
class LpUnpack:
    """Rows (ordinal, id) of a list packed by lp_pack."""

    def eval(self, packed: bytes):
        for i, v in enumerate(np.cumsum(K.vbyte_decode(packed))):
            yield i + 1, int(v)


@F.udtf(returnType="block int, k int, b int")
class LpBlocks:
    """Rows (block, k, b) of the header of an encoded list."""

    def eval(self, header: bytes, field: int, n: int, codec: str):
        k, b = K.obp_header(header, field, n, K.RESID_LENS if codec == "obp_resid" else K.PLAIN_LENS)
        for i, (x, y) in enumerate(zip(k.tolist(), b.tolist())):
            yield i, x, y


def register(spark: SparkSession) -> None:
    for name, f in (("lp_encode", lp_encode), ("lp_decode", lp_decode), ("lp_bits", lp_bits), ("lp_pack", lp_pack)):
        spark.udf.register(name, f)
    spark.udtf.register("lp_unpack", LpUnpack)
    spark.udtf.register("lp_blocks", LpBlocks)
