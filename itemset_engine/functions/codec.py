"""Difference code for root-to-node paths: one byte per node, an escape for large steps.

Ranks along a path ascend, so the difference to the parent (the root has rank -1) is at least 1.
Differences up to 254 take one byte; 255 announces four bytes of difference, lowest first.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

ESCAPE = 255


def encode_ranks(ranks) -> bytes:
    d = np.diff(np.asarray(ranks, np.int64), prepend=-1)
    if len(d) and d.min() < 1:
        raise ValueError("ranks of a path must ascend")
    if not len(d) or d.max() < ESCAPE:
        return d.astype(np.uint8).tobytes()
    return b"".join(bytes([x]) if x < ESCAPE else bytes([ESCAPE]) + int(x).to_bytes(4, "little") for x in d.tolist())


def decode_ranks(data: bytes) -> list[int]:
    raw = np.frombuffer(data, np.uint8)
    if not (raw == ESCAPE).any():
        return (np.cumsum(raw, dtype=np.int64) - 1).tolist()
    out, at, rank = [], 0, -1
    while at < len(data):
        if data[at] < ESCAPE:
            rank += data[at]
            at += 1
        else:
            rank += int.from_bytes(data[at + 1 : at + 5], "little")
            at += 5
        out.append(rank)
    return out


@F.pandas_udf(T.BinaryType())
def encode_path(paths: pd.Series) -> pd.Series:
    return paths.map(lambda p: None if p is None else encode_ranks(p))


@F.pandas_udf(T.ArrayType(T.IntegerType()))
def decode_path(data: pd.Series) -> pd.Series:
    return data.map(lambda b: None if b is None else decode_ranks(b))


def deltas(ranks: Column | str) -> Column:
    """Differences along a path as a Column."""
    return F.transform(ranks, lambda x, i: x - F.coalesce(F.get(ranks, i - 1), F.lit(-1)))


def coded_bytes(ranks: Column | str) -> Column:
    """Bytes that the code takes for a path, without making it."""
    return F.aggregate(deltas(ranks), F.lit(0), lambda acc, d: acc + F.when(d < ESCAPE, 1).otherwise(5))


def packed(df: DataFrame, path: str = "path") -> DataFrame:
    return df.withColumn("code", encode_path(path))


