"""The codec as SQL functions: scalar Arrow functions, a grouped vote on counts and a table function over segments."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, LongType, StructType

from narrowreal.functions.precision import fraction_bits


@F.pandas_udf(LongType())
def nr_encode(v: pd.Series, p: pd.Series) -> pd.Series:
    """floor(v * 2^f) of each value; null stays null."""
    scale = p.map(lambda x: float(1 << fraction_bits(int(x))))
    return np.floor(v * scale).astype("Int64")


@F.pandas_udf(DoubleType())
def nr_decode(code: pd.Series, p: pd.Series) -> pd.Series:
    scale = p.map(lambda x: 2.0 ** -fraction_bits(int(x)))
    return pd.Series([None if pd.isna(c) else round(c * s, int(d)) for c, s, d in zip(code, scale, p)], dtype="float64")


@F.pandas_udf(IntegerType())
def nr_vote(plane: pd.Series, times: pd.Series) -> int | None:
    """The most frequent of a group's values, the least of equally frequent ones, from the values and how often each occurs; null is one of them and comes last.

    A majority vote names the winner only where it has more than half of the rows, so the counts decide here.
    """
    counts = times.groupby(plane, dropna=False).sum().sort_index(na_position="last")
    won = counts.index[counts.to_numpy().argmax()] if len(counts) else None
    return None if pd.isna(won) else int(won)


@F.udtf(returnType=StructType().add("row_id", LongType()).add("value", DoubleType()))
class NrUnpack:
    """Rows of one encoded run: nr_unpack(first_row, p, base, codes)."""

    def eval(self, first_row: int, p: int, codes: list):
        for i, c in enumerate(codes or []):
            yield first_row + i, None if c is None else round(c * 2.0 ** -fraction_bits(p), p)


def register(spark: SparkSession) -> None:
    spark.udf.register("nr_encode", nr_encode)
    spark.udf.register("nr_decode", nr_decode)
    spark.udf.register("nr_vote", nr_vote)
    spark.udtf.register("nr_unpack", NrUnpack)
