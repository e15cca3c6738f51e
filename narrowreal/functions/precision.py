"""How many binary fraction digits a decimal precision needs, and what truncation to them does."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


class PrecisionOverflow(ValueError):
    """More digits than a double of that size can carry."""


def fraction_bits(p: int) -> int:
    """Least f with 2^-f < 0.5 * 10^-p, so that rounding a truncated value to p digits recovers it."""
    if p < 0:
        raise ValueError("precision must not be negative")
    return (2 * 10**p).bit_length() if p else 0


def derive_fraction_bits(spark: SparkSession, p: int, most: int = 40) -> DataFrame:
    """The same by brute force: the least f for which every p-digit fraction survives truncation and rounding.

    One distributed pass over the 10^p fractions checks all f at once; no join.
    """
    value = F.col("id") / F.lit(float(10**p))
    ok = [F.min((F.floor(F.floor(value * float(1 << f)) * (10.0**p / (1 << f)) + 0.5) == F.col("id")).cast("int")).alias(f"f{f}") for f in range(most)]
    flags = spark.range(10**p).agg(*ok)
    first = F.coalesce(*(F.when(F.col(f"f{f}") == 1, F.lit(f)) for f in range(most)))
    return flags.select(F.lit(p).alias("p"), first.alias("f"))


def trim_precision(col: Column, p: int, mode: str = "floor") -> Column:
    """The value without the fraction bits that p digits do not need; ``mantissa`` cuts towards zero."""
    scale = float(1 << fraction_bits(p))
    if mode == "mantissa":
        return F.signum(col) * F.floor(F.abs(col) * scale) / scale
    return F.floor(col * scale) / scale


def explain_bits(df: DataFrame, col: str, p: int) -> DataFrame:
    """Sign, exponent, mantissa and the kept bits of each value."""
    f = fraction_bits(p)

    @F.pandas_udf("sign string, exponent int, mantissa string, kept string")  # a session is running here
    def bits(v: pd.Series) -> pd.DataFrame:
        raw = v.to_numpy(np.float64).view(np.uint64)
        exponent = ((raw >> np.uint64(52)) & np.uint64(0x7FF)).astype(np.int64) - 1023
        mantissa = [format(int(x) & ((1 << 52) - 1), "052b") for x in raw]
        keep = np.clip(exponent + f, 0, 52)
        return pd.DataFrame({"sign": (raw >> np.uint64(63)).astype(str), "exponent": exponent.astype(np.int32), "mantissa": mantissa, "kept": [m[:k] for m, k in zip(mantissa, keep)]})

    return df.withColumn("bits", bits(F.col(col)))


def infer_precision(df: DataFrame, col: str, max_p: int = 10) -> int:
    """Least p at which every value is its own p-digit rounding: one scan for all p. Raises beyond ``max_p``."""
    flags = df.agg(*(F.coalesce(F.min((F.round(col, p) == F.col(col)).cast("int")), F.lit(1)).alias(str(p)) for p in range(max_p + 1))).first()
    for p in range(max_p + 1):
        if flags[p]:
            return p
    raise PrecisionOverflow(f"{col} has more than {max_p} digits")
