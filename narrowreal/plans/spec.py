"""Declared precision and range of a column, and the plane layout that follows from them."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace
from decimal import ROUND_CEILING, ROUND_FLOOR, Decimal

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from narrowreal.functions.precision import PrecisionOverflow, fraction_bits


@dataclass(frozen=True)
class ColumnSpec:
    """Precision is mandatory; a missing range is observed. ``base``: code (tight) or int (whole integer part)."""

    precision: int
    lo: float | None = None
    hi: float | None = None
    base: str = "code"
    on_unbounded: str = "error"  # NaN and infinities: error, null
    on_excess: str = "truncate"  # more digits than declared: error, truncate
    on_out_of_range: str = "error"  # outside a given range: error, null


@dataclass(frozen=True)
class Layout:
    """A resolved specification: code = floor(v * 2^f) - base, of ``width`` bits, in planes of at most 8 bits."""

    p: int
    f: int
    base: int
    width: int
    low_code: int
    high_code: int
    spec: ColumnSpec

    @property
    def widths(self) -> list[int]:
        return [8] * (self.width // 8) + ([self.width % 8] if self.width % 8 else [])

    @property
    def k(self) -> int:
        return len(self.widths)

    @property
    def shifts(self) -> list[int]:
        """Bits below each plane."""
        out, left = [], self.width
        for w in self.widths:
            left -= w
            out.append(left)
        return out

    @property
    def weights(self) -> list[int]:
        """Power of two of the lowest bit of each plane."""
        return [s - self.f for s in self.shifts]

    @property
    def shared_exponent(self) -> bool:
        """All values have one exponent, so the radix point stands at a fixed place of the mantissa."""
        lo, hi = self.low_code / 2**self.f, self.high_code / 2**self.f
        return lo > 0 and math.frexp(lo)[1] == math.frexp(hi)[1]

    def planes_for(self, digits: int) -> int:
        """Planes that ``digits`` decimal digits need."""
        bits = self.width - self.f + min(self.f, fraction_bits(digits))
        return max(0, min(self.k, -(-bits // 8)))

    def cut(self, code: int) -> list[int]:
        return [(code >> s) & ((1 << w) - 1) for s, w in zip(self.shifts, self.widths)]


def layout(spec: ColumnSpec) -> Layout:
    """The layout of a specification whose range is known."""
    p, f = spec.precision, fraction_bits(spec.precision)
    low, high = math.floor(spec.lo * 2**f), math.floor(spec.hi * 2**f)
    whole = max(abs(math.floor(spec.lo)), abs(math.floor(spec.hi)), 1).bit_length()
    if p > 10 and whole + f > 53:
        raise PrecisionOverflow(f"{p} digits need {whole + f} bits of a double")
    if spec.base == "int":
        base = math.floor(spec.lo) << f
        width = (math.floor(spec.hi) - math.floor(spec.lo)).bit_length() + f
    else:
        base, width = low, (high - low).bit_length()
    return Layout(p, f, base, width, low, high, spec)


def observe_range(df: DataFrame, col: str) -> tuple[float, float]:
    """Least and greatest bounded value: one scan, one row to the driver. (0, 0) where there is none."""
    v = F.col(col).cast("double")
    bounded = F.when(~F.isnan(v) & (F.abs(v) != float("inf")), v)
    got = df.agg(F.min(bounded), F.max(bounded)).first()
    return (0.0, 0.0) if got[0] is None else (got[0], got[1])


def resolve(df: DataFrame, col: str, spec: ColumnSpec) -> Layout:
    """Observe the range where the specification has none."""
    if spec.lo is None or spec.hi is None:
        lo, hi = observe_range(df, col)
        spec = replace(spec, lo=lo if spec.lo is None else spec.lo, hi=hi if spec.hi is None else spec.hi)
    return layout(spec)


def guarded(col: Column, lay: Layout) -> Column:
    """The value, or what the specification says for values that it does not cover."""
    spec, v = lay.spec, col.cast("double")
    endless = F.isnan(v) | (F.abs(v) == float("inf"))
    outside = (F.floor(v * float(1 << lay.f)) < lay.low_code) | (F.floor(v * float(1 << lay.f)) > lay.high_code)
    tests = [(endless, spec.on_unbounded, "not bounded"), (outside, spec.on_out_of_range, "outside the declared range")]
    if spec.on_excess == "error":
        tests.append((F.round(v, spec.precision) != v, "error", "more digits than declared"))
    for test, how, what in tests:
        v = F.when(test, F.raise_error(F.lit(f"value {what}")).cast("double") if how == "error" else F.lit(None).cast("double")).otherwise(v)
    return v


def floor_digits(c: float, p: int) -> Decimal:
    """The greatest p-digit decimal not above the shortest text of c."""
    return Decimal(repr(float(c))).quantize(Decimal(1).scaleb(-p), rounding=ROUND_FLOOR)


def ceil_digits(c: float, p: int) -> Decimal:
    return Decimal(repr(float(c))).quantize(Decimal(1).scaleb(-p), rounding=ROUND_CEILING)
