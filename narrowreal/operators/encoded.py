"""A column in the wide layout: its planes are ordinary short columns that Catalyst prunes and pushes down.

Every operator is a composition of column expressions: no Python in the data path, no shuffle but that of an
aggregate, which moves one row a key with a long for each plane.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from narrowreal.plans.predicate import Pred, parse, rewrite
from narrowreal.plans.spec import ColumnSpec, Layout, guarded, resolve


def code_of(col: Column, lay: Layout) -> Column:
    """floor(v * 2^f) - base: scaling by a power of two is exact, floor keeps codes in order across zero."""
    return F.floor(col * F.lit(float(1 << lay.f))).cast("long") - F.lit(lay.base).cast("long")


def encode(df: DataFrame, col: str, spec: ColumnSpec, prefix: str | None = None, drop: bool = True) -> "Encoded":
    """Replace ``col`` by its planes."""
    lay, prefix = resolve(df, col, spec), prefix or col
    code = code_of(guarded(F.col(col), lay), lay)
    out = df.withColumn(f"{prefix}__code", code)
    planes = {f"{prefix}__{i + 1}": F.shiftright(f"{prefix}__code", s).bitwiseAND((1 << w) - 1).cast("short") for i, (s, w) in enumerate(zip(lay.shifts, lay.widths))}
    valid = {f"{prefix}__0": F.when(F.col(f"{prefix}__code").isNotNull(), F.lit(0).cast("short"))} if lay.k == 0 else {}
    return Encoded(out.withColumns(planes | valid).drop(f"{prefix}__code", *([col] if drop else [])), prefix, lay)


def encode_radix(df: DataFrame, col: str, spec: ColumnSpec, padded: bool = False) -> tuple[DataFrame, Layout, int]:
    """Integer and fraction part apart; ``padded`` fills the integer part to a byte with leading fraction bits.

    Returns the frame with ``<col>__whole`` and ``<col>__rest``, the layout and the bits in ``rest``.
    """
    lay = resolve(df, col, ColumnSpec(spec.precision, spec.lo, spec.hi, "int"))
    rest = lay.f
    if padded:
        rest = max(0, rest - (-(lay.width - lay.f)) % 8)
    code = code_of(guarded(F.col(col), lay), lay)
    out = df.withColumn("__c", code).withColumns({f"{col}__whole": F.shiftright("__c", rest), f"{col}__rest": F.col("__c").bitwiseAND((1 << rest) - 1)})
    return out.drop("__c", col), lay, rest


def decode_radix(df: DataFrame, col: str, lay: Layout, rest: int) -> DataFrame:
    code = F.shiftleft(F.col(f"{col}__whole"), rest) + F.col(f"{col}__rest") + F.lit(lay.base)
    return df.withColumn(col, F.round(code * 2.0**-lay.f, lay.p)).drop(f"{col}__whole", f"{col}__rest")


@dataclass
class Encoded:
    """A frame whose logical column ``name`` is stored as planes."""

    df: DataFrame
    name: str
    lay: Layout

    @property
    def names(self) -> list[str]:
        return [f"{self.name}__{i + 1}" for i in range(self.lay.k)] or [f"{self.name}__0"]

    @property
    def planes(self) -> list[Column]:
        return [F.col(n) for n in self.names][: self.lay.k]

    @property
    def valid(self) -> Column:
        return F.col(self.names[0]).isNotNull()

    def on(self, df: DataFrame) -> "Encoded":
        return Encoded(df, self.name, self.lay)

    # -- filters
    def condition(self, pred: Pred, order: list[int] | None = None) -> Column:
        return rewrite(pred, self.planes, self.lay, order) if self.lay.k else rewrite(pred, [], self.lay) & self.valid

    def where(self, pred: Pred, order: list[int] | None = None) -> "Encoded":
        return self.on(self.df.where(self.condition(pred, order)))

    def filter(self, condition: str) -> "Encoded":
        """Rows that satisfy an SQL condition on the logical column."""
        return self.where(parse(condition, self.name))

    def selective_order(self) -> list[int]:
        """Planes by the share of their most frequent byte, least first."""
        shares = self.top_shares().orderBy("share", "plane").select("plane").collect()  # a row a plane
        return [r.plane - 1 for r in shares]

    def top_shares(self) -> DataFrame:
        """plane, frequent, n_frequent, n, share of each plane: counts combine before the shuffle, at most 256 rows a plane."""
        one = self.df.where(self.valid).select(F.explode_outer(F.array(*(F.struct(F.lit(i + 1).alias("plane"), F.col(n).cast("int").alias("byte")) for i, n in enumerate(self.names)))).alias("x"))
        counts = one.groupBy("x.plane", "x.byte").count()
        best = counts.groupBy("plane").agg(F.max(F.struct(F.col("count").alias("c"), (-F.col("byte")).alias("b"))).alias("m"), F.sum("count").alias("n"))
        return best.select("plane", (-F.col("m.b")).alias("frequent"), F.col("m.c").alias("n_frequent"), "n", (F.col("m.c") / F.col("n")).alias("share"))

    # -- decoding
    def code(self, planes: int | None = None) -> Column:
        """base + code from the first planes (the rest as zero bits)."""
        j = self.lay.k if planes is None else planes
        parts = [F.shiftleft(F.col(n).cast("long"), s) for n, s in zip(self.names[:j], self.lay.shifts)]
        total = reduce(Column.__add__, parts, F.when(self.valid, F.lit(self.lay.base).cast("long")) if j == 0 else F.lit(self.lay.base).cast("long"))
        return total

    def value(self, digits: int | None = None) -> Column:
        """The p-digit double, or the lower value that the planes for ``digits`` give."""
        if digits is None or digits >= self.lay.p:
            return F.round(self.code() * 2.0**-self.lay.f, self.lay.p)
        return self.code(self.lay.planes_for(digits)) * 2.0**-self.lay.f

    def decode(self, digits: int | None = None) -> DataFrame:
        return self.df.withColumn(self.name, self.value(digits)).drop(*self.names)

    # -- aggregates
    def _sums(self) -> list[Column]:
        return [F.count(F.col(self.names[0])).alias("n")] + [F.coalesce(F.sum(F.col(n).cast("long")), F.lit(0)).alias(f"s{i}") for i, n in enumerate(self.names[: self.lay.k])]

    def _total(self, j: int) -> Column:
        parts = [F.col(f"s{i}").cast("decimal(38,0)") * F.lit(1 << s).cast("decimal(20,0)") for i, s in enumerate(self.lay.shifts[:j])]
        return reduce(Column.__add__, parts, F.col("n").cast("decimal(20,0)") * F.lit(self.lay.base).cast("decimal(18,0)")).cast("decimal(38,0)")

    def sums(self, keys: list[str] = (), planes: int | None = None, where: Pred | None = None) -> DataFrame:
        """keys, n, low, high: the sum of all codes lies in [low, high] units of 2^-f.

        With all planes the two differ by the truncation, a unit a row; with fewer by a unit of the last plane a row.
        """
        j = self.lay.k if planes is None else planes
        df = self.df.where(self.condition(where)) if where else self.df
        unit = 1 << (self.lay.shifts[j - 1] if j else self.lay.width)
        got = df.groupBy(*keys).agg(*self._sums()[: j + 1])
        return got.select(*keys, "n", self._total(j).alias("low"), (self._total(j) + F.col("n") * unit).cast("decimal(38,0)").alias("high"))

    def sum_bounds(self, keys: list[str] = (), planes: int | None = None, where: Pred | None = None) -> DataFrame:
        """The same as doubles, with the middle, and averages."""
        s = self.sums(keys, planes, where)
        unit = 2.0**-self.lay.f
        cols = {"lo": F.col("low").cast("double") * unit, "hi": F.col("high").cast("double") * unit}
        s = s.withColumns(cols).withColumn("mid", (F.col("lo") + F.col("hi")) / 2)
        return s.withColumns({f"avg_{c}": F.try_divide(F.col(c), F.col("n")) for c in ("lo", "mid", "hi")})

    def refine(self) -> DataFrame:
        """A bracket for each number of planes, from one pass: it never widens."""
        got = self.df.agg(*self._sums())
        steps = [F.struct(F.lit(j).alias("planes"), F.col("n"), self._total(j).alias("low"), (self._total(j) + F.col("n") * (1 << self.lay.shifts[j - 1])).cast("decimal(38,0)").alias("high")) for j in range(1, self.lay.k + 1)]
        return got.select(F.inline(F.array(*steps)))

    def extreme(self, kind: str = "max", where: Pred | None = None, keys: list[str] = ()) -> DataFrame:
        """Progressive extreme: each plane's extreme among the rows that hold the extremes before, as one comparison of structs."""
        df = self.df.where(self.condition(where) if where else self.valid)
        best = (F.max if kind == "max" else F.min)(F.struct(*self.names)).alias("m")
        code = reduce(Column.__add__, [F.shiftleft(F.col(f"m.{n}").cast("long"), s) for n, s in zip(self.names, self.lay.shifts)], F.lit(self.lay.base).cast("long"))
        return df.groupBy(*keys).agg(best).select(*keys, F.when(F.col("m").isNotNull(), F.round(code * 2.0**-self.lay.f, self.lay.p)).alias("value"))

    def rows_at(self, kind: str = "max", where: Pred | None = None) -> DataFrame:
        """The rows that hold the extreme: one broadcast row against a narrow pass."""
        df = self.df.where(self.condition(where) if where else self.valid)
        best = df.agg((F.max if kind == "max" else F.min)(F.struct(*self.names)).alias("m"))
        return df.join(F.broadcast(best), F.struct(*self.names) == F.col("m")).drop("m")

    def approx_extreme(self, kind: str, planes: int) -> DataFrame:
        """Bracket of the extreme from the first planes, in units of 2^-f."""
        names = self.names[:planes]
        best = self.df.where(self.valid).agg((F.max if kind == "max" else F.min)(F.struct(*names)).alias("m"))
        code = reduce(Column.__add__, [F.shiftleft(F.col(f"m.{n}").cast("long"), s) for n, s in zip(names, self.lay.shifts)], F.lit(self.lay.base).cast("long"))
        return best.select(code.alias("low"), (code + (1 << self.lay.shifts[planes - 1])).alias("high"))

    def having_avg_above(self, keys: list[str], c: float) -> DataFrame:
        """Keys whose average of p-digit values is over c.

        One aggregate gives the bracket of every key, which decides all but the keys whose average is within a truncation of c;
        rows are read again for those alone, and settled on exact decoded digits.
        """
        from decimal import Decimal

        unit, margin = 2.0**-self.lay.f, abs(c) * 1e-12 + 1e-12
        s = self.on(self.df.where(self.valid)).sums(keys)
        s = s.select(*keys, (F.col("low").cast("double") * unit / F.col("n")).alias("lo"), (F.col("high").cast("double") * unit / F.col("n")).alias("hi"))
        unsettled = s.where((F.col("lo") <= c + margin) & (F.col("hi") >= c - margin)).select(*keys)
        rest = self.df.where(self.valid).join(unsettled, keys, "left_semi")
        exact = rest.withColumn("__v", F.round(self.value() * 10.0**self.lay.p).cast("long")).groupBy(*keys).agg(F.sum("__v").cast("decimal(38,0)").alias("s"), F.count("*").alias("n"))
        bound = F.lit(Decimal(repr(c)).scaleb(self.lay.p)).cast("decimal(30,8)")
        return s.where(F.col("lo") > c + margin).select(*keys).unionAll(exact.where(F.col("s") > bound * F.col("n")).select(*keys))

    def having_avg_brackets(self, keys: list[str], c: float) -> DataFrame:
        """keys, planes, verdict: for each number of planes whether the bracket of the average decides the key, all from one pass."""
        unit = 2.0**-self.lay.f
        got = self.df.where(self.valid).groupBy(*keys).agg(*self._sums())
        steps = []
        for j in range(1, self.lay.k + 1):
            lo = self._total(j).cast("double") * unit / F.col("n")
            hi = lo + float(1 << self.lay.shifts[j - 1]) * unit
            steps.append(F.struct(F.lit(j).alias("planes"), F.when(lo > c, "above").when(hi <= c, "below").otherwise("open").alias("verdict")))
        return got.select(*keys, F.inline(F.array(*steps)))
