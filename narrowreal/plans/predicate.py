"""Predicates on a logical column, rewritten to conditions on its planes.

Constants are brought to the column's digits first (a column of p digits can only equal a p-digit constant), then clamped
against the range; what remains is compared plane by plane, most significant first.
"""

from __future__ import annotations

import math
import re
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

from narrowreal.plans.spec import Layout, ceil_digits, floor_digits

OPS = ("=", "<>", "<", "<=", ">", ">=")


@dataclass(frozen=True)
class Pred:
    """A comparison ('=', ...), or 'and', 'or', 'not' over parts."""

    op: str
    value: float | None = None
    parts: tuple["Pred", ...] = ()

    def __and__(self, other: "Pred") -> "Pred":
        return Pred("and", parts=(self, other))

    def __or__(self, other: "Pred") -> "Pred":
        return Pred("or", parts=(self, other))

    def __invert__(self) -> "Pred":
        return Pred("not", parts=(self,))


def between(lo: float, hi: float) -> Pred:
    return Pred(">=", lo) & Pred("<=", hi)


def among(values: list[float]) -> Pred:
    return reduce(Pred.__or__, (Pred("=", v) for v in values))


_TOKEN = re.compile(r"\s*(?:(<>|!=|<=|>=|==|[=<>(),])|([-+]?(?:\d+\.?\d*|\.\d+)(?:[eE][-+]?\d+)?)|([A-Za-z_][\w.]*)|(.))")
_FLIP = {"<": ">", ">": "<", "<=": ">=", ">=": "<=", "=": "=", "<>": "<>"}


def parse(text: str, column: str) -> Pred:
    """A condition on one logical column as SQL writes it: comparisons with numbers on either side, BETWEEN, IN, AND, OR, NOT, brackets."""
    tokens = [m[1] or m[2] or m[3] or m[4] for m in _TOKEN.finditer(text.strip())]
    at = 0

    def peek() -> str:
        return tokens[at].lower() if at < len(tokens) else ""

    def take(*asked: str) -> str:
        nonlocal at
        if at >= len(tokens) or asked and tokens[at].lower() not in asked:
            raise ValueError(f"expected {' or '.join(asked) or 'more'} in {text!r}")
        at += 1
        return tokens[at - 1]

    def number() -> float:
        word = take()
        try:
            return float(word)
        except ValueError:
            raise ValueError(f"{word!r} in {text!r} is no number") from None

    def operator() -> str:
        return {"!=": "<>", "==": "="}.get(op := take(*OPS, "!=", "=="), op)

    def either() -> Pred:
        left = both()
        while peek() == "or":
            take()
            left = left | both()
        return left

    def both() -> Pred:
        left = one()
        while peek() == "and":
            take()
            left = left & one()
        return left

    def one() -> Pred:
        if peek() == "not":
            take()
            return ~one()
        if peek() == "(":
            take()
            inner = either()
            take(")")
            return inner
        if peek() != column.lower():
            value = number()
            op = operator()
            take(column.lower())
            return Pred(_FLIP[op], value)
        take()
        negated = peek() == "not" and bool(take())
        if peek() == "between":
            take()
            low = number()
            take("and")
            found = between(low, number())
        elif peek() == "in":
            take()
            take("(")
            values = [number()]
            while take(",", ")") == ",":
                values.append(number())
            found = among(values)
        else:
            found = Pred(operator(), number())
        return ~found if negated else found

    found = either()
    if at != len(tokens):
        raise ValueError(f"{tokens[at]!r} in {text!r} is not understood")
    return found


def normalise(op: str, c: float, lay: Layout) -> tuple[str, int | None]:
    """(operator, code), or ('all' or 'none', None) where digits or range decide alone."""
    if math.isnan(c):
        return ("all", None) if op == "<>" else ("none", None)
    if math.isinf(c):
        return ("all" if op == "<>" or (c > 0) == (op in ("<", "<=")) and op != "=" else "none"), None
    low, high = floor_digits(c, lay.p), ceil_digits(c, lay.p)
    if op in ("=", "<>") and low != high:
        return ("none" if op == "=" else "all"), None
    d = high if op in (">=", "<") else low
    code = math.floor(float(d) * 2**lay.f)
    if code < lay.low_code:
        return ("all" if op in (">", ">=", "<>") else "none"), None
    if code > lay.high_code:
        return ("all" if op in ("<", "<=", "<>") else "none"), None
    return op, code - lay.base


def _chain(planes: list[Column], c: list[int], last: Column, strict) -> Column:
    cond = last
    for x, v in zip(reversed(planes), reversed(c)):
        cond = strict(x, v) | ((x == v) & cond)
    return cond


def rewrite(pred: Pred, planes: list[Column], lay: Layout, order: list[int] | None = None) -> Column:
    """The condition on planes. order: plane numbers, most selective first, for equality."""
    if pred.op in ("and", "or", "not"):
        parts = [rewrite(x, planes, lay, order) for x in pred.parts]
        return ~parts[0] if pred.op == "not" else reduce(Column.__and__ if pred.op == "and" else Column.__or__, parts)
    op, code = normalise(pred.op, pred.value, lay)
    known = planes[0].isNotNull() if planes else F.lit(True)
    if op in ("all", "none"):
        return known if op == "all" else ~known & known
    c = lay.cut(code)
    if op in ("=", "<>"):
        equal = reduce(Column.__and__, (planes[i] == c[i] for i in order or range(lay.k)), F.lit(True) if not planes else known)
        return equal if op == "=" else ~equal & known
    if not planes:
        return F.lit(op in ("<=", ">="))
    whole = F.lit(op in ("<=", ">="))
    return _chain(planes, c, whole, (lambda x, v: x > v) if op in (">", ">=") else (lambda x, v: x < v))
