"""Segments: independently encoded runs of rows, with kernels that answer from their planes.

A segment is one row of a DataFrame (see SCHEMA); each plane is a column of its own, so a plane that is not asked for is not
read from the files. Kernels are NumPy over one segment; Spark moves segments, not values. Row keys that do not count up one by
one are kept as packed differences.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np

from narrowreal.functions.precision import fraction_bits
from narrowreal.plans import sparse
from narrowreal.plans.predicate import Pred, normalise
from narrowreal.plans.spec import ColumnSpec, Layout

PLANES = 8
_PLANE = "struct<kind: string, width: int, frequent: int, n_outliers: int, bitmap: binary, payload: binary>"
SCHEMA = (
    "seg_id long, first_row long, last_row long, n int, n_null int, p int, f int, width int, base_code long, min_code long, max_code long, "
    "ts_min timestamp, ts_max timestamp, validity binary, key_width int, keys binary, " + ", ".join(f"plane_{i + 1} {_PLANE}" for i in range(PLANES))
)
DENSITY = 0.06


def bits(mask: np.ndarray) -> bytes:
    return np.packbits(mask).tobytes()


def mask(data: bytes, n: int) -> np.ndarray:
    return np.unpackbits(np.frombuffer(data, np.uint8), count=n).astype(bool)


def codes_of(values: np.ndarray, f: int) -> np.ndarray:
    return np.floor(values * float(1 << f)).astype(np.int64)


def extracted(values: np.ndarray, f: int, low: float, high: float, base: int = 0, kind=np.int64) -> np.ndarray:
    """Codes above ``base`` of values from low to high: a constant mask and shift of the doubles' bits where all share one exponent.

    Else the product with a power of two, which is exact, does the shift by each value's exponent in one instruction;
    ``codes_by_mantissa`` gives the same by hand.
    """
    exponent = math.frexp(low)[1]
    if low > 0 and exponent == math.frexp(high)[1] and 0 <= 53 - exponent - f < 63:
        return (codes_by_mask(values, f, exponent - 1) - base).astype(kind, copy=False)
    x = values * float(1 << f)
    np.floor(x, out=x)
    if abs(base) < 1 << 52 and max(abs(low), abs(high)) * 2**f < 1 << 52:
        x -= base  # whole numbers: exact
        return x.astype(kind)
    return (x.astype(np.int64) - base).astype(kind, copy=False)


def codes_by_mantissa(values: np.ndarray, f: int) -> np.ndarray:
    """The same codes from the bits of the doubles: significand shifted by the exponent, towards minus infinity."""
    raw = np.ascontiguousarray(values, np.float64).view(np.int64)
    exponent = ((raw >> 52) & 0x7FF) - 1075
    significand = (raw & ((1 << 52) - 1)) | np.where(exponent > -1075, np.int64(1 << 52), 0)
    signed = np.where(raw < 0, -significand, significand)
    shift = exponent + f
    right = signed >> np.clip(-shift, 0, 63)
    return np.where(shift >= 0, signed << np.clip(shift, 0, 10), right)


def codes_by_mask(values: np.ndarray, f: int, exponent: int) -> np.ndarray:
    """Codes of positive values that share one exponent: one mask and one shift with a constant."""
    raw = np.ascontiguousarray(values, np.float64).view(np.int64)
    return ((raw & ((1 << 52) - 1)) | (1 << 52)) >> (52 - exponent - f)


def encode(values: np.ndarray, spec: ColumnSpec, seg_id: int = 0, first_row: int = 0, valid: np.ndarray | None = None, threshold: float = sparse.THRESHOLD, ts=None, keys: np.ndarray | None = None) -> dict:
    """A segment row. The range is the specification's, else the segment's own. keys: ascending row keys, by default counted from first_row."""
    n, f = len(values), fraction_bits(spec.precision)
    whole = valid is None or bool(valid.all())
    seen = values if whole else values[valid]
    least, most = (float(seen.min()), float(seen.max())) if len(seen) else (0.0, 0.0)
    if not (math.isfinite(least) and math.isfinite(most)):
        raise ValueError("a value is not bounded")
    low, high = math.floor(least * 2**f), math.floor(most * 2**f)  # codes keep the order of values
    lo = low if spec.lo is None else math.floor(spec.lo * 2**f)
    hi = high if spec.hi is None else math.floor(spec.hi * 2**f)
    if len(seen) and (low < lo or high > hi):
        raise ValueError("a value is outside the declared range")
    base = (lo >> f) << f if spec.base == "int" else lo
    width = (((hi >> f) - (lo >> f)).bit_length() + f) if spec.base == "int" else (hi - base).bit_length()
    kind = np.int32 if width <= 31 else np.int64
    own = extracted(seen, f, least, most, base, kind)
    code = own
    if not whole:
        code = np.zeros(n, kind)
        code[valid] = own
    planes, rest = [], width % 8
    aligned = np.ascontiguousarray(code >> rest if rest else code).view(np.uint8).reshape(n, code.itemsize)  # whole bytes, the last one first
    for i in range(-(-width // 8)):
        w = 8 if i < width // 8 else rest
        plane = np.ascontiguousarray(aligned[:, width // 8 - 1 - i]) if w == 8 else (code & ((1 << rest) - 1)).astype(np.uint8)
        frequent = sparse.decide(plane, w, threshold)
        if frequent is None:
            planes.append({"kind": "dense", "width": w, "frequent": 0, "n_outliers": 0, "bitmap": b"", "payload": plane.tobytes() if w == 8 else pack(plane, w)})
        else:
            bitmap, payload = sparse.encode(plane, frequent)
            planes.append({"kind": "sparse", "width": w, "frequent": frequent, "n_outliers": len(payload), "bitmap": bitmap, "payload": payload})
    ts_min, ts_max = (None, None) if ts is None or not n else (min(ts), max(ts))
    last, key_width, packed = first_row + n - 1, 0, b""
    if keys is not None and n:
        first_row, last = int(keys[0]), int(keys[-1])
        steps = np.diff(keys)
        if (steps < 0).any():
            raise ValueError("keys are not in order")
        if (steps != 1).any():
            key_width = max(1, int(steps.max()).bit_length())
            packed = pack(steps, key_width)
    return {
        "seg_id": seg_id, "first_row": first_row, "last_row": last, "n": n, "n_null": 0 if whole else int(n - np.count_nonzero(valid)), "p": spec.precision, "f": f, "width": width, "base_code": base,
        "min_code": low, "max_code": high, "ts_min": ts_min, "ts_max": ts_max, "validity": b"" if whole else bits(valid), "key_width": key_width, "keys": packed, "planes": planes,
    }


def flat(row: dict) -> dict:
    """A segment row as the columns of SCHEMA."""
    if len(row["planes"]) > PLANES:
        raise ValueError("more planes than columns")
    return {k: v for k, v in row.items() if k != "planes"} | {f"plane_{i + 1}": row["planes"][i] if i < len(row["planes"]) else None for i in range(PLANES)}


def pack(values: np.ndarray, w: int) -> bytes:
    """Values of w bits, one after the other: groups of eight fill w whole bytes."""
    if w == 1:
        return np.packbits(values.astype(np.uint8, copy=False)).tobytes()
    if w > 56:
        return np.packbits((values[:, None] >> np.arange(w - 1, -1, -1)) & 1).tobytes()
    n, kind = len(values), np.uint16 if w <= 8 else np.uint64
    v, out = np.zeros((-(-n // 8), 8), kind), np.zeros((-(-n // 8), w), np.uint8)
    v.ravel()[:n] = values
    for k in range(8):
        end, column = (k + 1) * w, np.ascontiguousarray(v[:, k])
        for byte in range(k * w // 8, -(-end // 8)):
            below = end - 8 * (byte + 1)  # bits of the value under this byte
            out[:, byte] |= (column >> kind(below) if below >= 0 else column << kind(-below)).astype(np.uint8)
    return out.tobytes()[: -(-n * w // 8)]


def byte_sum(x: np.ndarray) -> int:
    """Sum of bytes, eight at a time: even and odd bytes of a word add up in lanes of 16 bits, no more than 256 words to a lane."""
    head = len(x) // 2048 * 2048
    words = np.frombuffer(x[:head].tobytes() if not x.flags["C_CONTIGUOUS"] else x[:head], np.uint64).reshape(-1, 256)
    lanes = np.uint64(0x00FF00FF00FF00FF)
    total = sum(int((part & lanes).sum(axis=1, dtype=np.uint64).view(np.uint16).sum(dtype=np.uint64)) for part in (words, words >> np.uint64(8))) if head else 0
    return total + int(x[head:].sum(dtype=np.int64))


def unpack(data: bytes, n: int, w: int) -> np.ndarray:
    if not w or not n:
        return np.zeros(n, np.int64)
    if w <= 56:  # eight bytes from each value's first one on
        raw = np.frombuffer(data + bytes(8), np.uint8)
        words, at = np.ndarray(len(raw) - 7, ">u8", raw, strides=(1,)), np.arange(n, dtype=np.int64) * w
        return ((words[at >> 3].astype(np.uint64) >> (64 - w - (at & 7)).astype(np.uint64)) & np.uint64((1 << w) - 1)).astype(np.int64)
    b = np.unpackbits(np.frombuffer(data, np.uint8), count=n * w).reshape(n, w)
    return b.astype(np.int64) @ (1 << np.arange(w - 1, -1, -1, dtype=np.int64))


def unpack_bytes(data: bytes, n: int, w: int) -> np.ndarray:
    """Values of at most 8 bits: groups of eight values fill w whole bytes."""
    raw = np.frombuffer(data, np.uint8)
    if w == 1:
        return np.unpackbits(raw, count=n)
    if w in (2, 4):  # whole values in each byte
        out = np.empty((len(raw), 8 // w), np.uint8)
        for k in range(8 // w):
            out[:, k] = (raw >> np.uint8(8 - w * (k + 1))) & np.uint8((1 << w) - 1)
        return out.ravel()[:n]
    groups = -(-n // 8)
    full = np.zeros(groups * w, np.uint8)
    full[: len(raw)] = raw
    columns = np.ascontiguousarray(full.reshape(groups, w).T)
    out, most = np.empty((groups, 8), np.uint8), np.uint8((1 << w) - 1)
    for k in range(8):
        byte, bit = divmod(k * w, 8)
        over = bit + w - 8  # bits that lie in the next byte
        x = columns[byte] >> np.uint8(max(0, -over)) if over <= 0 else (columns[byte] << np.uint8(over)) | (columns[byte + 1] >> np.uint8(8 - over))
        out[:, k] = x & most
    return out.ravel()[:n]


def pick_bits(data: bytes, rows: np.ndarray, w: int) -> np.ndarray:
    """Values of at most 8 bits of some rows: fixed widths make a row's place plain arithmetic."""
    raw = np.frombuffer(data + b"\0", np.uint8)
    at = rows * w
    pair = (raw[at >> 3].astype(np.uint16) << 8) | raw[(at >> 3) + 1]
    return ((pair >> (16 - w - (at & 7)).astype(np.uint16)) & ((1 << w) - 1)).astype(np.uint8)


@dataclass
class Stats:
    """What a filter touched, plane by plane."""

    planes: list[dict] = field(default_factory=list)

    @property
    def planes_read(self) -> int:
        return len(self.planes)

    @property
    def examined(self) -> int:
        return sum(p["examined"] for p in self.planes)


class Segment:
    """Kernels over one segment row."""

    def __init__(self, row: dict):
        if "planes" not in row:  # columns; those that a query does not ask for are absent
            row = row | {"planes": [x for i in range(PLANES) if (x := row.get(f"plane_{i + 1}")) is not None]}
        self.row, self.n, self.parsed = row, row["n"], {}
        spec = ColumnSpec(row["p"])
        self.lay = Layout(row["p"], row["f"], row["base_code"], row["width"], row["min_code"], row["max_code"], spec)
        assert [p["width"] for p in row["planes"]] == self.lay.widths[: len(row["planes"])]
        self.whole = not row["n_null"]
        self.valid = np.ones(self.n, bool) if self.whole else mask(row["validity"], self.n)

    def keys(self) -> np.ndarray:
        """Row keys, ascending."""
        first, w = self.row["first_row"], self.row["key_width"]
        if not w:
            return np.arange(first, first + self.n, dtype=np.int64)
        return first + np.concatenate([[0], np.cumsum(unpack(self.row["keys"], self.n - 1, w))])

    def rows_between(self, first: int, last: int) -> np.ndarray:
        """Positions of the rows with keys first..last."""
        if not self.row["key_width"]:
            low, high = first - self.row["first_row"], last + 1 - self.row["first_row"]
        else:
            low, high = np.searchsorted(self.keys(), [first, last + 1])
        return np.arange(max(0, int(low)), max(0, min(self.n, int(high))))

    def plane(self, i: int) -> np.ndarray:
        if i not in self.parsed:
            p = self.row["planes"][i]
            if p["kind"] == "sparse":
                self.parsed[i] = sparse.decode(self.n, p["frequent"], p["bitmap"], p["payload"])
            else:
                self.parsed[i] = np.frombuffer(p["payload"], np.uint8) if p["width"] == 8 else unpack_bytes(p["payload"], self.n, p["width"])
        return self.parsed[i]

    def plane_at(self, i: int, rows: np.ndarray) -> np.ndarray:
        """A plane's bytes of some rows; a narrow plane that is not parsed yet is read at those rows alone."""
        p = self.row["planes"][i]
        if i not in self.parsed and p["kind"] == "dense" and p["width"] < 8 and 8 * len(rows) < self.n:
            return pick_bits(p["payload"], rows, p["width"])
        return self.plane(i)[rows]

    # -- filters
    def where(self, pred: Pred, candidates: np.ndarray | None = None, strategy: str = "adaptive", threshold: float = DENSITY, stats: Stats | None = None) -> np.ndarray:
        """Rows that satisfy ``pred``. candidates: rows still of interest (a bitmap from another operator)."""
        start = self.valid if candidates is None else self.valid & candidates
        if pred.op == "not":
            return start & ~self.where(pred.parts[0], start, strategy, threshold, stats)
        if pred.op == "and":
            for x in pred.parts:
                start = self.where(x, start, strategy, threshold, stats)
            return start
        if pred.op == "or":
            out = np.zeros(self.n, bool)
            for x in pred.parts:
                out |= self.where(x, start & ~out, strategy, threshold, stats)
            return out
        op, code = normalise(pred.op, pred.value, self.lay)
        if op == "all":
            return start.copy()
        if op == "none":
            return np.zeros(self.n, bool)
        matched, pending = self._progress(op, code, start, strategy, threshold, stats or Stats())
        if op == "<>":
            return start & ~pending
        return matched | pending if op in ("=", "<=", ">=") else matched

    def _progress(self, op, code, start, strategy, threshold, stats) -> tuple[np.ndarray, np.ndarray]:
        """(rows decided to match, rows equal on all planes), most significant plane first."""
        matched, pending, rows = np.zeros(self.n, bool), start, None  # start is not written to
        n = max(1, self.n)
        count = int(np.count_nonzero(pending))
        for i, c in enumerate(self.lay.cut(code)):
            if not count:
                break
            p, before = self.row["planes"][i], count
            density = count / n
            how = strategy if strategy != "adaptive" else ("dense" if density >= threshold else "probe")
            if p["kind"] == "sparse":
                how = "sparse"
                if rows is not None:
                    pending = np.zeros(self.n, bool)
                    pending[rows] = True
                    rows = None
                examined = p["n_outliers"]
                data, frequent = np.frombuffer(p["payload"], np.uint8), p["frequent"]
                passes = lambda x: x > c if op in (">", ">=") else x < c  # noqa: E731, B023
                ranged = op in (">", ">=", "<", "<=")
                at = sparse.positions(p["bitmap"]) if ranged or frequent != c else None
                rest = ~mask(p["bitmap"], self.n) if frequent == c or ranged and passes(frequent) else None  # rows of the frequent byte
                if ranged:
                    if passes(frequent):
                        matched |= rest if count == self.n else pending & rest
                    hit = at[passes(data)]
                    matched[hit[pending[hit]]] = True
                if frequent == c:
                    pending = rest if count == self.n else pending & rest
                    count = int(np.count_nonzero(pending))
                else:  # a few outliers at most are left: they are probed from here on
                    hit = at[data == c]
                    rows = hit[pending[hit]]
                    count = len(rows)
            elif how == "dense":
                if rows is not None:
                    pending = np.zeros(self.n, bool)
                    pending[rows] = True
                    rows = None
                x, examined = self.plane(i), self.n
                every = count == self.n
                if op in (">", ">="):
                    matched |= x > c if every else pending & (x > c)
                elif op in ("<", "<="):
                    matched |= x < c if every else pending & (x < c)
                pending = x == c if every else pending & (x == c)
                count = int(np.count_nonzero(pending))
            else:
                if rows is None:
                    rows = np.flatnonzero(pending)
                x, examined = self.plane_at(i, rows), len(rows)
                if op in (">", ">="):
                    matched[rows[x > c]] = True
                elif op in ("<", "<="):
                    matched[rows[x < c]] = True
                rows = rows[x == c]
                count = len(rows)
            stats.planes.append({"plane": i + 1, "n": self.n, "pending_in": before, "examined": examined, "density": density, "strategy": how, "matched_out": int(np.count_nonzero(matched)), "pending_out": count})
        if rows is not None:
            pending = np.zeros(self.n, bool)
            pending[rows] = True
        elif not count:
            pending = np.zeros(self.n, bool)
        return matched, pending

    # -- aggregates
    def extreme(self, kind: str = "max", candidates: np.ndarray | None = None, use_metadata: bool = True) -> tuple[float | None, np.ndarray]:
        """(value, rows that hold it)."""
        rows = None if self.whole and candidates is None else np.flatnonzero(self.valid if candidates is None else self.valid & candidates)
        out = np.zeros(self.n, bool)
        if not (self.n if rows is None else len(rows)):
            return None, out
        code = 0
        for i, s in enumerate(self.lay.shifts):
            p = self.row["planes"][i]
            if rows is None and p["kind"] == "sparse":
                data = np.frombuffer(p["payload"], np.uint8)
                best = int(data.max() if kind == "max" else data.min()) if len(data) else p["frequent"]
                if len(data) < self.n and (p["frequent"] >= best if kind == "max" else p["frequent"] <= best):
                    best, rows = p["frequent"], np.flatnonzero(~mask(p["bitmap"], self.n))
                else:
                    rows = sparse.positions(p["bitmap"])[data == best]
                code += best << s
                continue
            if rows is None:
                x = self.plane(i)
                best = int(x.max() if kind == "max" else x.min())
                rows = np.flatnonzero(x == best)
                code += best << s
                continue
            x = self.plane_at(i, rows)
            best = int(x.max() if kind == "max" else x.min())
            rows = rows[x == best]
            code += best << s
        out[slice(None) if rows is None else rows] = True
        return self._value(code), out

    def _value(self, code: int) -> float:
        return round((code + self.lay.base) * 2.0**-self.lay.f, self.lay.p)

    def metadata_extreme(self, kind: str = "max") -> float | None:
        if self.row["n"] == self.row["n_null"]:
            return None
        return round(self.row["max_code" if kind == "max" else "min_code"] * 2.0**-self.lay.f, self.lay.p)

    def sums(self, planes: int | None = None, candidates: np.ndarray | None = None) -> tuple[int, int, int]:
        """(count, low, high) in units of 2^-f; integers only. A sparse plane is summed from its outliers."""
        every = self.whole and candidates is None
        rows = self.valid if candidates is None else self.valid & candidates
        n, j = self.n if every else int(np.count_nonzero(rows)), self.lay.k if planes is None else planes
        total = self.lay.base * n
        for i in range(j):
            p = self.row["planes"][i]
            if p["kind"] == "sparse":
                data = np.frombuffer(p["payload"], np.uint8)
                if not every:
                    data = data[rows[mask(p["bitmap"], self.n)]]
                part = p["frequent"] * (n - len(data)) + byte_sum(data)
            else:
                x = self.plane(i)
                part = byte_sum(x if every else x[rows])
            total += part << self.lay.shifts[i]
        unit = 1 << (self.lay.shifts[j - 1] if j else self.lay.width)
        return n, total, total + n * unit

    # -- decoding
    def codes(self, planes: int | None = None, rows: np.ndarray | None = None) -> np.ndarray:
        n, shifts = self.n if rows is None else len(rows), self.lay.shifts[: self.lay.k if planes is None else planes]
        if not shifts:
            return np.full(n, self.lay.base, np.int64)
        # whole bytes side by side make the number without any arithmetic
        full = sum(w == 8 for w in self.lay.widths[: len(shifts)])
        total = np.zeros((n, 4 if full <= 3 and self.lay.width <= 31 else 8), np.uint8)
        for i in range(full):
            total[:, full - 1 - i] = self.plane(i) if rows is None else self.plane_at(i, rows)
        total = total.view("<u4" if total.shape[1] == 4 else "<i8").ravel()
        if len(shifts) > full:
            x = self.plane(full) if rows is None else self.plane_at(full, rows)
            total = (total << total.dtype.type(self.lay.widths[full])) | x
        elif shifts[-1]:
            total = total << total.dtype.type(shifts[-1])
        return total.astype(np.int64) + self.lay.base

    def values(self, digits: int | None = None, rows: np.ndarray | None = None) -> np.ndarray:
        """Decoded values; NaN where null. Fixed widths make a row's place plain arithmetic."""
        full = digits is None or digits >= self.lay.p
        raw = self.codes(None if full else self.lay.planes_for(digits), rows) * 2.0**-self.lay.f
        if full:  # as np.round, in fewer passes
            np.multiply(raw, 10.0**self.lay.p, out=raw)
            np.rint(raw, out=raw)
            raw /= 10.0**self.lay.p
        return raw if self.whole else np.where(self.valid if rows is None else self.valid[rows], raw, np.nan)

    def size_bytes(self) -> int:
        """Payload, bitmaps and frequent bytes; metadata and validity apart."""
        return sum(len(p["payload"]) + (len(p["bitmap"]) + 1 if p["kind"] == "sparse" else 0) for p in self.row["planes"])
