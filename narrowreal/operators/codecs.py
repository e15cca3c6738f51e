"""The codecs that the plane codec is compared with, behind one contract.

``encode(values, p) -> (bytes, meta)``, ``decode(bytes, meta) -> values``; ``where``, ``extreme`` and ``total`` answer in place where
the codec can, else after decoding. All work on one ordered run of finite doubles.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from narrowreal.functions.precision import fraction_bits
from narrowreal.plans import segment as seg
from narrowreal.plans.predicate import Pred
from narrowreal.plans.spec import ColumnSpec


class ScaleOverflow(ArithmeticError):
    """A scaled value does not fit the declared integer."""


class Codec:
    """Decode-first answers; codecs that can do better override them."""

    name = "plain"
    in_place = False

    def encode(self, v: np.ndarray, p: int) -> tuple[bytes, dict]:
        return v.astype("<f8").tobytes(), {"n": len(v), "p": p}

    def decode(self, data: bytes, meta: dict) -> np.ndarray:
        return np.frombuffer(data, "<f8").copy()

    def where(self, data: bytes, meta: dict, op: str, c: float) -> np.ndarray:
        return compare(self.decode(data, meta), op, c)

    def extreme(self, data: bytes, meta: dict, kind: str = "max") -> float:
        v = self.decode(data, meta)
        return float(v.max() if kind == "max" else v.min())

    def total(self, data: bytes, meta: dict) -> float:
        return float(self.decode(data, meta).sum())


def compare(v: np.ndarray, op: str, c) -> np.ndarray:
    return {"=": v == c, "<>": v != c, "<": v < c, "<=": v <= c, ">": v > c, ">=": v >= c}[op]


@dataclass
class Bytes(Codec):
    """A general byte compressor over raw doubles."""

    name: str = "gzip9"

    def encode(self, v, p):
        raw = v.astype("<f8").tobytes()
        if self.name == "snappy":
            return pa.compress(raw, codec="snappy", asbytes=True), {"n": len(v), "p": p}
        engine = zlib.compressobj(9 if self.name == "gzip9" else 6, zlib.DEFLATED, 31 if self.name == "gzip9" else 15)
        return engine.compress(raw) + engine.flush(), {"n": len(v), "p": p}

    def decode(self, data, meta):
        raw = pa.decompress(data, 8 * meta["n"], "snappy", asbytes=True) if self.name == "snappy" else zlib.decompress(data, 47)
        return np.frombuffer(raw, "<f8").copy()


class Dictionary(Codec):
    """Distinct doubles and packed indices."""

    name = "dict"

    def encode(self, v, p):
        words, index = np.unique(v, return_inverse=True)
        w = max(0, len(words) - 1).bit_length()
        return words.astype("<f8").tobytes() + (seg.pack(index, w) if w else b""), {"n": len(v), "p": p, "words": len(words), "w": w}

    def _parts(self, data, meta):
        words = np.frombuffer(data[: 8 * meta["words"]], "<f8")
        return words, seg.unpack(data[8 * meta["words"] :], meta["n"], meta["w"])

    def decode(self, data, meta):
        words, index = self._parts(data, meta)
        return words[index]

    def where(self, data, meta, op, c):
        words, index = self._parts(data, meta)
        return compare(words, op, c)[index]  # the predicate is decided once a word


def _bit_length(x: np.ndarray) -> np.ndarray:
    """Bits of unsigned 64-bit integers, by halves that doubles hold exactly."""
    high, low = (np.frexp((h & np.uint64(0xFFFFFFFF)).astype(np.float64))[1].astype(np.int64) for h in (x >> np.uint64(32), x))
    return np.where(high > 0, 32 + high, low)


def _put(words: np.ndarray, at: np.ndarray, values: np.ndarray, lengths: np.ndarray) -> None:
    """Set fields of at most 64 bits, in order of their places and apart from each other, in big-endian words."""
    room = 64 - (at & 63) - lengths
    fits = np.where(room >= 0, values << np.maximum(room, 0).astype(np.uint64), values >> np.maximum(-room, 0).astype(np.uint64))
    over = room < 0
    for word, part in ((at >> 6, fits), ((at[over] >> 6) + 1, values[over] << (64 + room[over]).astype(np.uint64))):
        if len(word):
            starts = np.flatnonzero(np.diff(word, prepend=-1))
            words[word[starts]] |= np.bitwise_or.reduceat(part, starts)


@dataclass
class Xor(Codec):
    """Each double against its neighbour: a bit for a repeat, else the bits that differ, in the window before or a new one."""

    name: str = "xor"
    trim: bool = False
    offset: float = 0.0

    def encode(self, v, p):
        x = v + self.offset if self.offset else v
        if self.trim:
            f = float(1 << fraction_bits(p))
            x = np.sign(x) * np.floor(np.abs(x) * f) / f
        raw = np.ascontiguousarray(x, np.float64).view(np.uint64)
        if not len(raw):
            return b"", {"n": 0, "p": p, "bits": 0}
        every = raw[1:] ^ raw[:-1]
        d = every[every != 0]
        high, low = np.minimum(31, 64 - _bit_length(d)), np.frexp((d & (~d + np.uint64(1))).astype(np.float64))[1].astype(np.int64) - 1
        opens, lead, least = [], 65, 0
        for i, (h, k) in enumerate(zip(high.tolist(), low.tolist())):
            if h < lead or k < least:
                opens.append(i)
                lead, least = h, k
        new = np.zeros(len(d), np.int64)
        new[opens] = 1
        window = np.cumsum(new) - 1
        lead, least = high[opens][window], low[opens][window]
        size, head = 64 - lead - least, 2 + 11 * new
        lengths = np.ones(len(every), np.int64)
        lengths[every != 0] = head + size
        ends = 64 + np.cumsum(lengths)
        bits, at = int(ends[-1]) if len(ends) else 64, (ends - lengths)[every != 0]
        words = np.zeros(bits // 64 + 2, np.uint64)
        words[0] = raw[0]
        _put(words, at, np.where(new == 1, (3 << 11) | (lead << 6) | (size - 1), 2).astype(np.uint64), head)
        _put(words, at + head, d >> least.astype(np.uint64), size)
        return words.astype(">u8").tobytes()[: -(-bits // 8)], {"n": len(v), "p": p, "bits": bits}

    def _fields(self, bits: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Place, size and shift of each value's bits; a repeat has none. Runs of repeats and of values in one window are stepped over at once."""
        text = (bits + np.uint8(48)).tobytes()
        runs = [(1, 0, 64, 64, 0)]  # values, place of the first, distance, size, shift
        i, at, width, low = 1, 64, 0, 0
        while i < n:
            if text[at] == 48:
                end = text.find(b"1", at)
                run = n - i if end < 0 else min(n - i, end - at)
                runs.append((run, 0, 0, 0, 0))
                at += run
            elif text[at + 1] == 49:
                run, head = 1, int(text[at + 2 : at + 13], 2)
                width = (head & 63) + 1
                low = 64 - (head >> 6) - width
                runs.append((1, at + 13, 0, width, low))
                at += 13 + width
            else:
                step, run, most = 2 + width, 1, n - i
                while run < min(8, most) and text[at + run * step : at + run * step + 2] == b"10":
                    run += 1
                ahead = 8
                while run == ahead and run < most:  # the run has not ended: look at twice as many
                    ahead = min(most, 2 * ahead)
                    first, second = bits[at + run * step : at + ahead * step : step], bits[at + run * step + 1 : at + ahead * step + 1 : step]
                    k = min(len(first), len(second))
                    other = first[:k] <= second[:k]
                    run += int(other.argmax()) if other.any() else k
                runs.append((run, at + 2, step, width, low))
                at += run * step
            i += run
        count, place, step, size, shift = np.array(runs, np.int64).T
        nth = np.arange(n) - np.repeat(np.cumsum(count) - count, count)
        return np.repeat(place, count) + np.repeat(step, count) * nth, np.repeat(size, count), np.repeat(shift, count)

    def decode(self, data, meta):
        n = meta["n"]
        if not n:
            return np.zeros(0)
        raw = np.frombuffer(data + bytes(16), np.uint8)
        place, size, shift = self._fields(np.unpackbits(raw), n)
        first, skip = place >> 3, (place & 7).astype(np.uint64)
        words = np.ndarray(len(raw) - 7, ">u8", raw, strides=(1,))[first].astype(np.uint64)
        words = (words << skip) | (raw[first + 8].astype(np.uint64) >> (np.uint64(8) - skip))
        d = np.where(size > 0, (words >> (64 - np.maximum(size, 1)).astype(np.uint64)) << shift.astype(np.uint64), np.uint64(0))
        out = np.bitwise_xor.accumulate(d)
        v = out.view(np.float64)
        if self.trim or self.offset:
            v = np.round(v - self.offset, meta["p"])
        return v


class Integers(Codec):
    """Shared part of codecs that hold a value as one packed integer code."""

    in_place = True

    def _int(self, v, p) -> np.ndarray:
        raise NotImplementedError

    def _double(self, code, p) -> np.ndarray:
        raise NotImplementedError

    def encode(self, v, p):
        code = self._int(v, p)
        base = int(code.min()) if len(code) else 0
        w = int(code.max() - base).bit_length() if len(code) else 0
        return (seg.pack(code - base, w) if w else b""), {"n": len(v), "p": p, "base": base, "w": w}

    def codes(self, data, meta):
        return seg.unpack(data, meta["n"], meta["w"]) + meta["base"]

    def decode(self, data, meta):
        return self._double(self.codes(data, meta), meta["p"])

    def where(self, data, meta, op, c):
        one = np.array([c])
        exact = self._double(self._int(one, meta["p"]), meta["p"])[0]
        if exact == c:
            return compare(self.codes(data, meta), op, self._int(one, meta["p"])[0])
        return compare(self.decode(data, meta), op, c)

    def extreme(self, data, meta, kind="max"):
        code = self.codes(data, meta)
        return float(self._double(np.array([code.max() if kind == "max" else code.min()]), meta["p"])[0])


class Fixed(Integers):
    """Bounded fixed point: code minus base, all bits in one piece."""

    name = "fixed"

    def _int(self, v, p):
        return seg.codes_of(v, fraction_bits(p))

    def _double(self, code, p):
        return np.round(code * 2.0 ** -fraction_bits(p), p)

    def total(self, data, meta):
        return float(int(self.codes(data, meta).sum()) * 2.0 ** -fraction_bits(meta["p"]))


@dataclass
class Scaled(Integers):
    """Value times a power of ten in an integer of ``int_bits``; ``delta`` keeps zigzag differences, packed by eights."""

    name: str = "scaled"
    int_bits: int = 32
    delta: bool = False
    in_place: bool = True

    def _int(self, v, p):
        x = np.round(v * 10.0**p)
        if len(x) and np.abs(x).max() >= 2.0 ** (self.int_bits - 1):
            raise ScaleOverflow(f"{self.int_bits}-bit integers do not hold {p} digits of these values")
        return x.astype(np.int64)

    def _double(self, code, p):
        return code / 10.0**p

    def encode(self, v, p):
        if not self.delta:
            return super().encode(v, p)
        code = self._int(v, p)
        d = np.diff(code, prepend=0)
        z = (d << 1) ^ (d >> 63)
        whole = len(z) // 8
        groups, tail = z[: 8 * whole].reshape(whole, 8), z[8 * whole :]
        widths = _bit_length(groups.max(axis=1).astype(np.uint64)) if whole else np.zeros(0, np.int64)
        ends = np.cumsum(widths + 1)
        out = np.zeros(int(ends[-1]) if whole else 0, np.uint8)
        at = ends - widths - 1
        out[at] = widths
        for w in np.unique(widths[widths > 0]).tolist():  # eight values of w bits fill w whole bytes
            of = widths == w
            out[at[of][:, None] + np.arange(1, w + 1)] = np.frombuffer(seg.pack(groups[of].ravel(), w), np.uint8).reshape(-1, w)
        w = int(tail.max()).bit_length() if len(tail) else 0
        return out.tobytes() + (bytes([w]) if len(tail) else b"") + (seg.pack(tail, w) if w else b""), {"n": len(v), "p": p}

    def codes(self, data, meta):
        if not self.delta:
            return super().codes(data, meta)
        whole, over = divmod(meta["n"], 8)
        at, place = 0, []
        for _ in range(whole):
            place.append(at)
            at += 1 + data[at]
        raw, places, z = np.frombuffer(data, np.uint8), np.array(place, np.int64), np.zeros(meta["n"], np.int64)
        widths, groups = raw[places], z[: 8 * whole].reshape(whole, 8)
        for w in np.unique(widths[widths > 0]).tolist():
            of = widths == w
            groups[of] = seg.unpack(raw[places[of][:, None] + np.arange(1, w + 1)].tobytes(), 8 * int(of.sum()), w).reshape(-1, 8)
        if over:
            z[8 * whole :] = seg.unpack(data[at + 1 :], over, data[at])
        return np.cumsum((z >> 1) ^ -(z & 1))

    def total(self, data, meta):
        return int(self.codes(data, meta).sum()) / 10.0 ** meta["p"]


@dataclass
class PadSlice(Codec):
    """Codes moved to the left end of whole bytes, a slice a byte; evaluated in groups of 32 rows that stop together."""

    source: str = "bits"
    in_place: bool = True

    @property
    def name(self) -> str:
        return f"padslice_{self.source}"

    @property
    def inner(self) -> Integers:
        return Fixed() if self.source == "bits" else Scaled()

    def encode(self, v, p):
        code = self.inner._int(v, p)
        base = int(code.min()) if len(code) else 0
        w = int(code.max() - base).bit_length() if len(code) else 0
        k = -(-w // 8)
        c = (code - base) << (8 * k - w)
        return b"".join(((c >> (8 * (k - 1 - i))) & 255).astype(np.uint8).tobytes() for i in range(k)), {"n": len(v), "p": p, "base": base, "w": w, "k": k}

    def _slices(self, data, meta):
        return np.frombuffer(data, np.uint8).reshape(meta["k"], meta["n"])

    def decode(self, data, meta):
        code = np.zeros(meta["n"], np.int64)
        for s in self._slices(data, meta):
            code = (code << 8) | s
        return self.inner._double((code >> (8 * meta["k"] - meta["w"])) + meta["base"], meta["p"])

    def where(self, data, meta, op, c, stats: dict | None = None):
        one = self.inner._int(np.array([c]), meta["p"])
        if self.inner._double(one, meta["p"])[0] != c or not meta["base"] <= int(one[0]) < meta["base"] + (1 << meta["w"]):
            return compare(self.decode(data, meta), op, c)
        code = (int(one[0]) - meta["base"]) << (8 * meta["k"] - meta["w"])
        n, k = meta["n"], meta["k"]
        more, less, open_ = np.zeros(n, bool), np.zeros(n, bool), np.ones(n, bool)
        loaded = 0
        for i, s in enumerate(self._slices(data, meta)):
            groups = np.add.reduceat(open_, np.arange(0, n, 32)) > 0  # one undecided row keeps its group loading
            rows = np.repeat(groups, 32)[:n]
            loaded += int(rows.sum())
            b = (code >> (8 * (k - 1 - i))) & 255
            more |= open_ & rows & (s > b)
            less |= open_ & rows & (s < b)
            open_ &= s == b
        if stats is not None:
            stats["loaded"] = loaded
        return {"=": open_, "<>": ~open_, "<": less, "<=": less | open_, ">": more, ">=": more | open_}[op]


class Plane(Codec):
    """The plane codec itself under the same contract."""

    name = "plane"
    in_place = True

    def __init__(self, lo: float | None = None, hi: float | None = None, threshold: float = 0.9, strategy: str = "adaptive"):
        self.lo, self.hi, self.threshold, self.strategy = lo, hi, threshold, strategy

    def encode(self, v, p):
        row = seg.encode(v, ColumnSpec(p, self.lo, self.hi), threshold=self.threshold)
        return b"".join(x["bitmap"] + x["payload"] + (b"\0" if x["kind"] == "sparse" else b"") for x in row["planes"]), {"n": len(v), "p": p, "row": row}

    def decode(self, data, meta):
        return seg.Segment(meta["row"]).values()

    def where(self, data, meta, op, c):
        return seg.Segment(meta["row"]).where(Pred(op, c), strategy=self.strategy)

    def extreme(self, data, meta, kind="max"):
        return seg.Segment(meta["row"]).extreme(kind)[0]

    def total(self, data, meta):
        return seg.Segment(meta["row"]).sums()[1] * 2.0 ** -fraction_bits(meta["p"])


class DecimalControl(Codec):
    """A database decimal: an integer of fixed precision beside its scale."""

    name = "decimal"

    def encode(self, v, p):
        return np.round(v * 10.0**p).astype("<i8").tobytes(), {"n": len(v), "p": p}

    def decode(self, data, meta):
        return np.frombuffer(data, "<i8") / 10.0 ** meta["p"]


CODECS: dict[str, Codec] = {
    c.name: c
    for c in (
        Plane(), Codec(), Fixed(), Scaled(), Scaled("scaled_delta", delta=True), PadSlice("bits"), PadSlice("scaled"), Xor(), Xor("xor_trim", trim=True),
        Xor("xor_offset", offset=16384.0), Bytes("gzip9"), Bytes("snappy"), Bytes("zlib"), Dictionary(), DecimalControl(),
    )
}

#: Variants of the plane codec for ablations, made from the range of the whole column.
VARIANTS = {
    "plane_given": lambda low, high: Plane(low, high),
    "plane_no_sparse": lambda low, high: Plane(threshold=2.0),
    "plane_sparse": lambda low, high: Plane(threshold=0.5),  # from a bare majority on
    "plane_dense": lambda low, high: Plane(strategy="dense"),
    "plane_probe": lambda low, high: Plane(strategy="probe"),
}
