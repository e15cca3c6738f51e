"""Cost and accuracy measures."""

from __future__ import annotations

import time
from collections.abc import Callable

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from narrowreal.functions.precision import fraction_bits
from narrowreal.operators.codecs import CODECS, VARIANTS, Codec, ScaleOverflow, compare
from narrowreal.plans.spec import Layout


def ratio(encoded_bytes: int, n: int) -> float:
    """Encoded over raw bytes; smaller is better."""
    return encoded_bytes / (8 * n) if n else 0.0


def bits_per_value(encoded_bytes: int, n: int) -> float:
    return 8 * encoded_bytes / n if n else 0.0


def io_ops(variant: str, width: int, whole_bits: int) -> tuple[int, int]:
    """(byte, bit) operations a value: parts apart pay a remainder each, a padded integer part one, planes at most one."""
    rest = width - whole_bits
    if variant == "radix":
        return whole_bits // 8 + rest // 8, (whole_bits % 8 > 0) + (rest % 8 > 0)
    if variant == "radix_padded":
        filled = -(-whole_bits // 8) * 8
        return filled // 8 + max(0, width - filled) // 8, int(max(0, width - filled) % 8 > 0)
    return width // 8, int(width % 8 > 0)


def selectivity(matched: int, n: int) -> float:
    return matched / n if n else 0.0


def bracket(low: float, high: float) -> float:
    return high - low


def max_error(raw: Column, decoded: Column) -> Column:
    return F.max(F.abs(raw - decoded))


def error_bound(p: int) -> float:
    return 2.0 ** -fraction_bits(p)


def speedup(times: dict[str, float], ours: str = "plane", among: list[str] | None = None) -> float:
    """Time of the best other over ours."""
    others = [t for c, t in times.items() if c != ours and (among is None or c in among) and t]
    return min(others) / times[ours]


def radar(results: dict[str, dict[str, dict[str, float]]]) -> dict[str, dict[str, float]]:
    """results[dimension][codec][dataset], larger is better: the results of a dimension are scaled to 1..10 together, then averaged over the data sets that a codec works on."""
    out: dict[str, dict[str, float]] = {}
    for dimension, by_codec in results.items():
        every = [x for by in by_codec.values() for x in by.values()] or [0.0]
        low, high = min(every), max(every)
        scaled = lambda x: 1 + 9 * (x - low) / (high - low) if high > low else 10.0  # noqa: B023, E731
        out[dimension] = {c: float(np.mean([scaled(x) for x in by.values()])) if by else 1.0 for c, by in by_codec.items()}
    return out


def workable(codec: Codec, v: np.ndarray, p: int) -> bool:
    try:
        codec.encode(v, p)
    except ScaleOverflow:
        return False
    return True


def timed(work: Callable, least: float = 0.02) -> tuple[float, object]:
    """(seconds a call, last result), repeated until ``least`` seconds have passed."""
    runs, start, out = 0, time.perf_counter(), None
    while True:
        out = work()
        runs += 1
        if (took := time.perf_counter() - start) >= least:
            return took / runs, out


def measure(v: np.ndarray, p: int, codecs: list[str] | None = None, least: float = 0.02, asked: tuple[str, ...] | None = None, common: float | None = None, top: float | None = None, low: float | None = None) -> list[dict]:
    """Ratio, seconds and throughputs (MB of raw doubles a second) of each codec on one run of values, checked against the plain answers.

    ``asked`` names the operations, all if None; ``common`` and ``top`` are the constants of the filters, ``low`` and ``top`` the range that
    variants with a given one are told, by default the run's own. ``codecs`` may also name VARIANTS; by default all CODECS.
    """
    out = []
    common = float(_mode(v)) if common is None else common
    top = float(v.max()) if top is None else top
    low = float(v.min()) if low is None else low
    for name in codecs or list(CODECS):
        codec = CODECS[name] if name in CODECS else VARIANTS[name](low, top)
        row = {"codec": name, "n": len(v), "raw_bytes": 8 * len(v), "workable": True}
        try:
            encode_s, (data, meta) = timed(lambda: codec.encode(v, p), least)
        except ScaleOverflow:
            out.append(row | {"workable": False})
            continue
        mb = 8 * len(v) / 1e6
        row |= {"encoded_bytes": len(data), "ratio": ratio(len(data), len(v)), "bits_per_value": bits_per_value(len(data), len(v)), "encode_s": encode_s, "encode_mbs": mb / encode_s}
        works = {
            "decode": lambda: codec.decode(data, meta),
            "eq_low": lambda: codec.where(data, meta, "=", common),
            "gt_low": lambda: codec.where(data, meta, ">", common),
            "eq_high": lambda: codec.where(data, meta, "=", top),
            "gt_high": lambda: codec.where(data, meta, ">", top),
            "max": lambda: codec.extreme(data, meta),
            "sum": lambda: codec.total(data, meta),
        }
        for key, work in works.items():
            if asked is not None and key not in asked:
                continue
            try:
                s, got = timed(work, least)
            except ScaleOverflow:  # a constant from outside this run
                row = {"codec": name, "n": len(v), "raw_bytes": 8 * len(v), "workable": False}
                break
            row |= {f"{key}_s": s, f"{key}_mbs": mb / s}
            if key in ("eq_low", "gt_low", "eq_high"):
                assert (got == compare(v, ">" if key == "gt_low" else "=", top if key == "eq_high" else common)).all(), (name, key)
        out.append(row)
    return out


def _mode(v: np.ndarray) -> float:
    words, n = np.unique(v, return_counts=True)
    return words[n.argmax()]


def precision_curve(lay: Layout) -> list[tuple[int, int, int]]:
    """(digits, bits needed, planes read) for 0..p digits."""
    return [(d, lay.width - lay.f + min(lay.f, fraction_bits(d)), lay.planes_for(d)) for d in range(lay.p + 1)]


def float_share(float_s: float, total_s: float) -> float:
    return float_s / total_s if total_s else 0.0


def calibrate_density(plane: np.ndarray, densities: tuple[float, ...] = (0.005, 0.01, 0.02, 0.04, 0.06, 0.1, 0.2, 0.4), seed: int = 1) -> tuple[list[tuple[float, float, float]], float]:
    """[(density, dense s, probe s)] on a plane's bytes, and the density at which probing stops paying, on this machine."""
    rng, n = np.random.default_rng(seed), len(plane)
    out, crossing = [], densities[-1]
    for d in densities:
        pending = rng.random(n) < d
        rows = np.flatnonzero(pending)
        dense, _ = timed(lambda: pending & (plane == plane[0]), 0.01)
        probe, _ = timed(lambda: rows[plane[rows] == plane[0]], 0.01)
        out.append((d, dense, probe))
    for d, dense, probe in out:
        if probe > dense:
            crossing = d
            break
    return out, crossing
