"""Worked examples, properties and equivalences of the plane codec and its baselines."""

import math
import random
from decimal import Decimal

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from narrowreal import metrics
from narrowreal.functions.precision import fraction_bits, infer_precision
from narrowreal.operators import segments
from narrowreal.operators.codecs import CODECS, PadSlice, Scaled, ScaleOverflow, compare
from narrowreal.operators.encoded import encode
from narrowreal.plans import segment as seg
from narrowreal.plans import sparse
from narrowreal.plans.predicate import Pred, among, between, normalise
from narrowreal.plans.spec import ColumnSpec, ceil_digits, floor_digits, layout
from narrowreal.sources.datasets import STAND_INS, digits, view

#: Fraction bits for 1..10 digits.
BITS = [5, 8, 11, 15, 18, 21, 25, 28, 31, 35]


def test_fraction_bits():
    assert [fraction_bits(p) for p in range(1, 11)] == BITS
    assert [math.ceil(p * math.log2(10) + 1) for p in range(1, 11)] == BITS
    assert fraction_bits(0) == 0


def test_trimmed_value():
    assert math.floor(3.14 * 2**8) / 2**8 == 3.13671875
    assert round(3.13671875, 2) == 3.14


def test_split_example():
    lay = layout(ColumnSpec(4, 20.0, 35.9999, "int"))
    assert (lay.f, lay.width, lay.widths, lay.weights) == (15, 19, [8, 8, 3], [-4, -12, -15])
    code = math.floor(23.1415 * 2**15) - lay.base
    assert lay.cut(code) == [50, 67, 4]
    assert round((code + lay.base) * 2.0**-15, 4) == 23.1415


def test_planes_for_digits():
    lay = layout(ColumnSpec(5, 0.0, 15.99999, "int"))
    assert (lay.width, lay.f, lay.planes_for(3)) == (22, 18, 2)


def test_range_widths():
    assert [layout(ColumnSpec(p, lo, hi)).width for p, lo, hi in ((1, 80.0, 120.9), (4, -180.0, 180.0), (4, 0.0001, 9999.9999))] == [11, 24, 29]


def test_operand_digits():
    lay = layout(ColumnSpec(2, 0.0, 10.0))
    assert normalise("=", 3.1401, lay) == ("none", None)
    code = lambda x: math.floor(x * 256) - lay.base
    assert normalise(">", 3.145, lay) == (">", code(3.14))
    assert normalise(">=", 3.145, lay) == (">=", code(3.15))
    assert normalise("<", 3.145, lay) == ("<", code(3.15))
    assert normalise("<=", 3.145, lay) == ("<=", code(3.14))
    assert normalise(">", 11.0, lay) == ("none", None) and normalise("<", 11.0, lay) == ("all", None)
    assert floor_digits(0.1, 1) == Decimal("0.1") == ceil_digits(0.1, 1)


def test_sparse_rules():
    assert [sparse.choose_kind(s) for s in (0.10, 0.125, 0.13, 0.89, 0.90, 0.91, 1.0)] == ["dense"] * 5 + ["sparse"] * 2
    assert [sparse.saves(s) for s in (0.10, 0.125, 0.13)] == [False, False, True]
    rng = np.random.default_rng(0)
    for share in (0.0, 0.5, 0.95, 1.0):
        plane = np.where(rng.random(999) < share, 7, rng.integers(0, 256, 999)).astype(np.uint8)
        assert (sparse.decode(999, 7, *sparse.encode(plane, 7)) == plane).all()
    halves = sparse.merge_votes(sparse.vote(np.array([5] * 9 + [1], np.uint8)), sparse.vote(np.array([5] * 6 + [2] * 4, np.uint8)))
    assert halves == (5, 10)


def test_adaptive_switch():
    n = 10_000
    for share, how in ((0.059, "probe"), (0.060, "dense"), (0.061, "dense")):
        k = int(n * share)
        v = np.concatenate([np.linspace(0, 3.9, n - k).round(2), np.full(k, 600.0)])
        s = seg.Segment(seg.encode(v, ColumnSpec(2, 0.0, 1000.0)))
        stats = seg.Stats()
        s.where(Pred("=", 600.0), stats=stats)
        assert stats.planes[1]["strategy"] == how, share


def test_codes_three_ways():
    rng = np.random.default_rng(1)
    v = np.concatenate([rng.uniform(-1000, 1000, 5000).round(4), [0.0, -0.0, 1.0, -1.0, 0.0001, -0.0001, 2.0**20]])
    for p in (1, 2, 4, 6):
        f = fraction_bits(p)
        assert (seg.codes_of(v, f) == seg.codes_by_mantissa(v, f)).all()
    one = rng.uniform(64, 127.9, 1000).round(3)
    assert (seg.codes_by_mask(one, 11, 6) == seg.codes_of(one, 11)).all()


values = st.lists(st.integers(-99_999, 99_999), min_size=1, max_size=120)


@settings(max_examples=60, deadline=None)
@given(values, st.integers(0, 4), st.integers(-120_000, 120_000), st.sampled_from(["=", "<>", "<", "<=", ">", ">="]))
def test_filters_equal_plain(ints, p, c, op):
    v = np.array([round(i / 10**p, p) for i in ints])
    const = c / 10 ** (p + 1)
    s = seg.Segment(seg.encode(v, ColumnSpec(p)))
    want = compare(v, op, const)
    for strategy in ("adaptive", "dense", "probe"):
        assert (s.where(Pred(op, const), strategy=strategy) == want).all()
    warm = np.arange(len(v)) % 2 == 0
    assert (s.where(Pred(op, const), warm) == (want & warm)).all()
    assert (s.values() == v).all()
    n, low, high = s.sums()
    scaled = sum(Decimal(repr(float(x))) for x in v) * 2**s.lay.f
    assert low <= scaled < high or (p == 0 and low == scaled)
    last = (-math.inf, math.inf)
    for j in range(s.lay.k + 1):
        _, a, b = s.sums(j)
        assert a >= last[0] and b <= last[1] and a <= scaled <= b
        last = (a, b)
    assert s.extreme("max")[0] == v.max() == s.metadata_extreme("max")
    assert s.extreme("min")[0] == v.min()


@settings(max_examples=40, deadline=None)
@given(values)
def test_codecs_round_trip(ints):
    v = np.array([round(i / 100, 2) for i in ints])
    for name, codec in CODECS.items():
        data, meta = codec.encode(v, 2)
        assert (codec.decode(data, meta) == v).all(), name
        for op, c in (("=", float(v[0])), (">", float(v[0])), ("<=", 1.234)):
            if name not in ("xor_trim", "xor_offset"):
                assert (codec.where(data, meta, op, c) == compare(v, op, c)).all(), (name, op)
        assert codec.extreme(data, meta) == v.max()


def test_overflow_fails_scaled_only(spark, sf):
    v = np.array([r.v for r in view(spark, sf, "d_charge").collect()])
    for codec in (Scaled(), PadSlice("scaled")):
        with pytest.raises(ScaleOverflow):
            codec.encode(v, 6)
    for name in ("plane", "fixed", "padslice_bits", "xor"):
        assert metrics.workable(CODECS[name], v, 6)


def test_special_segments():
    for v, valid in ((np.zeros(0), None), (np.array([5.5]), None), (np.full(9, 3.14), None), (np.zeros(4), np.zeros(4, bool))):
        s = seg.Segment(seg.encode(v, ColumnSpec(2), valid=valid))
        n = len(v) if valid is None else 0
        assert s.where(Pred(">=", -1.0)).sum() == n
        assert s.sums()[0] == n
    with pytest.raises(ValueError):
        seg.encode(np.array([1.0, np.nan]), ColumnSpec(2))
    with pytest.raises(ValueError):
        seg.encode(np.array([1.0, 200.0]), ColumnSpec(2, 0.0, 100.0))


def test_guards(spark):
    df = spark.createDataFrame([(1, 1.5), (2, float("nan")), (3, 900.0), (4, None)], "k int, v double")
    with pytest.raises(Exception, match="not bounded"):
        encode(df.where("k <> 3"), "v", ColumnSpec(2, 0.0, 100.0)).df.collect()
    with pytest.raises(Exception, match="outside"):
        encode(df.where("k <> 2"), "v", ColumnSpec(2, 0.0, 100.0)).df.collect()
    e = encode(df, "v", ColumnSpec(2, 0.0, 100.0, on_unbounded="null", on_out_of_range="null"))
    assert [r.v for r in e.decode().orderBy("k").collect()] == [1.5, None, None, None]
    empty = encode(df.where("false"), "v", ColumnSpec(2))
    assert empty.sums().first().n == 0 and empty.where(Pred(">", 1.0)).df.count() == 0


@pytest.mark.parametrize("name", STAND_INS)
def test_wide_equals_segments_equals_plain(spark, sf, name):
    df = view(spark, sf, name)
    plain = sorted((r.row_id, r.v) for r in df.collect())
    e = encode(df, "v", ColumnSpec(digits(name)))
    assert sorted((r.row_id, r.v) for r in e.decode().collect()) == plain
    s = segments.encode(df, "v", ColumnSpec(digits(name)), "row_id", 1 << 40)
    assert sorted(r.value for r in segments.decode(s).collect()) == sorted(v for _, v in plain)
    rng = random.Random(2)
    v = np.array([x for _, x in plain])
    for _ in range(3):
        c = rng.choice(v.tolist())
        for p, want in ((Pred("=", c), v == c), (Pred(">", c), v > c), (between(min(c, 1.0), max(c, 1.0)), (v >= min(c, 1.0)) & (v <= max(c, 1.0))), (~among([c, 3.3]), ~((v == c) | (v == 3.3)))):
            assert e.where(p).df.count() == want.sum()
            assert sum(r.matched for r in segments.where(s, p).collect()) == want.sum()


def test_behaviour_of_the_experiments(spark, sf):
    """Shapes that are reported: ratios, padding, sparse gains, planes for fewer digits."""
    size = {}
    for n in STAND_INS:
        v = np.array([r.v for r in view(spark, sf, n).orderBy("row_id", "v").collect()])
        for c in ("plane", "fixed", "padslice_bits", "xor"):
            size[n, c] = len(CODECS[c].encode(v, digits(n))[0])
        assert size[n, "plane"] <= 1.01 * size[n, "fixed"] + 8 and size[n, "padslice_bits"] >= size[n, "fixed"]
        assert size[n, "plane"] < size[n, "xor"]
    for n in ("d_spike", "d_cluster"):  # outliers: the sparse plane wins
        assert size[n, "plane"] < 0.95 * size[n, "fixed"]
    e = encode(view(spark, sf, "price"), "v", ColumnSpec(2))
    planes = [p for _, _, p in metrics.precision_curve(e.lay)]
    assert planes == sorted(planes) and planes[0] < planes[-1] == e.lay.k


def test_infer_precision(spark, sf):
    assert infer_precision(view(spark, sf, "value"), "v") == 2
    assert infer_precision(view(spark, sf, "retail"), "v") == 1


def test_pushdown_and_pruning(spark, sf, tmp_path):
    e = encode(view(spark, sf, "price"), "v", ColumnSpec(2))
    e.df.write.parquet(str(tmp_path / "p"))
    stored = e.on(spark.read.parquet(str(tmp_path / "p")))
    plan = stored.where(Pred(">", 50000.0)).df._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [" in plan and "GreaterThan(v__1" in plan
    assert "v__2" not in stored.sums(planes=1)._jdf.queryExecution().executedPlan().toString()


def test_measures():
    assert metrics.ratio(100, 100) == 0.125 and metrics.bits_per_value(300, 100) == 24
    assert metrics.io_ops("radix", 25, 10) == (2, 2) and metrics.io_ops("planes", 25, 10) == (3, 1)
    scores = metrics.radar({"x": {"a": {"d": 1.0}, "b": {"d": 3.0}, "c": {"d": 2.0}}})["x"]
    assert scores == {"a": 1.0, "b": 10.0, "c": 5.5}
    two = metrics.radar({"x": {"a": {"d": 1.0, "e": 3.0}, "b": {"e": 2.0}}})["x"]  # scaled before averaging
    assert two == {"a": 5.5, "b": 5.5}


def test_pruning_beyond_any_fixed_range(spark):
    df = spark.createDataFrame([(i, float(i) * 1e9) for i in range(40)], "k long, v double")
    s = segments.encode(df, "v", ColumnSpec(2), "k", 10)
    for op, c, left, hits in ((">", 2.5e10, 2, 14), ("<", 5e9, 1, 5), ("=", 2.5e10, 1, 1), (">=", 5e10, 0, 0), ("=", 1.001, 0, 0), ("<=", math.inf, 4, 40)):
        near = segments.prune(s, Pred(op, c), ColumnSpec(2))
        assert near.count() == left
        assert sum(r.matched for r in segments.where(near, Pred(op, c)).collect()) == hits
