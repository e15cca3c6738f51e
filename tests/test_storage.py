"""Stored planes, segments over gapped and repeated keys, conditions as text, the majority vote and the extraction of codes."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from narrowreal.functions.precision import explain_bits
from narrowreal.operators import segments
from narrowreal.plans import segment as seg
from narrowreal.plans import sparse
from narrowreal.plans.predicate import Pred, among, between, parse
from narrowreal.plans.spec import ColumnSpec
from narrowreal.sources.store import stored


def test_stored_planes_are_pushed_and_pruned(spark):
    df = spark.range(2000).select("id", (F.col("id") / 4).alias("v"))
    e = stored(df, "v", ColumnSpec(2))
    assert e.lay.k >= 2
    plan = e.where(Pred("=", 100.25)).df._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(v__1," in plan
    one = e.sums(planes=1)._jdf.queryExecution().executedPlan().toString()
    assert "v__1" in one and "v__2" not in one
    assert e.filter("v > 10 and v <= 12.5 or v in (0, 3)").decode().count() == 10 + 2


@pytest.mark.parametrize(
    "text, want",
    [
        ("v > 3", Pred(">", 3.0)), ("3 >= v", Pred("<=", 3.0)), ("v between 1 and 2 and v != -1.5e1", between(1, 2) & Pred("<>", -15.0)),
        ("not (v = 1 or v in (2, 3))", ~(Pred("=", 1.0) | among([2.0, 3.0]))), ("v NOT BETWEEN 1 AND 2", ~between(1, 2)),
    ],
)
def test_conditions_as_text(text, want):
    assert parse(text, "v") == want


@pytest.mark.parametrize("text", ["", "v", "v >", "v > x", "w > 1", "v > 1 and", "v in ()", "v > 1 2", "v ; 1"])
def test_conditions_that_are_not_understood(text):
    with pytest.raises(ValueError):
        parse(text, "v")


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(0, 3), max_size=200), st.integers(1, 5))
def test_majority_vote(data, parts):
    data = np.array(data, np.uint8)
    total = (0, 0)
    for x in np.array_split(data, parts):
        total = sparse.merge_votes(total, sparse.vote(x))
    counts = np.bincount(data, minlength=4)
    if 2 * counts.max() > len(data) and len(data):
        assert total[0] == counts.argmax() and sparse.vote(data)[0] == counts.argmax()


@settings(max_examples=40, deadline=None)
@given(st.lists(st.tuples(st.integers(-50, 400), st.integers(0, 10**6)), min_size=1, max_size=60), st.integers(-60, 420), st.integers(0, 80))
def test_segment_keys(rows, first, span):
    rows = sorted(rows)
    keys, v = np.array([k for k, _ in rows]), np.array([x / 100 for _, x in rows])
    s = seg.Segment(seg.flat(seg.encode(v, ColumnSpec(2), keys=keys)))
    at = s.rows_between(first, first + span)
    assert (s.keys() == keys).all() and s.values(rows=at).tolist() == [x for k, x in zip(keys, v) if first <= k <= first + span]


def test_slices_of_gapped_and_repeated_keys(spark):
    gapped = spark.range(100).select((F.col("id") * 10).alias("k"), (F.col("id") / 2).alias("v"))
    s = segments.encode(gapped, "v", ColumnSpec(1), "k", 16)
    assert [r.value for r in segments.slice_rows(s, 50, 60).orderBy("row").collect()] == [2.5, 3.0]
    assert segments.slice_rows(s, 3, 5).count() == 0 and segments.value_at(s, 70).first().value == 3.5
    same = spark.range(100).select(F.lit(7).alias("k"), (F.col("id") / 2).alias("v"))
    s = segments.encode(same, "v", ColumnSpec(1), "k", 16)
    assert max(r.n for r in s.select("n").collect()) <= 16 and segments.slice_rows(s, 7, 7).count() == 100
    with pytest.raises(Exception, match="key is null"):
        segments.encode(spark.sql("SELECT cast(null AS long) AS k, 1.0D AS v"), "v", ColumnSpec(1), "k").collect()


def test_codes_by_mask_are_used_and_equal():
    for low, high in ((64.0, 127.0), (1.0, 500.0), (-5.0, 5.0)):
        v = np.round(np.random.default_rng(3).uniform(low, high, 500), 2)
        assert (seg.extracted(v, 8, v.min(), v.max()) == seg.codes_of(v, 8)).all() and (seg.codes_by_mantissa(v, 8) == seg.codes_of(v, 8)).all()


def test_bit_anatomy(spark):
    values = [3.14, -0.5, 1.0, 1234.25]
    for r in explain_bits(spark.createDataFrame([(v,) for v in values], "v double"), "v", 2).collect():
        mantissa = int(r.bits.mantissa, 2)
        assert (-1) ** int(r.bits.sign) * (1 + mantissa / 2**52) * 2.0**r.bits.exponent == r.v
        kept = int(r.bits.kept, 2) / 2 ** len(r.bits.kept) if r.bits.kept else 0.0
        assert 0 <= abs(r.v) - (1 + kept) * 2.0**r.bits.exponent < 2.0**-8
