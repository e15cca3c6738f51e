"""Measuring queries cover every row of their views."""

import duckdb
import pytest

from narrowreal import workloads
from narrowreal.operators.codecs import CODECS
from narrowreal.sources.datasets import STAND_INS, view

WIDE = "/root/testdata/sf0.1"


def test_measured_sizes_cover_all_rows(spark, monkeypatch):
    monkeypatch.setattr(workloads, "STAND_INS", ("d_spike", "retail", "d_charge"))
    got = {(r.dataset, r.codec): r for r in workloads.w_ratio_all(spark, WIDE).collect()}
    assert set(got) == {(n, c) for n in ("d_spike", "retail", "d_charge") for c in CODECS}
    for n in ("d_spike", "retail", "d_charge"):
        rows = view(spark, WIDE, n).count()
        assert {r.n for k, r in got.items() if k[0] == n} == {rows}
        assert got[n, "plain"].encoded_bytes == 8 * rows and got[n, "plain"].ratio == 1.0
    assert not got["d_charge", "scaled"].workable and got["d_charge", "scaled"].encoded_bytes is None and got["d_spike", "scaled"].workable


def test_sizes_by_formula(spark):
    c = duckdb.connect()
    for t in ("events", "lineitem", "part", "embeddings"):
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '/root/testdata/sf0.01/{t}.parquet'")
    want = sorted(c.sql(workloads.SQL["w_ratio_codes"]).fetchall())
    assert len(want) == 3 * len(STAND_INS)
    assert sorted(map(tuple, workloads.w_ratio_codes(spark, "/root/testdata/sf0.01").collect())) == want


def test_late_overflow_counts(spark, monkeypatch):
    """One value beyond 32 bits in the last segment."""
    n = 3 * workloads.SPAN
    monkeypatch.setitem(workloads.VIEWS, "late", (f"SELECT id AS row_id, CASE WHEN id = {n - 1} THEN 1e9D ELSE cast(id % 100 AS DOUBLE) / 4 END AS v FROM range({n})", 2, ()))
    got = {r.codec: r for r in workloads._measure(spark, "", ("late",), ["plane", "scaled", "padslice_scaled", "snappy"], least=0.0).collect()}
    assert {r.n for r in got.values()} == {n}
    assert {c for c, r in got.items() if not r.workable} == {"scaled", "padslice_scaled"}
    assert got["plane"].max_mbs > 0 and got["scaled"].eq_low_mbs is None


def test_float_share_times_all_rows(spark, monkeypatch):
    seen = []
    measure = workloads._measure

    def spy(*args, **more):
        out = measure(*args, **more)
        seen.append((args[2], {r.n for r in out.collect()}))
        return out

    monkeypatch.setattr(workloads, "_measure", spy)
    got = workloads.w_float_share(spark, WIDE).collect()
    assert seen == [((n,), {view(spark, WIDE, n).count()}) for n in ("value", "discount", "totalprice")]
    assert len(got) == 9 and all(r.share == pytest.approx(r.float_s / r.total_s) and r.float_s > 0 for r in got)
