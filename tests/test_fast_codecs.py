"""The XOR and delta codecs work on whole arrays and keep their formats."""

import time

import numpy as np
import pytest

from narrowreal.operators.codecs import CODECS


def _series():
    rng = np.random.default_rng(4)
    yield np.round(rng.random(20_001) * 500, 2), 2
    yield np.round(rng.choice([1.5, 1.5, 2.25, -7.75, 0.0], 20_001), 2), 2
    yield np.where(rng.random(5000) < 0.01, rng.random(5000) * 1e5, rng.random(5000)).round(3), 3
    yield np.repeat(np.round(rng.random(3000) * 50, 1), 3), 1
    for n in (0, 1, 2, 7, 8, 9):
        yield np.full(n, 3.25), 2


def _xor_text(v) -> str:
    """The stream of the plain XOR codec as a text of bits, value by value."""
    raw = [int(x) for x in v.view(np.uint64)]
    out, lead, size = [format(raw[0], "064b")], 65, 0
    for a, b in zip(raw, raw[1:]):
        d = a ^ b
        if not d:
            out.append("0")
            continue
        high, low = min(31, 64 - d.bit_length()), (d & -d).bit_length() - 1
        if high >= lead and low >= 64 - lead - size:
            out.append("10" + format(d >> (64 - lead - size), f"0{size}b"))
        else:
            lead, size = high, 64 - high - low
            out.append("11" + format(lead, "05b") + format(size - 1, "06b") + format(d >> low, f"0{size}b"))
    return "".join(out)


def test_xor_stream_is_the_one_of_single_values():
    for v, p in _series():
        if len(v):
            data, meta = CODECS["xor"].encode(v, p)
            text = _xor_text(v)
            assert meta["bits"] == len(text) and data == int(text.ljust(-(-len(text) // 8) * 8, "0"), 2).to_bytes(-(-len(text) // 8), "big")


def test_round_trips():
    for v, p in _series():
        for name in ("xor", "xor_trim", "xor_offset", "scaled_delta"):
            codec = CODECS[name]
            assert codec.decode(*codec.encode(v, p)) == pytest.approx(v, abs=1e-9), (name, len(v))


def test_a_segment_takes_no_loop_over_values():
    v = np.round(np.random.default_rng(5).random(1 << 16) * 500, 2)
    for name in ("xor", "xor_trim", "xor_offset", "scaled_delta"):
        codec, start = CODECS[name], time.process_time()
        data = codec.encode(v, 2)
        for _ in range(7):
            codec.decode(*data)
        assert time.process_time() - start < 1.5, name  # several seconds value by value


def test_radar_measures_what_it_shows(spark, monkeypatch):
    from narrowreal import workloads

    asked, measure = [], workloads._measure

    def spy(spark, sf, names, codecs=None, asked_=None, **more):
        asked.append(more.get("asked"))
        return measure(spark, sf, ("retail",), codecs, **more)

    monkeypatch.setattr(workloads, "_measure", spy)
    got = workloads.w_radar(spark, "/root/testdata/sf0.001").collect()
    assert asked == [("decode", "eq_low", "eq_high", "max", "sum")]
    assert {r.dimension for r in got} == {"ratio", "encode", "filter", "high_filter", "max", "sum", "decode"} and {r.codec for r in got} == set(CODECS)
