"""The cone kernel against plain re-implementations, worked traces and its invariants."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from segstore.functions.bounds import ErrorBound, bf16
from segstore.operators.cone import compress_chunk
from segstore.operators.segmenters import DETECTORS, SEGMENTERS


def decode(seg, out, bound, n, start=0):
    back = np.full(n, np.nan)
    for p, m, a, b in zip(seg["pos"], seg["n"], seg["a"], seg["b"]):
        for j in range(m):
            back[p - start + j] = a + b * j
    for i, p in enumerate(out["pos"]):
        f = out["a"][i] + out["b"][i] * (p - out["seg_pos"][i])
        back[p - start] = bound.dequantize(np.array([out["q"][i]]), np.array([f]))[0] if out["ok"][i] else out["raw"][i]
    return back


def inside(v, w, bound):
    lo, hi = bound.range_of(v)
    slack = 1e-9 * np.maximum(1, np.abs(v))
    return (w >= lo - slack) & (w <= hi + slack)


def test_case_a():
    seg, out = compress_chunk(np.arange(11), np.array([10, 12, 14, 30, 18, 20, 5, 6, 7, 8, 9.0]), ErrorBound.abs(1), 3, "f64")
    assert seg["pos"].tolist() == [0, 6] and seg["b"].tolist() == [2.0, 1.0]
    assert out["pos"].tolist() == [3] and out["q"].tolist() == [7]


def test_case_b():
    seg, out = compress_chunk(np.arange(7), np.array([50, 1, 2, 3, 4, 5, 6.0]), ErrorBound.abs(1), 3, "f64")
    assert seg["pos"].tolist() == [0, 1] and seg["lead"].tolist() == [True, False] and seg["b"].tolist() == [0.0, 1.0]
    assert out["pos"].tolist() == [0]


values = st.lists(st.one_of(st.floats(-1e6, 1e6), st.sampled_from([0.0, math.nan, math.inf, 1.0, 2.0, 3.0])), min_size=1, max_size=60)


@settings(max_examples=150, deadline=None)
@given(values, st.sampled_from(["abs", "rel"]), st.floats(0.001, 5.0), st.integers(1, 6), st.sampled_from(["bf16", "f32", "f64"]), st.booleans(), st.booleans())
def test_bound_and_cover(v, kind, eps, min_len, slope, skip, revise):
    v, bound = np.array(v), ErrorBound(kind, eps)
    seg, out = compress_chunk(np.arange(len(v)) + 7, v, bound, min_len, slope, skip=skip, revise=revise)
    assert seg["n"].sum() == len(v) and seg["pos"][0] == 7
    assert len(set(out["pos"].tolist())) == len(out["pos"])
    w = decode(seg, out, bound, len(v), 7)
    fine = np.isfinite(v)
    assert inside(v[fine], w[fine], bound).all()


@pytest.mark.parametrize("segmenter", list(SEGMENTERS))
@pytest.mark.parametrize("detector", list(DETECTORS))
def test_strategies_keep_the_bound(segmenter, detector):
    rng = np.random.default_rng(3)
    v = 100 + np.cumsum(rng.normal(0, 0.4, 400))
    v[::37] += 30
    bound = ErrorBound.rel(0.01)
    seg, out = compress_chunk(np.arange(400), v, bound, segmenter=SEGMENTERS[segmenter], detector=DETECTORS[detector])
    assert seg["n"].sum() == 400 and inside(v, decode(seg, out, bound, 400), bound).all()


def test_skipping_outliers_makes_fewer_segments():
    rng = np.random.default_rng(4)
    v = 100 + np.cumsum(rng.normal(0, 0.1, 2000))
    v[::41] += 40
    bound = ErrorBound.rel(0.01)
    full, _ = compress_chunk(np.arange(2000), v, bound)
    none, _ = compress_chunk(np.arange(2000), v, bound, min_len=1, skip=False)
    assert 2 * len(full["pos"]) < len(none["pos"])


def test_truncated_slopes():
    assert bf16(0.1, -1) == 0.099609375 and bf16(0.1, 1) == 0.10009765625
    assert bf16(-0.1, 1) == -0.099609375 and bf16(-0.1, -1) == -0.10009765625
    for x in np.random.default_rng(1).normal(0, 1e3, 200):
        assert bf16(x, -1) <= x <= bf16(x, 1) and bf16(bf16(x, 1), -1) == bf16(x, 1)


def test_relative_quantizer_worked_value():
    b = ErrorBound.rel(0.01)
    q, ok = b.quantize(np.array([130.0]), np.array([100.0]))
    assert q.tolist() == [13] and ok.all() and abs(b.dequantize(q, np.array([100.0]))[0] - 129.5256) < 1e-3


def test_sawtooth_known_answer():
    k = np.arange(3000)
    seg, out = compress_chunk(k, 900 + (k % 1000) / 10, ErrorBound.rel(0.01))
    assert seg["pos"].tolist() == [0, 1000, 2000] and len(out["pos"]) == 0 and set(seg["b"]) == {0.10009765625}
