import numpy as np
import pytest

from segstore.baselines.codecs import BOUNDED, LOSSLESS, byteplane_decode, byteplane_encode, byteplane_filter, byteplane_sum, delta2_decode, delta2_encode, simple8b_decode, simple8b_encode, unvarint, unzigzag, varint, zigzag
from segstore.functions.bounds import ErrorBound

RNG = np.random.default_rng(5)
RUNS = {"empty": np.empty(0), "one": np.array([5.25]), "flat": np.full(300, 3.0), "cents": np.round(RNG.uniform(0.01, 490, 300), 2), "walk": 50 + np.cumsum(RNG.normal(0, 0.1, 500)), "signed": RNG.normal(0, 1, 129)}


@pytest.mark.parametrize("name", list(LOSSLESS))
@pytest.mark.parametrize("run", list(RUNS))
def test_lossless(name, run):
    enc, dec = LOSSLESS[name]
    assert np.array_equal(dec(enc(RUNS[run])), RUNS[run])


@pytest.mark.parametrize("name", list(BOUNDED))
@pytest.mark.parametrize("run", list(RUNS))
@pytest.mark.parametrize("bound", [ErrorBound.abs(0.05), ErrorBound.rel(0.01)])
def test_bounded(name, run, bound):
    enc, dec = BOUNDED[name]
    v = RUNS[run]
    w = dec(enc(v, bound))
    lo, hi = bound.range_of(v)
    assert len(w) == len(v) and ((w >= lo - 1e-9) & (w <= hi + 1e-9)).all()


def test_planes_answer_without_decoding():
    data = byteplane_encode(RUNS["cents"], ErrorBound.abs(0.005))
    back = byteplane_decode(data)
    mask = byteplane_filter(data, 100.0)
    low, step = np.frombuffer(data, np.float64, 2, 4)
    assert np.array_equal(mask, np.rint((back - low) / step) > np.floor((100.0 - low) / step))
    assert np.isclose(byteplane_sum(data, mask), back[mask].sum())


def test_integers():
    x = RNG.integers(-(2**40), 2**40, 200)
    assert np.array_equal(unzigzag(zigzag(x)), x) and unvarint(varint(zigzag(x))) == zigzag(x).tolist()
    u = RNG.integers(0, 2**20, 500).tolist() + [0] * 300
    assert simple8b_decode(simple8b_encode(u)) == u
    t = np.cumsum(RNG.integers(1, 1000, 700))
    assert np.array_equal(delta2_decode(delta2_encode(t)), t)
    assert zigzag(np.array([7, -1, 64])).tolist() == [14, 1, 128] and len(varint([14])) == 1 and len(varint([128])) == 2


@pytest.mark.parametrize("name", list(BOUNDED))
@pytest.mark.parametrize("low", [0.0, -400.0])
def test_zeros_come_back_under_a_relative_bound(name, low):
    enc, dec = BOUNDED[name]
    v = np.round(np.random.default_rng(6).uniform(low, 490, 300), 2)
    v[[0, 7, 130, 131, 299]] = 0.0
    w, bound = dec(enc(v, ErrorBound.rel(0.01))), ErrorBound.rel(0.01)
    lo, hi = bound.range_of(v)
    assert (w[v == 0] == 0).all() and ((w >= lo - 1e-9) & (w <= hi + 1e-9)).all()
