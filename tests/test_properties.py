import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from slabwave.functions import codec
from slabwave.functions.codec import CodecSpec
from slabwave.plans import slicing


@settings(deadline=None)
@given(st.lists(st.floats(-3.875, 3.875, width=32), min_size=1, max_size=50), st.sampled_from([15, 23]), st.sampled_from(["truncate", "nearest"]))
def test_coding_is_stable_and_bounded(values, bits, rounding):
    spec = CodecSpec(bits, 2, rounding)
    v = np.array(values, np.float32)
    q = codec.quantise_array(v, spec)
    assert np.array_equal(codec.quantise_array(q, spec), q)
    assert (np.abs(q.astype(float) - v) <= codec.error_bound(spec)[0]).all()
    assert np.array_equal(codec.unpack(codec.pack(v, spec), spec), q)


@given(st.integers(1, 3000), st.integers(1, 5000), st.integers(1, 40), st.sampled_from([0.5, 0.75, 1.0]), st.integers(10_000, 10_000_000))
def test_plans_cover_and_fit(height, width, t, ratio, memory):
    if slicing.max_rows(width, t, ratio, memory) < 1:
        return
    p = slicing.plan_slabs(height, width, t, ratio, memory)
    sizes = np.diff(p.bounds)
    assert p.bounds[0] == 0 and p.bounds[-1] == height and sizes.min() >= 1 and sizes.max() - sizes.min() <= 1
    assert slicing.fits(width, int(sizes.max()), t, ratio, memory)


@given(st.integers(50, 3000), st.integers(1, 12), st.integers(1, 6), st.sampled_from([8, 64]), st.integers(200_000, 5_000_000))
def test_tiles_cover_and_fit(height, chunks, t, chunk, memory):
    width = chunks * chunk - chunk // 3
    try:
        p = slicing.plan_tiles(height, width, t, 0.75, memory, chunk)
    except ValueError:
        return
    xs = p.x_bounds
    assert xs[0] == 0 and xs[-1] == width and all(x % chunk == 0 for x in xs[:-1]) and all(a < b for a, b in zip(xs, xs[1:], strict=False))
    tall = max(np.diff(p.slabs.bounds))
    wide = max(np.diff(xs))
    assert 40 * 0.75 * (tall + 4 * t) * (wide + 4 * t) <= memory or tall == 1


@given(st.floats(1e-30, 1e30))
def test_exponent_is_the_least(x):
    n = int(np.floor(np.log2(x))) + 1
    n = n - 1 if x < 2.0 ** (n - 1) else n + 1 if x >= 2.0**n else n
    assert 2.0 ** (n - 1) <= x < 2.0**n
