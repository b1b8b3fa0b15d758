import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from foldtrace.functions import codecs

VALUES = st.lists(st.one_of(st.just(0.0), st.floats(-1e9, 1e9, allow_nan=False), st.floats(1e-9, 1e-3)), max_size=80)


@settings(max_examples=120, deadline=None)
@given(VALUES, st.sampled_from([0.5, 0.1, 0.001]))
def test_predictive_is_within_its_relative_bound(v, rel):
    v = np.array(v)
    back = codecs.predictive_decode(codecs.predictive_encode(v, rel), len(v))
    assert np.all(np.abs(back - v) <= rel * np.abs(v) * (1 + 1e-9))
    assert np.all(np.signbit(back) == np.signbit(v))


@settings(max_examples=120, deadline=None)
@given(VALUES, st.sampled_from([10.0, 0.01, 1e-6]))
def test_block_is_within_its_absolute_bound(v, tol):
    v = np.array(v)
    back = codecs.block_decode(codecs.block_encode(v, tol), len(v))
    assert np.all(np.abs(back - v) <= tol * (1 + 1e-9))


def test_not_finite_values_are_kept():
    v = np.array([1.0, np.inf, -np.inf, 2.0, np.nan])
    for enc, dec, p in ((codecs.predictive_encode, codecs.predictive_decode, 0.1), (codecs.block_encode, codecs.block_decode, 0.1)):
        back = dec(enc(v, p), len(v))
        assert np.array_equal(back[[1, 2, 4]], v[[1, 2, 4]], equal_nan=True)


def test_lossless():
    v = np.random.default_rng(1).normal(size=1000)
    assert np.array_equal(codecs.lossless_decode(codecs.lossless_encode(v), 1000), v)


@pytest.mark.parametrize("counts", [{1: 5}, {1: 5, 2: 5}, {1: 100, 2: 10, 3: 10, 4: 1}])
def test_huffman_lengths_fit_a_prefix_code(counts):
    lengths = codecs.huffman_lengths(counts)
    assert sum(2.0**-n for n in lengths.values()) <= 1
    assert all(lengths[a] <= lengths[b] for a in counts for b in counts if counts[a] > counts[b])
