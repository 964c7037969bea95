"""The run codec against its definition."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from basketlab import codec


def by_the_book(bits, w0, w1):
    """The encoding rule, bit by bit, as text."""
    runs, k, symbol = [], 0, 1
    while k < len(bits) or not runs:
        n = 0
        while k < len(bits) and bits[k] == symbol:
            n, k = n + 1, k + 1
        runs.append((symbol, n))
        symbol = 1 - symbol
    out = ""
    for s, n in runs:
        w = w1 if s else w0
        out += "1" * (n // w) + "0"
        if w > 1:
            out += format(n % w, f"0{w.bit_length() - 1}b")
    return out


CASES = [([], 0), ([], 1), ([0], 1), ([], 700), (list(range(300)), 300), ([0], 600), ([599], 600), ([256], 600), ([512], 1024), (list(range(0, 64, 2)), 64)]


@pytest.mark.parametrize("w0,w1", [(256, 1), (1, 1), (16, 2), (2, 256)])
@pytest.mark.parametrize("ones,n", CASES)
def test_round_trip_and_form(ones, n, w0, w1):
    offs = np.array(ones, np.int64)
    raw = codec.encode(offs, n, w0, w1)
    bits = np.zeros(n, int)
    bits[ones] = 1
    text = by_the_book(bits.tolist(), w0, w1)
    assert "".join(f"{b:08b}" for b in raw)[: len(text)] == text
    assert codec.encoded_bits(offs, n, w0, w1) == len(text)
    assert codec.decode(raw, n, w0, w1).tolist() == ones
    assert codec.rle_decode(codec.rle_encode(offs, n)).tolist() == ones


@settings(max_examples=60, deadline=None)
@given(st.sets(st.integers(0, 2999)), st.integers(3000, 5000), st.sampled_from([1, 8, 256]), st.sampled_from([1, 4]))
def test_random_vectors(ones, n, w0, w1):
    offs = np.array(sorted(ones), np.int64)
    assert codec.decode(codec.encode(offs, n, w0, w1), n, w0, w1).tolist() == offs.tolist()


def test_isolated_ones_double_the_list():
    offs = np.arange(1, 2000, 2)
    assert codec.size_of("rle", len(offs), 2000, offs=offs) >= 2 * codec.size_of("list", len(offs), 2000) - 8


@pytest.mark.parametrize("minsup", [0.0025, 0.01, 0.05])
def test_bound_of_frequent_vectors(minsup):
    r = np.random.default_rng(1)
    n = 100_000
    offs = np.sort(r.choice(n, int(minsup * n), replace=False))
    bits = codec.encoded_bits(offs, n)
    assert bits <= codec.frequent_bound(minsup) * len(offs) + 10
    assert bits < 16 * len(offs)


def test_weight_choice_beats_the_default_on_dense_vectors():
    offs = np.arange(0, 10_000, 10)
    w = codec.choose_weight(10)
    assert codec.encoded_bits(offs, 10_000, w) < codec.encoded_bits(offs, 10_000, 256)


def test_weights_are_powers_of_two():
    with pytest.raises(ValueError):
        codec.encode(np.array([1]), 4, 3, 1)
