import itertools

import pytest
from hypothesis import given
from hypothesis import strategies as st

from lexigram.functions import codes


def test_gap_list():
    assert codes.to_gaps([4, 5, 9, 11, 12, 17]) == [4, 1, 4, 2, 1, 5]
    assert codes.from_gaps([4, 1, 4, 2, 1, 5]) == [4, 5, 9, 11, 12, 17]


def test_bucket_vector():
    v = codes.VectorCode(lambda: iter((9, 27, 81)))
    assert [v.encode(x) for x in range(1, 8)] == ["1" + format(x - 1, "03b") for x in range(1, 8)]
    assert (v.encode(8), v.encode(9)) == ("11110", "11111")
    assert [len(v.encode(x)) for x in range(1, 37)] == [4] * 7 + [5] * 2 + [6] * 5 + [7] * 22
    assert v.encode(15) == "01" + "01010" and v.encode(36) == "01" + "11111"
    with pytest.raises(ValueError):
        v.encode(9 + 27 + 81 + 1)


@pytest.mark.parametrize("selector", ["unary", "gamma", "delta"])
def test_vector_round_trip(selector):
    v = codes.VectorCode(lambda: (5 * 2**k for k in itertools.count()), selector)
    text = "".join(v.encode(x) for x in range(1, 300))
    at, out = 0, []
    for _ in range(1, 300):
        x, at = v.decode(text, at)
        out.append(x)
    assert out == list(range(1, 300)) and at == len(text)


def test_gamma_is_a_vector_code_and_delta_crosses():
    powers = codes.VectorCode(lambda: (2**k for k in itertools.count()))
    assert all(codes.gamma(x) == powers.encode(x) for x in range(1, 2000))
    assert {x for x in range(1, 5000) if len(codes.delta(x)) > len(codes.gamma(x))} == {2, 3, 8, 9, 10, 11, 12, 13, 14, 15}


def test_special_parameters():
    gaps = list(range(1, 60))
    assert codes.encode(gaps, "doubling", 1) == codes.encode(gaps, "gamma")
    assert codes.encode([1, 2, 5], "uniform", 1) == (bytes([0b10100001]), 8)


@given(st.lists(st.integers(1, 5000), max_size=60), st.integers(1, 300), st.sampled_from(codes.CODES))
def test_entry_round_trip(gaps, b, code):
    width = 13
    payload, bits = codes.encode(gaps, code, b, width)
    assert codes.decode(payload, code, len(gaps), b, width) == gaps
    assert len(payload) == -(-bits // 8)


def test_lengths_match_the_codec(spark):
    from pyspark.sql import functions as F

    x, b = F.col("id"), F.lit(7).cast("long")
    rows = spark.range(1, 2000).select("id", codes.bits_gamma(x), codes.bits_delta(x), codes.bits_uniform(x, b), codes.bits_doubling(x, b)).collect()
    for r in rows:
        assert [r[1], r[2], r[3], r[4]] == [codes.encode([r.id], c, 7)[1] for c in ("gamma", "delta", "uniform", "doubling")]


@given(st.lists(st.lists(st.integers(1, 60_000), min_size=1, max_size=120), min_size=1, max_size=6), st.integers(1, 3000), st.sampled_from(codes.CODES))
def test_whole_lists_have_the_codec_of_single_numbers(lists, b, code):
    import numpy as np

    width = 16
    payload, offsets, bits = codes.encode_lists(np.array([x for v in lists for x in v]), np.array([len(v) for v in lists]), code, np.full(len(lists), b), width)
    for v, lo, hi, n in zip(lists, offsets[:-1], offsets[1:], bits, strict=True):
        assert (payload[lo:hi].tobytes(), n) == codes.encode(v, code, b, width)
        assert codes.decode_array(payload[lo:hi].tobytes(), code, len(v), b, width).tolist() == v
