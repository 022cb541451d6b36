import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from blockdex.functions import codes, formulas


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 1 << 40), max_size=60))
def test_codes_round_trip(values):
    data, bits = codes.gamma_encode(np.array(values, np.int64))
    assert len(data) == -(-bits // 8)
    assert codes.gamma_decode(data, bits, len(values)).tolist() == values
    assert codes.vbyte_decode(codes.vbyte_encode(np.array(values, np.int64))).tolist() == values
    small = [1 + v % 500 for v in values]
    data, bits = codes.rice_encode(np.array(small), 3)
    assert codes.rice_decode(data, bits, 3).tolist() == small


def test_gamma_starts_at_one():
    with pytest.raises(ValueError):
        codes.gamma_encode(np.array([0]))


def test_worked_examples():
    assert formulas.disk_cost("merge", 51200, 20480, 50, 0.005, 1024)["transfer_s"] == 3072
    assert formulas.disk_cost("inplace", 51200, 20480, 50, 0.005, 1024, 2000)["total_s"] == pytest.approx(1633.6)
    assert formulas.flush_gain(11, 0.1, 0.5) == pytest.approx(3.094, abs=1e-3)
    assert formulas.flush_gain_bound(11, 0.1) == pytest.approx(2.881, abs=1e-3)
    assert formulas.max_vocabulary(64) == pytest.approx(6.074e9, rel=1e-3)
    assert formulas.two_level_speedup(1000, 128, 4) == pytest.approx(1.81, abs=0.01)
    assert formulas.two_level_speedup(10000, 128, 4) == pytest.approx(1.98, abs=0.01)
    assert formulas.plan_sample(1e10, 2000) <= 512
    assert formulas.failure_bound(1e10, 2000, 1.5, 512, "exact") <= formulas.failure_bound(1e10, 2000, 1.5, 512) <= formulas.failure_bound(1e10, 2000, 1.5, 512, "finite")
    assert formulas.rebuild_count(1.0) == 1
    assert formulas.seek_ms(1000) == 5.2
    with pytest.raises(ValueError):
        formulas.sample_exponent(1.0)


def test_huffman_is_optimal_on_a_known_case():
    assert codes.huffman_bits(np.array([5, 9, 12, 13, 16, 45])) == 224
    assert codes.huffman_bits(np.array([7])) == 7


def test_hashes_made_together_are_those_of_hashlib():
    from hashlib import md5

    from blockdex.functions.md5 import Places, ids60

    one = lambda text: int(md5(text.encode()).hexdigest()[:15], 16)
    names = ["", "a", "été" * 5, "x" * 55, "y" * 56, "ü" * 40, *(f"w{i * i}" for i in range(9000))]
    assert ids60(names).tolist() == [one(x) for x in names] and ids60([]).tolist() == []
    for doc in ("7", "-12", str(-(1 << 63))):
        pos = np.arange(100, 1000)
        places = Places(np.tile(np.frombuffer(doc.encode(), np.uint8), (len(pos), 1)), pos, 3)
        for seed in (0, 7, 12, 123456, -5):
            assert places.heads(seed).tolist() == [one(f"{seed}/{doc}/{p}") for p in pos.tolist()]
