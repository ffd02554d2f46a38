import numpy as np
import pytest

from docsim.functions.fingerprint import MODULUS_LOW, affine_family, fingerprints, mix64, poly_table, rehash, rolled_windows, table_windows


def long_division(window: bytes) -> int:
    value = int.from_bytes(window, "big")
    modulus = (1 << 64) | MODULUS_LOW
    while value.bit_length() > 64:
        value ^= modulus << (value.bit_length() - 65)
    return value


def gcd(a: int, b: int) -> int:
    while b:
        while a.bit_length() >= b.bit_length() and a:
            a ^= b << (a.bit_length() - b.bit_length())
        a, b = b, a
    return a


def test_modulus_is_irreducible():
    modulus, x = (1 << 64) | MODULUS_LOW, 2

    def square(v):
        out = sum(((v >> i) & 1) << (2 * i) for i in range(64))
        while out.bit_length() > 64:
            out ^= modulus << (out.bit_length() - 65)
        return out

    v = x
    for i in range(1, 65):
        v = square(v)
        if i == 32:  # 64 has the one prime factor 2
            assert gcd(modulus, v ^ x) == 1
    assert v == x


@pytest.mark.parametrize("width", [1, 5, 8, 20, 100])
def test_table_equals_long_division(width):
    raw = np.random.default_rng(width).integers(0, 256, 150, dtype=np.uint8)
    got = table_windows(raw, poly_table(width))
    assert got.tolist() == [long_division(raw[i : i + width].tobytes()) for i in range(150 - width + 1)]


def test_equal_windows_anywhere_have_equal_values():
    raw = np.frombuffer(b"abcdefghij" * 5, np.uint8)
    for kind in ("poly", "roll"):
        fp = fingerprints(raw, 10, kind)
        assert len(fp) == 41 and len(set(fp.tolist())) == 10 and (fp >= 0).all()


def test_rehash_and_mixer_are_one_to_one():
    x = np.arange(100_000, dtype=np.int64)
    assert len(np.unique(rehash(x))) == len(x) and (rehash(x) >= 0).all()
    assert len(np.unique(mix64(x.view(np.uint64)))) == len(x)


def test_short_and_bad_input():
    assert len(rolled_windows(np.zeros(3, np.uint8), 4)) == 0
    with pytest.raises(ValueError):
        fingerprints(np.zeros(3, np.uint8), 0)
    a, b = affine_family(100)
    assert len(set(a.tolist())) == 100 and (a > 0).all() and (b >= 0).all()
