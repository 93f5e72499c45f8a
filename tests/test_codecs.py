import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from binstrata.functions import codecs


def cases():
    draw = np.random.default_rng(3)
    yield b""
    yield bytes(4096)
    yield b"\xff" * 4096
    yield b"\xaa" * 4096
    yield bytes(100) + b"\xff" * 900 + bytes(3)
    for p in (0.01, 0.5):
        yield np.packbits(draw.random(32_768) < p, bitorder="little").tobytes()
    yield np.packbits(draw.random(8 * 7) < 0.3, bitorder="little").tobytes()


@pytest.mark.parametrize("data", list(cases()))
def test_round_trips(data):
    assert codecs.wah_decode(codecs.wah_encode(data)) == data
    assert codecs.bytealign_decode(codecs.bytealign_encode(data)) == data
    assert codecs.unpack(codecs.pack(data)) == data
    assert codecs.wah_count(codecs.wah_encode(data)) == int(np.bitwise_count(np.frombuffer(data, dtype=np.uint8)).sum())
    assert codecs.wah_decode(codecs.wah_not(codecs.wah_encode(data))) == bytes(255 - b for b in data)


@settings(max_examples=60, deadline=None)
@given(st.integers(1, 300), st.randoms(use_true_random=False))
def test_operations_on_compressed_bits(size, draw):
    a, b = (bytes(draw.choice((0, 0, 255, 255, draw.randrange(256))) for _ in range(size)) for _ in range(2))
    for name in codecs.OPERATIONS:
        want = codecs.bits_operate(a, b, name)
        got = codecs.wah_operate(codecs.wah_encode(a), codecs.wah_encode(b), name)
        assert codecs.wah_decode(got) == want
        assert codecs.wah_count(got) == sum(x.bit_count() for x in want)


def test_run_length_codes_are_small_for_runs():
    sparse = bytes(4000) + b"\x01" + bytes(95)
    assert max(len(f(sparse)) for f in (codecs.wah_encode, codecs.bytealign_encode, codecs.pack)) < 40
    with pytest.raises(ValueError):
        codecs.wah_operate(codecs.wah_encode(b"\0"), codecs.wah_encode(b"\0\0"), "and")
