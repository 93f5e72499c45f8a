"""Compressed bitvectors: word-aligned and byte-aligned run lengths, hybrid containers, and operations on them.

All functions take and give bytes of one bitmap (lowest bit first), in numpy; the pandas
UDFs at the end apply them to columns in Arrow batches.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Payload bits of a word, flag of a fill word, flag of a fill of ones.
PAYLOAD, FILL, ONES = 31, 1 << 31, 1 << 30
FULL = (1 << PAYLOAD) - 1


def _bits(data: bytes) -> np.ndarray:
    return np.unpackbits(np.frombuffer(data, dtype=np.uint8), bitorder="little")


def _runs(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and length of each run of equal values."""
    if not len(values):
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    starts = np.concatenate([[0], np.flatnonzero(values[1:] != values[:-1]) + 1])
    return starts, np.diff(np.concatenate([starts, [len(values)]]))


def wah_words(data: bytes) -> np.ndarray:
    """Words of the word-aligned code: literals of 31 bits and fills of equal groups."""
    bits = _bits(data)
    groups = -(-len(bits) // PAYLOAD)
    padded = np.zeros(groups * PAYLOAD, dtype=np.uint64)
    padded[: len(bits)] = bits
    literal = (padded.reshape(groups, PAYLOAD) << np.arange(PAYLOAD, dtype=np.uint64)).sum(axis=1, dtype=np.uint64)
    # groups that are neither empty nor full never join a run
    kind = np.where(literal == 0, -1, np.where(literal == FULL, -2, np.arange(groups)))
    starts, lengths = _runs(kind)
    fill = kind[starts] < 0
    return np.where(fill, FILL | np.where(kind[starts] == -2, ONES, 0) | lengths, literal[starts].astype(np.int64)).astype(np.uint32)


def wah_encode(data: bytes) -> bytes:
    return len(data).to_bytes(4, "little") + wah_words(data).astype("<u4").tobytes()


def _groups(words: np.ndarray) -> np.ndarray:
    fill = (words & FILL) != 0
    value = np.where(fill, np.where((words & ONES) != 0, FULL, 0), words & FULL)
    return np.repeat(value, np.where(fill, words & (ONES - 1), 1))


def wah_decode(code: bytes) -> bytes:
    size = int.from_bytes(code[:4], "little")
    groups = _groups(np.frombuffer(code[4:], dtype="<u4").astype(np.int64))
    bits = (groups[:, None] >> np.arange(PAYLOAD)) & 1
    return np.packbits(bits.ravel()[: size * 8].astype(np.uint8), bitorder="little").tobytes()


def _aligned(a: bytes, b: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Two codes as runs over common cuts: values of either and lengths, without unpacking fills."""
    sides = []
    for code in (a, b):
        words = np.frombuffer(code[4:], dtype="<u4").astype(np.int64)
        fill = (words & FILL) != 0
        sides.append((np.where(fill, np.where((words & ONES) != 0, FULL, 0), words & FULL), np.cumsum(np.where(fill, words & (ONES - 1), 1))))
    cuts = np.union1d(sides[0][1], sides[1][1])
    values = [v[np.searchsorted(ends, cuts, side="left")] for v, ends in sides]
    return values[0], values[1], np.diff(np.concatenate([[0], cuts]))


OPERATIONS = {"and": lambda x, y: x & y, "or": lambda x, y: x | y, "xor": lambda x, y: x ^ y, "andnot": lambda x, y: x & ~y & FULL}


def wah_operate(a: bytes, b: bytes, operation: str) -> bytes:
    """AND, OR, XOR or ANDNOT on word-aligned codes of bitmaps of one length."""
    if a[:4] != b[:4]:
        raise ValueError("bitmaps differ in length")
    x, y, lengths = _aligned(a, b)
    values = OPERATIONS[operation](x, y)
    kind = np.where(values == 0, -1, np.where(values == FULL, -2, np.arange(len(values))))
    starts, _ = _runs(kind)
    ends = np.concatenate([starts[1:], [len(kind)]]) if len(starts) else starts
    upto = np.concatenate([[0], np.cumsum(lengths)])
    fill = kind[starts] < 0
    words = np.where(fill, FILL | np.where(kind[starts] == -2, ONES, 0) | (upto[ends] - upto[starts]), values[starts])
    return a[:4] + words.astype("<u4").tobytes()


def wah_count(code: bytes) -> int:
    words = np.frombuffer(code[4:], dtype="<u4").astype(np.int64)
    fill = (words & FILL) != 0
    full = np.where((words & ONES) != 0, (words & (ONES - 1)) * PAYLOAD, 0)
    return int(np.where(fill, full, np.bitwise_count(words & FULL)).sum())


def wah_not(code: bytes) -> bytes:
    """Complement; bits beyond the length stay 0."""
    data = np.frombuffer(wah_decode(code), dtype=np.uint8)
    return wah_encode((~data).tobytes())


def bytealign_encode(data: bytes) -> bytes:
    """Byte-aligned code: blocks of a gap of equal bytes (0 or 255) and a tail of literal ones.

    A block is a header (bit 7: value of the gap; bits 4-6: literals that follow, up to 7;
    bits 0-3: bytes of the gap's length that follow, up to 4), the length, and the literals.
    """
    raw = np.frombuffer(data, dtype=np.uint8)
    kind = np.where(raw == 0, -1, np.where(raw == 255, -2, np.arange(len(raw))))
    starts, lengths = _runs(kind)
    out = bytearray(len(data).to_bytes(4, "little"))
    i = 0
    while i < len(starts):
        gap, value = 0, 0
        if kind[starts[i]] < 0:
            gap, value = int(lengths[i]), int(kind[starts[i]] == -2)
            i += 1
        first = i
        while i < len(starts) and kind[starts[i]] >= 0 and i - first < 7:
            i += 1
        width = (gap.bit_length() + 7) // 8
        out.append(value << 7 | (i - first) << 4 | width)
        out += gap.to_bytes(width, "little") + raw[starts[first:i]].tobytes()
    return bytes(out)


def bytealign_decode(code: bytes) -> bytes:
    out, at = bytearray(), 4
    while at < len(code):
        head = code[at]
        width, tail = head & 15, head >> 4 & 7
        gap = int.from_bytes(code[at + 1 : at + 1 + width], "little")
        out += (b"\xff" if head >> 7 else b"\0") * gap + code[at + 1 + width : at + 1 + width + tail]
        at += 1 + width + tail
    return bytes(out)


def pack(data: bytes) -> bytes:
    """The smallest of three containers: sorted 16-bit offsets (A), runs (R) or the bitmap (B)."""
    bits = _bits(data)
    if len(bits) > 1 << 16:
        raise ValueError("a container holds up to 65,536 bits")
    at = np.flatnonzero(bits)
    starts, lengths = _spans(at)
    choices = [b"A" + at.astype("<u2").tobytes(), b"R" + np.stack([starts, lengths - 1], axis=1).astype("<u2").tobytes(), b"B" + data]
    return len(data).to_bytes(4, "little") + min(choices, key=len)


def _spans(at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Runs of consecutive positions: first position and length."""
    if not len(at):
        return at, at
    breaks = np.flatnonzero(np.diff(at) != 1) + 1
    first = np.concatenate([[0], breaks])
    return at[first], np.diff(np.concatenate([first, [len(at)]]))


def unpack(code: bytes) -> bytes:
    size, kind, body = int.from_bytes(code[:4], "little"), code[4:5], code[5:]
    if kind == b"B":
        return body
    bits = np.zeros(size * 8, dtype=np.uint8)
    numbers = np.frombuffer(body, dtype="<u2").astype(np.int64)
    if kind == b"A":
        bits[numbers] = 1
    else:
        for start, length in numbers.reshape(-1, 2):
            bits[start : start + length + 1] = 1
    return np.packbits(bits, bitorder="little").tobytes()


def bits_operate(a: bytes, b: bytes, operation: str) -> bytes:
    """The same operations on plain bitmaps; the shorter is filled with zeros."""
    size = max(len(a), len(b))
    x, y = (np.frombuffer(v.ljust(size, b"\0"), dtype=np.uint8) for v in (a, b))
    return {"and": x & y, "or": x | y, "xor": x ^ y, "andnot": x & ~y}[operation].tobytes()


def column_function(function, returns: str = "binary"):
    """A function of bytes as a pandas UDF; nulls stay null."""

    @F.pandas_udf(returns)
    def apply(values: pd.Series) -> pd.Series:
        return values.map(lambda v: None if v is None else function(bytes(v)))

    return apply


def pair_function(operation: str):
    """A bit operation on two columns of plain bitmaps; a missing bitmap is empty."""

    @F.pandas_udf("binary")
    def apply(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([bits_operate(bytes(x) if x is not None else b"", bytes(y) if y is not None else b"", operation) for x, y in zip(a, b, strict=True)])

    return apply


@F.pandas_udf(T.BinaryType())
def bits_or(values: pd.Series) -> bytes:
    """The union of a group's bitmaps as a grouped aggregate: a reference for `bitmap_or_agg`."""
    out = b""
    for v in values:
        if v is not None:
            out = bits_operate(out, bytes(v), "or")
    return out
