"""Column expressions shared by the operators; all integer, so every engine agrees on them."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

NULL_BIN, NAN_BIN = -1, -2
#: Positions in a bitmap of Spark's bitmap functions.
CHUNK = 32_768


def cents(column: Column | str, scale: int = 100) -> Column:
    """A decimal amount as a whole number of its smallest units."""
    column = F.col(column) if isinstance(column, str) else column
    return F.round(column * scale).cast("long")


def div(a: Column, b: Column | int) -> Column:
    """Whole-number quotient, towards zero."""
    return F.call_function("div", a, b if isinstance(b, Column) else F.lit(b).cast("long"))


def order_key(rid: Column, seed: int | str, kind: str = "md5") -> Column:
    """A random order that depends on seed and row alone, not on partitions or retries.

    `md5` gives text that other engines can repeat; `xxhash64` is the fast form.
    """
    if kind == "md5":
        return F.md5(F.concat(F.lit(f"{seed}:"), rid.cast("string")).cast("binary"))
    return F.xxhash64(F.lit(str(seed)), rid)


def unit_hash(rid: Column, seed: int | str, buckets: int = 1 << 30) -> Column:
    """A number below `buckets` from the fast key, for Bernoulli draws and thresholds."""
    return F.pmod(F.xxhash64(F.lit(str(seed)), rid), F.lit(buckets))


def interval_bin(value: Column, lo: int, hi: int, bins: int) -> Column:
    """Equal-interval bin of a whole number in [lo, hi]; values outside go to the end bins."""
    inside = F.least(F.greatest(value, F.lit(lo)), F.lit(hi)) - lo
    return F.when(value.isNull(), NULL_BIN).otherwise(div(inside * bins, hi - lo + 1)).cast("int")


def real_bin(value: Column, lo: float, hi: float, bins: int) -> Column:
    """Equal-interval bin of a double; null and NaN have bins of their own, infinities the end bins."""
    width = (hi - lo) / bins
    inside = F.greatest(F.lit(0), F.least(F.lit(bins - 1), F.floor((value - lo) / width)))
    whole = F.when(value == float("inf"), bins - 1).when(value == float("-inf"), 0).otherwise(inside) if width > 0 else F.lit(0)
    return F.when(value.isNull(), NULL_BIN).when(F.isnan(value), NAN_BIN).otherwise(whole).cast("int")


def edge_bin(value: Column, edges: list) -> Column:
    """Bin by explicit ascending edges: bin i holds edges[i] <= value < edges[i+1], the last its upper edge too.

    A binary search as an expression of depth log2(bins); no join. Outside: the end bins.
    """
    if sorted(edges) != list(edges) or len(edges) < 2:
        raise ValueError("edges must ascend and be at least two")

    def search(low: int, high: int) -> Column:
        if low == high:
            return F.lit(low)
        middle = (low + high + 1) // 2
        return F.when(value < edges[middle], search(low, middle - 1)).otherwise(search(middle, high))

    return F.when(value.isNull(), NULL_BIN).otherwise(search(0, len(edges) - 2)).cast("int")


def sector_by_number(rid: Column, n: int, sectors: int) -> Column:
    """`sectors` runs of positions of as equal a length as possible."""
    return div(rid * sectors, max(n, 1)).cast("int")


def sector_by_size(rid: Column, size: int = CHUNK) -> Column:
    return div(rid, size).cast("int")


def sector_by_grid(dims: list[tuple[Column, int, int, int]]) -> Column:
    """Block of a grid over dimensions given as (column, lo, hi, parts), numbered row by row."""
    number = F.lit(0)
    for column, lo, hi, parts in dims:
        number = number * parts + interval_bin(column, lo, hi, parts)
    return number.cast("int")


def chunk_of(rid: Column) -> Column:
    """Number of the bitmap that holds a position, from 1."""
    return F.bitmap_bucket_number(rid + 1)


def bit_of(rid: Column) -> Column:
    return F.bitmap_bit_position(rid + 1)


def mixed_radix(bins: list[tuple[Column, int]]) -> Column:
    """One code for the bins of several attributes; negative (null) bins get codes of their own."""
    code = F.lit(0).cast("long")
    for column, count in bins:
        code = code * (count + 2) + column + 2
    return code
