"""Bitmap indices: one bitvector for each bin, in bitmaps of 32,768 positions; and count matrices."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from binstrata.functions.expressions import bit_of, chunk_of


def build_index(rows: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Rows (bin, chunk, bits, ones) from rows with rid and bin; `by` names further keys, such as block.

    Bitmaps are merged in the map tasks; only one bitmap for each bin, chunk and task moves.
    """
    keys = [*(by or []), "bin"]
    return rows.groupBy(*keys, chunk_of(F.col("rid")).alias("chunk")).agg(F.bitmap_construct_agg(bit_of(F.col("rid"))).alias("bits"), F.count(F.lit(1)).alias("ones"))


def build_indices(rows: DataFrame, bins: dict[str, str]) -> DataFrame:
    """Stand-alone indices of several variables in one pass: column `variable` tells them apart.

    `bins` maps each variable to its column of bins.
    """
    pairs = F.array(*(F.struct(F.lit(v).alias("variable"), F.col(c).alias("bin")) for v, c in bins.items()))
    return build_index(rows.select("rid", F.inline(pairs)), by=["variable"])


def rollup_index(index: DataFrame, parent_of: DataFrame) -> DataFrame:
    """High-level bitvectors: the union of each group's low-level ones. `parent_of`: rows (bin, parent)."""
    # a catalog has as many rows as there are bins; the join decides by size how to run
    joined = index.join(parent_of.select("bin", "parent"), "bin")
    return joined.groupBy(F.col("parent").alias("bin"), "chunk").agg(F.bitmap_or_agg("bits").alias("bits"), F.sum("ones").alias("ones"))


def append_index(index: DataFrame, new: DataFrame) -> DataFrame:
    """The index with the bits of further rows (rid, bin): only chunks they touch are merged."""
    both = index.select("bin", "chunk", "bits").unionByName(build_index(new).select("bin", "chunk", "bits"))
    merged = both.groupBy("bin", "chunk").agg(F.bitmap_or_agg("bits").alias("bits"))
    return merged.withColumn("ones", F.bitmap_count("bits"))


def positions(index: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """Rows (keys, rid): the 1-bits, decoded. Bits are taken from bytes, lowest first."""
    keys = keys or ["bin"]
    byte = F.expr("cast(conv(hex(substring(bits, pos + 1, 1)), 16, 10) as int)")
    spread = index.select(*keys, "chunk", "bits", F.explode(F.sequence(F.lit(0), F.length("bits") - 1)).alias("pos")).withColumn("byte", byte).where("byte != 0")
    bits = spread.select(*keys, "chunk", "pos", "byte", F.explode(F.sequence(F.lit(0), F.lit(7))).alias("bit")).where(F.expr("(byte & shiftleft(1, bit)) != 0"))
    return bits.select(*keys, F.expr("(chunk - 1) * 32768 + pos * 8 + bit").alias("rid"))


def count_matrix(rows: DataFrame, value: str | None = None) -> DataFrame:
    """Rows (bin, sector, ones[, total, squares]): 1-bits of each bitvector in each sector."""
    aggs = [F.count(F.lit(1)).alias("ones")]
    if value:
        wide = F.col(value).cast("decimal(38,0)")
        aggs += [F.sum(wide).alias("total"), F.sum(wide * wide).cast("decimal(38,0)").alias("squares")]
    return rows.groupBy("bin", "sector").agg(*aggs)


def matrix_with_totals(rows: DataFrame) -> DataFrame:
    """The matrix with its first column: sector is null in the row that counts a whole bitvector."""
    return rows.rollup("bin", "sector").agg(F.count(F.lit(1)).alias("ones")).where("bin is not null")


def matrix_from_index(index: DataFrame, sector_chunks: int = 1) -> DataFrame:
    """The matrix from bitmaps alone, where sectors are runs of whole chunks."""
    return index.groupBy("bin", F.expr(f"cast((chunk - 1) div {sector_chunks} as int)").alias("sector")).agg(F.sum(F.bitmap_count("bits")).alias("ones"))


def totals(matrix: DataFrame) -> DataFrame:
    return matrix.groupBy("bin").agg(F.sum("ones").alias("ones"))


def matrix_wide(matrix: DataFrame, sectors: int) -> DataFrame:
    """One row a bitvector, one column a sector; for display, so with few sectors."""
    wide = matrix.groupBy("bin").pivot("sector", list(range(sectors))).agg(F.sum("ones"))
    return wide.select("bin", *(F.coalesce(F.col(str(s)), F.lit(0)).alias(f"c{s}") for s in range(sectors)))


def coarse_matrix(matrix: DataFrame, parent_of: DataFrame) -> DataFrame:
    """The matrix of the high-level bins."""
    sums = [F.sum(c).cast(t).alias(c) for c, t in matrix.dtypes if c not in ("bin", "sector")]
    return matrix.join(parent_of.select("bin", "parent"), "bin").groupBy(F.col("parent").alias("bin"), "sector").agg(*sums)


def verify_index(index: DataFrame, n: int) -> DataFrame:
    """One row: ones add up to n, and the union of all bitvectors has n bits (so each row is in one)."""
    whole = index.groupBy("chunk").agg(F.bitmap_or_agg("bits").alias("bits"), F.sum("ones").alias("ones"))
    sums = whole.agg(F.coalesce(F.sum("ones"), F.lit(0)).alias("ones"), F.coalesce(F.sum(F.bitmap_count("bits")), F.lit(0)).alias("covered"))
    return sums.select("ones", "covered", ((F.col("ones") == n) & (F.col("covered") == n)).alias("sound"))


def build_manifest(rows: DataFrame, dims: list[str], block: str = "block") -> DataFrame:
    """Rows (block, rows, first_rid, last_rid, <dim>_min, <dim>_max): what each block spans."""
    bounds = [f(d).alias(f"{d}_{n}") for d in dims for f, n in ((F.min, "min"), (F.max, "max"))]
    return rows.groupBy(block).agg(F.count(F.lit(1)).alias("rows"), F.min("rid").alias("first_rid"), F.max("rid").alias("last_rid"), *bounds)


def raw_index_bits(n: int, m: int) -> int:
    """Size in bits of an index of m uncompressed bitvectors."""
    return n * m


def loaded_sizes(index: DataFrame) -> DataFrame:
    """One row: bitmaps, ones and plain bytes of an index."""
    return index.agg(F.count(F.lit(1)).alias("bitmaps"), F.sum("ones").alias("ones"), F.sum(F.length("bits")).alias("bytes"))
