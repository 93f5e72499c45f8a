"""Nested samples: each level is a sample of the one before; one rank serves them all."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from binstrata.functions.expressions import bit_of, chunk_of, order_key
from binstrata.operators.quota import cell_quotas


def level_quotas(matrix: DataFrame, ratios: list[tuple[int, int]], seed: int | str = 0) -> DataFrame:
    """Rows (bin, sector, q1, q2, ...): rows of each cell at each level, each from the level before."""
    now, out = matrix.select("bin", "sector", "ones"), matrix.select("bin", "sector")
    for level, (num, den) in enumerate(ratios, 1):
        taken = cell_quotas(now, num, den, seed=f"{seed}/{level}").select("bin", "sector", F.col("quota").alias(f"q{level}"))
        out = out.join(taken, ["bin", "sector"])
        now = taken.select("bin", "sector", F.col(f"q{level}").alias("ones"))
    return out


def build_levels(rows: DataFrame, matrix: DataFrame, ratios: list[tuple[int, int]], seed: int | str = 0) -> DataFrame:
    """`rows` with deepest_level: 0 for rows in no sample, i for rows in the samples 1..i."""
    quotas = level_quotas(matrix, ratios, seed)
    ranked = rows.withColumn("_n", F.row_number().over(Window.partitionBy("bin", "sector").orderBy(order_key(F.col("rid"), seed), "rid")))
    joined = ranked.join(quotas, ["bin", "sector"])
    depth = sum((F.when(F.col("_n") <= F.col(f"q{i}"), 1).otherwise(0) for i in range(1, len(ratios) + 1)), F.lit(0))
    return joined.withColumn("deepest_level", depth.cast("tinyint")).drop("_n", *(f"q{i}" for i in range(1, len(ratios) + 1)))


def at_level(levels: DataFrame, level: int) -> DataFrame:
    return levels.where(F.col("deepest_level") >= level)


def level_bitset(levels: DataFrame, level: int) -> DataFrame:
    """Rows (chunk, bits): the union over bins of a level's sampled bits."""
    return at_level(levels, level).groupBy(chunk_of(F.col("rid")).alias("chunk")).agg(F.bitmap_construct_agg(bit_of(F.col("rid"))).alias("bits"))


def level_delta(levels: DataFrame, a: int, b: int) -> DataFrame:
    """Rows (rid, action): what to remove, going to a deeper level, or to add, going back."""
    low, high = min(a, b), max(a, b)
    between = levels.where((F.col("deepest_level") >= low) & (F.col("deepest_level") < high))
    return between.select("rid", F.lit("remove" if b > a else "add").alias("action"))


def level_storage(levels: DataFrame, depth: int, row_bytes: int) -> DataFrame:
    """Rows (level, rows, bitset_bytes, copy_bytes): bitsets against stored copies."""
    parts = [level_bitset(levels, i).agg(F.lit(i).alias("level"), F.coalesce(F.sum(F.bitmap_count("bits")), F.lit(0)).alias("rows"), F.coalesce(F.sum(F.length("bits")), F.lit(0)).alias("bitset_bytes")) for i in range(1, depth + 1)]
    out = parts[0]
    for part in parts[1:]:
        out = out.unionByName(part)
    return out.withColumn("copy_bytes", F.col("rows") * row_bytes)


def store_level_copies(levels: DataFrame, depth: int, path: str) -> None:
    """What bitsets save: every level's rows written out, in one pass, as copies by level."""
    copies = levels.withColumn("level", F.explode(F.sequence(F.lit(1), F.greatest(F.lit(1), F.col("deepest_level").cast("int"))))).where("deepest_level > 0")
    copies.where(F.col("level") <= depth).write.mode("overwrite").partitionBy("level").parquet(path)


def predict_level(matrix: DataFrame, ratios: list[tuple[int, int]], level: int, reps: DataFrame, seed: int | str = 0) -> DataFrame:
    """One row: size, mean and variance of a level before any of it is fetched. `reps`: rows (bin, rep)."""
    from binstrata.operators.predict import predict_moments, with_rep

    cells = level_quotas(matrix, ratios[:level], seed).select("bin", "sector", F.col(f"q{level}").cast("double").alias("sc"))
    return predict_moments(with_rep(cells, reps))


class Explorer:
    """An interactive walk over levels; moving fetches only what changes."""

    def __init__(self, levels: DataFrame, depth: int, level: int | None = None):
        self.levels, self.depth, self.level = levels, depth, depth if level is None else level

    def fetch(self) -> DataFrame:
        return at_level(self.levels, self.level)

    def finer(self) -> DataFrame:
        """Rows to add for the next higher resolution."""
        if self.level == 0:
            return self.levels.limit(0)
        self.level -= 1
        return self.levels.where(F.col("deepest_level") == self.level)

    def coarser(self) -> DataFrame:
        """Rows to remove for the next lower resolution."""
        if self.level == self.depth:
            return self.levels.limit(0)
        self.level += 1
        return self.levels.where(F.col("deepest_level") == self.level - 1)
