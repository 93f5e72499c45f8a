"""Blocks: independent indices and samples of parts of a variable, and their union."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from binstrata.functions.expressions import CHUNK, div
from binstrata.operators.index import build_index, positions
from binstrata.operators.sampler import index_sample


def plan_blocks(rows: DataFrame, n: int, blocks: int, align: bool = True) -> DataFrame:
    """Add `block`. Aligned blocks are whole runs of bitmap chunks, so no bitmap is shared by two."""
    if align and n > CHUNK * blocks:
        chunks = -(-n // CHUNK)
        return rows.withColumn("block", div(div(F.col("rid"), CHUNK) * blocks, chunks).cast("int"))
    return rows.withColumn("block", div(F.col("rid") * blocks, max(n, 1)).cast("int"))


def build_block_indices(rows: DataFrame) -> DataFrame:
    """One index for each block, in one job: rows (block, bin, chunk, bits, ones)."""
    return build_index(rows, by=["block"])


def assign(blocks: DataFrame, workers: int) -> DataFrame:
    """Blocks dealt to workers in turn: rows (block, worker). Spark schedules; this shows the plan of the method."""
    return blocks.select("block").distinct().withColumn("worker", F.expr(f"block % {workers}"))


def blocks_by_file(df: DataFrame) -> DataFrame:
    """Add `block`, the number of the file a row is read from (by name), for a table as it is stored."""
    files = df.select(F.col("_metadata.file_path").alias("_f")).distinct()
    # one row a file
    numbered = files.select("_f", (F.row_number().over(Window.orderBy("_f")) - 1).alias("block"))
    return df.select("*", F.col("_metadata.file_path").alias("_f")).join(numbered, "_f").drop("_f")


def blocks_by_variable(rows: DataFrame, bins: dict[str, str]) -> DataFrame:
    """Rows (variable, block, rid, bin): each variable is a block of its own, in every block of positions.

    `bins` maps variables to their columns of bins; `rows` has rid and, if positions are cut as well, block.
    """
    block = F.col("block") if "block" in rows.columns else F.lit(0)
    pairs = F.array(*(F.struct(F.lit(v).alias("variable"), F.col(c).alias("bin")) for v, c in bins.items()))
    return rows.select(block.alias("block"), "rid", F.inline(pairs)).select("variable", "block", "rid", "bin")


def parallel_sample(indices: DataFrame, quotas: DataFrame, sector: Callable[[Column], Column], seed: int | str = 0, **options) -> DataFrame:
    """Rows (block, bin, sector, rid): each block is sampled from its own index; raw rows are not read.

    `indices`: rows of `build_block_indices`; `sector` makes sectors of positions. A cell
    that lies in one block is drawn there alone; since the order depends on seed and
    position only, the union is the sample of the whole.
    """
    return index_sample(positions(indices, ["block", "bin"]).withColumn("sector", sector(F.col("rid"))), quotas, seed, **options)
