"""How many rows to take from each (bin, sector) cell, in whole numbers."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

RULES = ("floor", "half_up", "ceil", "at_least_one", "random_round", "carry_bin", "carry_all", "diffuse")
#: Running counts start at u/UNITS of a row.
UNITS = 1024


def running(matrix: DataFrame) -> DataFrame:
    """Add `before`, the ones of all cells before in (bin, sector) order, and `in_bin`, those of the same bin.

    Bins are summed first and sectors within each bin then, so no window holds the whole matrix.
    """
    bins = matrix.groupBy("bin").agg(F.sum("ones").alias("_bin"))
    upto = Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)  # one row a bin
    ahead = bins.select(F.col("bin").alias("_b"), (F.sum("_bin").over(upto) - F.col("_bin")).alias("_ahead"))
    inside = Window.partitionBy("bin").orderBy("sector").rowsBetween(Window.unboundedPreceding, 0)
    rows = matrix.withColumn("in_bin", F.sum("ones").over(inside) - F.col("ones"))
    return rows.join(ahead, F.col("bin") == F.col("_b")).withColumn("before", F.col("_ahead") + F.col("in_bin")).drop("_b", "_ahead")


def _carried(before: Column, ones: Column, num: int, den: int, start: Column | int) -> Column:
    """floor(p*(before+ones)+u) - floor(p*before+u), exactly."""
    start = start if isinstance(start, Column) else F.lit(start)
    wide = lambda c: F.call_function("div", (c.cast("decimal(38,0)") * (num * UNITS) + start * den).cast("decimal(38,0)"), F.lit(den * UNITS).cast("decimal(38,0)"))
    return (wide(before + ones) - wide(before)).cast("long")


def seeded_start(seed: int | str) -> int:
    """Start of a running count, below UNITS, from the seed."""
    import hashlib

    return int(hashlib.md5(f"{seed}:start".encode()).hexdigest()[:8], 16) % UNITS


def cell_quotas(matrix: DataFrame, num: int, den: int, rule: str = "carry_all", seed: int | str = 0) -> DataFrame:
    """`matrix` with `quota` for the rate num/den.

    `floor`, `half_up`, `ceil`: each cell rounded alone. `at_least_one`: half up, one at
    least. `random_round`: up with the probability of the fraction, by a keyed hash.
    `carry_bin`, `carry_all`: the fraction is carried to the next cell of the bin, or of
    the matrix; with `carry_all` the total, each bin and each cell are within one of their
    share. `diffuse`: sectors carry their own total and give the extra rows to the bins
    that lag most.
    """
    p = F.col("ones") * num
    quotient = F.expr(f"cast(ones * {num} div {den} as long)")
    if rule == "floor":
        return matrix.withColumn("quota", quotient)
    if rule == "ceil":
        return matrix.withColumn("quota", F.expr(f"cast((ones * {num} + {den - 1}) div {den} as long)"))
    half = F.expr(f"cast((ones * {2 * num} + {den}) div {2 * den} as long)")
    if rule == "half_up":
        return matrix.withColumn("quota", half)
    if rule == "at_least_one":
        return matrix.withColumn("quota", F.least(F.col("ones"), F.greatest(F.lit(1), half)))
    if rule == "random_round":
        draw = F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), F.col("bin").cast("string"), F.lit(":"), F.col("sector").cast("string")).cast("binary")), 1, 8), 16, 10).cast("long")
        up = draw * den < (p % den) * (1 << 32)
        return matrix.withColumn("quota", quotient + F.when(up, 1).otherwise(0))
    start = seeded_start(seed)
    if rule == "carry_bin":
        inside = Window.partitionBy("bin").orderBy("sector").rowsBetween(Window.unboundedPreceding, 0)
        return matrix.withColumn("_in", F.sum("ones").over(inside) - F.col("ones")).withColumn("quota", _carried(F.col("_in"), F.col("ones"), num, den, start)).drop("_in")
    if rule == "carry_all":
        return running(matrix).withColumn("quota", _carried(F.col("before"), F.col("ones"), num, den, start)).drop("before", "in_bin")
    if rule == "diffuse":
        return _diffuse(matrix, num, den, start)
    raise ValueError(f"no such rule: {rule}")


def quotas_at(matrix: DataFrame, rates: list[tuple[int, int]], seed: int | str = 0) -> DataFrame:
    """Rows (bin, sector, ones, rate, quota): the quotas that `carry_all` gives at each of the rates, `rate` being its number."""
    start = seeded_start(seed)
    each = F.array(*(F.struct(F.lit(i).alias("rate"), _carried(F.col("before"), F.col("ones"), num, den, start).alias("quota")) for i, (num, den) in enumerate(rates)))
    return running(matrix).select("bin", "sector", "ones", F.inline(each))


def _diffuse(matrix: DataFrame, num: int, den: int, start: int) -> DataFrame:
    """Sectors in turn; a walk over the matrix, never over rows. Matrices have bins x sectors cells at most."""

    def walk(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values(["sector", "bin"]).reset_index(drop=True)
        ones = part["ones"].to_numpy()
        quota = ones * num // den
        lag: dict[int, int] = {}
        seen = taken = 0
        for _, rows in part.groupby("sector", sort=True).groups.items():
            rows = np.asarray(rows)
            seen += int(ones[rows].sum())
            goal = (seen * num * UNITS + start * den) // (den * UNITS) - taken
            left = goal - int(quota[rows].sum())
            owed = {r: lag.get(part["bin"][r], 0) + int(ones[r] * num - quota[r] * den) for r in rows}
            for r in sorted(rows, key=lambda r: (-owed[r], part["bin"][r])):
                if left > 0 and quota[r] < ones[r]:
                    quota[r] += 1
                    left -= 1
            for r in rows:
                lag[part["bin"][r]] = lag.get(part["bin"][r], 0) + int(ones[r] * num - quota[r] * den)
            taken += int(quota[rows].sum())
        return part.assign(quota=quota)

    fields = ", ".join(f"{c} {t}" for c, t in matrix.dtypes)
    return matrix.groupBy(F.lit(1).alias("_one")).applyInPandas(walk, f"{fields}, quota long")
