"""Bins of a variable, their groups, and what is known of each bin."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from binstrata.functions.expressions import NULL_BIN, edge_bin, interval_bin

#: Most distinct values that may become bins of their own and be broadcast.
MOST_VALUES = 100_000


@dataclass(frozen=True)
class Bins:
    """How values of one variable get bins: equal intervals over [lo, hi], or explicit edges."""

    lo: int
    hi: int
    count: int
    edges: tuple = ()

    def column(self, value: Column) -> Column:
        if self.edges:
            return edge_bin(value, list(self.edges))
        return interval_bin(value, self.lo, self.hi, self.count)

    def bounds(self, number: int) -> tuple[int, int]:
        """Least and greatest whole number of a bin."""
        if self.edges:
            last = number == len(self.edges) - 2
            return self.edges[number], self.edges[number + 1] - (0 if last else 1)
        span = self.hi - self.lo + 1
        return self.lo - (-number * span // self.count), self.lo - (-(number + 1) * span // self.count) - 1


def equal_interval_bins(df: DataFrame, col: str, m: int, lo: int | None = None, hi: int | None = None) -> Bins:
    """Bins of one width; the range is looked up if it is not given. An empty table gives one bin at 0."""
    if lo is None or hi is None:
        row = df.agg(F.min(col), F.max(col)).first()
        lo, hi = (row[0] if lo is None else lo), (row[1] if hi is None else hi)
    lo, hi = (0, 0) if lo is None else (int(lo), int(hi))
    return Bins(lo, hi, max(1, min(m, hi - lo + 1)))


def equal_density_bins(df: DataFrame, col: str, m: int, exact: bool = False, accuracy: int = 10_000) -> Bins:
    """Bins of about as many rows each; edges that fall together are merged.

    `exact` ranks the counts of distinct values; otherwise a quantile sketch is used.
    """
    if exact:
        counts = df.where(F.col(col).isNotNull()).groupBy(col).agg(F.count(F.lit(1)).alias("n"))
        run = Window.orderBy(col).rowsBetween(Window.unboundedPreceding, 0)
        ranked = counts.select(F.col(col).alias("v"), F.sum("n").over(run).alias("upto"), "n")
        total = df.where(F.col(col).isNotNull()).count()
        first = ranked.select("v", F.expr(f"cast((upto - n) * {m} div {max(total, 1)} as int)").alias("part")).groupBy("part").agg(F.min("v").alias("low"), F.max("v").alias("high")).orderBy("part")
        rows = first.collect()  # one row a bin
        lows, high = [int(r.low) for r in rows], max((int(r.high) for r in rows), default=0)
    else:
        found = df.agg(F.percentile_approx(col, [i / m for i in range(m + 1)], accuracy)).first()[0] or [0, 0]
        lows, high = [int(x) for x in found[:-1]], int(found[-1])
    edges = sorted(set(lows)) or [0]
    edges = tuple(edges) + ((high,) if high > edges[-1] else (edges[-1] + 1,))
    return Bins(edges[0], edges[-1], len(edges) - 1, edges)


def explicit_bins(edges: list[int]) -> Bins:
    return Bins(edges[0], edges[-1], len(edges) - 1, tuple(edges))


def distinct_bins(df: DataFrame, col: str) -> DataFrame:
    """Rows (value, bin, count): a bin for each distinct value, in order; refuses more than MOST_VALUES."""
    counts = df.where(F.col(col).isNotNull()).groupBy(F.col(col).alias("value")).agg(F.count(F.lit(1)).alias("count"))
    if counts.limit(MOST_VALUES + 1).count() > MOST_VALUES:
        raise ValueError(f"{col} has more than {MOST_VALUES} values; use intervals")
    return counts.select("value", (F.row_number().over(Window.orderBy("value")) - 1).alias("bin"), "count")


def assign_distinct(df: DataFrame, col: str, bins: DataFrame) -> DataFrame:
    """Add `bin` by value; what has no bin, null included, gets the null bin."""
    known = F.broadcast(bins.select(F.col("value").alias("_v"), F.col("bin")))  # at most MOST_VALUES rows
    return df.join(known, F.col(col) == F.col("_v"), "left").drop("_v").withColumn("bin", F.coalesce("bin", F.lit(NULL_BIN)))


def catalog(df: DataFrame, col: str, bins: Bins | None = None) -> DataFrame:
    """Rows (bin, count, total, squares, least, greatest): sums over the bins of `col`.

    With `bins` the bin is computed, without it `df` has it. Sums are decimals, so they are exact.
    """
    rows = df if bins is None else df.withColumn("bin", bins.column(F.col(col)))
    wide = F.col(col).cast("decimal(38,0)")
    return rows.groupBy("bin").agg(F.count(F.lit(1)).alias("count"), F.sum(wide).alias("total"), F.sum(wide * wide).cast("decimal(38,0)").alias("squares"), F.min(col).alias("least"), F.max(col).alias("greatest"))


def coarsen(cat: DataFrame, group: int = 10, by: str = "interval", groups: int | None = None) -> DataFrame:
    """Add `parent`: the high-level bin of each low-level one.

    `interval` puts `group` neighbouring bins together; `density` makes `groups` groups of
    about equal counts. Null and NaN bins keep their numbers.
    """
    if by == "interval":
        parent = F.expr(f"bin div {group}")
    else:
        run = Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
        every = Window.partitionBy()
        upto = F.sum(F.when(F.col("bin") >= 0, F.col("count")).otherwise(0)).over(run)
        all_rows = F.sum(F.when(F.col("bin") >= 0, F.col("count")).otherwise(0)).over(every)
        cat = cat.withColumn("_upto", upto).withColumn("_all", all_rows)
        parent = F.expr(f"least({(groups or 10) - 1}, (_upto - count) * {groups or 10} div greatest(_all, 1))")
    return cat.withColumn("parent", F.when(F.col("bin") < 0, F.col("bin")).otherwise(parent).cast("int")).drop("_upto", "_all")


def hierarchy(cat: DataFrame, groups: list[int]) -> DataFrame:
    """Add parent1, parent2, ...: one column for each further level."""
    size = 1
    for level, group in enumerate(groups, 1):
        size *= group
        cat = cat.withColumn(f"parent{level}", F.when(F.col("bin") < 0, F.col("bin")).otherwise(F.expr(f"bin div {size}")).cast("int"))
    return cat


def parents(cat: DataFrame) -> DataFrame:
    """The catalog of the high-level bins, from the low-level one alone."""
    return cat.groupBy(F.col("parent").alias("bin")).agg(F.sum("count").alias("count"), F.sum("total").cast("decimal(38,0)").alias("total"), F.sum("squares").cast("decimal(38,0)").alias("squares"), F.min("least").alias("least"), F.max("greatest").alias("greatest"), F.count(F.lit(1)).alias("children"))


def with_representative(cat: DataFrame, kind: str = "mean", bins: Bins | None = None) -> DataFrame:
    """Add `rep`: mean, mid, lower or upper of each bin (bounds of the values seen, or of `bins`)."""
    low, high = F.col("least"), F.col("greatest")
    if bins is not None and not bins.edges:
        span = bins.hi - bins.lo + 1
        low = F.expr(f"{bins.lo} + (bin * {span} + {bins.count - 1}) div {bins.count}")
        high = F.expr(f"{bins.lo} + ((bin + 1) * {span} + {bins.count - 1}) div {bins.count} - 1")
    reps = {"mean": F.col("total").cast("double") / F.col("count"), "mid": (low + high).cast("double") / 2, "lower": low.cast("double"), "upper": high.cast("double")}
    return cat.withColumn("rep", reps[kind])


def medians(df: DataFrame, col: str) -> DataFrame:
    """Rows (bin, rep): the lower median of each bin's values, from counts of distinct values."""
    counts = df.groupBy("bin", F.col(col).alias("v")).agg(F.count(F.lit(1)).alias("n"))
    run = Window.partitionBy("bin").orderBy("v").rowsBetween(Window.unboundedPreceding, 0)
    rows = counts.select("bin", "v", F.sum("n").over(run).alias("upto"), F.sum("n").over(Window.partitionBy("bin")).alias("all"))
    return rows.where("upto * 2 >= all").groupBy("bin").agg(F.min("v").cast("double").alias("rep"))


def bins_per_attribute(total: int = 2000, k: int = 3) -> int:
    """Bins for each of k attributes so that their product is about `total`."""
    return max(1, round(total ** (1 / k)))
