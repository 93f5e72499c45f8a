"""Accuracy measures: originals against samples. Each is a small DataFrame."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from binstrata.functions.expressions import interval_bin, sector_by_number


def moments(df: DataFrame, col: str) -> DataFrame:
    """One row: n, mean and population variance, from exact sums."""
    wide = F.col(col).cast("decimal(38,0)")
    s = df.agg(F.count(col).alias("n"), F.sum(wide).alias("_s"), F.sum(wide * wide).cast("decimal(38,0)").alias("_q"))
    mean = F.col("_s").cast("double") / F.col("n")
    return s.select("n", mean.alias("mean"), (F.col("_q").cast("double") / F.col("n") - mean * mean).alias("variance"))


def sector_means(df: DataFrame, col: str, n: int, sectors: int = 200) -> DataFrame:
    """Rows (key, value, variance): mean and variance of each sector of n positions."""
    wide = F.col(col).cast("decimal(38,0)")
    sums = df.groupBy(sector_by_number(F.col("rid"), n, sectors).alias("key")).agg(F.count(col).alias("_n"), F.sum(wide).alias("_s"), F.sum(wide * wide).cast("decimal(38,0)").alias("_q"))
    mean = F.col("_s").cast("double") / F.col("_n")
    return sums.select("key", mean.alias("value"), (F.col("_q").cast("double") / F.col("_n") - mean * mean).alias("variance"))


def histogram(df: DataFrame, col: str, lo: int, hi: int, intervals: int = 200) -> DataFrame:
    """Rows (key, value): share of rows in each value interval that has any."""
    counts = df.where(F.col(col).isNotNull()).groupBy(interval_bin(F.col(col), lo, hi, intervals).alias("key")).agg(F.count(F.lit(1)).alias("_n"))
    total = counts.agg(F.sum("_n").alias("_all"))
    return counts.crossJoin(F.broadcast(total)).select("key", (F.col("_n") / F.col("_all")).alias("value"))  # one row


def value_counts(df: DataFrame, col: str) -> DataFrame:
    return df.where(F.col(col).isNotNull()).groupBy(F.col(col).alias("v")).agg(F.count(F.lit(1)).alias("n"))


def cumulative(counts: DataFrame, value: str = "v", columns: dict[str, str] | None = None, ranges: int = 64) -> DataFrame:
    """Add running sums up to and with each value; `columns` names them by the counts they add up.

    Values are cut into ranges at approximate quantiles of the distinct values, found in
    the same job; windows run within a range, and over one row for each range.
    """
    columns = columns or {"n": "upto"}
    # one row
    cuts = counts.agg(F.array_sort(F.array_distinct(F.percentile_approx(value, [i / ranges for i in range(1, ranges)], 1000))).alias("_cuts"))
    rows = counts.crossJoin(F.broadcast(cuts)).withColumn("_part", F.size(F.filter("_cuts", lambda c: c < F.col(value)))).drop("_cuts")
    sums = rows.groupBy("_part").agg(*(F.sum(c).alias(f"_sum_{c}") for c in columns))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, 0)
    ahead = sums.select(F.col("_part").alias("_p"), *((F.sum(f"_sum_{c}").over(before) - F.col(f"_sum_{c}")).alias(f"_ahead_{c}") for c in columns))
    inside = Window.partitionBy("_part").orderBy(value).rowsBetween(Window.unboundedPreceding, 0)
    # one row for each range
    joined = rows.join(F.broadcast(ahead), F.col("_part") == F.col("_p"))
    added = joined.select(*counts.columns, *((F.col(f"_ahead_{c}") + F.sum(c).over(inside)).alias(name) for c, name in columns.items()))
    return added


def quantiles(df: DataFrame, col: str, q: int = 200) -> DataFrame:
    """Rows (key, value): for j = 0..q-1 the value at position floor(n*j/q) of the sorted rows."""
    return line(cumulative(value_counts(df, col)).select("v", "n", "upto"), q)


def line(steps: DataFrame, q: int, value: str = "v") -> DataFrame:
    """Quantile j is the first value, in order, whose running count exceeds n*j/q.

    Each value serves the stretch of quantiles its count spans, so no search is needed.
    """
    total = steps.agg(F.max("upto").alias("_all"))
    spans = steps.where("n > 0").crossJoin(F.broadcast(total))  # one row
    first = F.expr(f"cast(((upto - n) * {q} + _all - 1) div _all as int)")
    last = F.least(F.lit(q - 1), F.expr(f"cast((upto * {q} + _all - 1) div _all as int)") - 1)
    return spans.select(F.col(value).alias("value"), first.alias("_a"), last.alias("_b")).where("_b >= _a").select(F.explode(F.sequence("_a", "_b")).alias("key"), F.col("value").cast("double").alias("value"))


def compare(original: DataFrame, sample: DataFrame, missing: float | None = None) -> DataFrame:
    """Rows (key, original, sample, abs_diff); keys that one side lacks are `missing` there (null: unknown)."""
    a = original.select("key", F.col("value").alias("original"))
    b = sample.select("key", F.col("value").alias("sample"))
    joined = a.join(b, "key", "full_outer")
    if missing is not None:
        joined = joined.fillna(missing, ["original", "sample"])
    return joined.withColumn("abs_diff", F.abs(F.col("original") - F.col("sample")))


def qq_pairs(original: DataFrame, sample: DataFrame) -> DataFrame:
    """Rows (key, original, sample): the points of a Q-Q plot from two lines of as many quantiles."""
    return original.select("key", F.col("value").alias("original")).join(sample.select("key", F.col("value").alias("sample")), "key")


def cfp(diffs: DataFrame, column: str = "abs_diff") -> DataFrame:
    """Cumulative frequency plot: for each difference x the share of differences below x."""
    known = diffs.where(F.col(column).isNotNull())
    counts = known.groupBy(F.col(column).alias("x")).agg(F.count(F.lit(1)).alias("n"))
    below = Window.orderBy("x").rowsBetween(Window.unboundedPreceding, -1)  # at most as many rows as keys
    whole = Window.partitionBy()
    return counts.select("x", (F.coalesce(F.sum("n").over(below), F.lit(0)) / F.sum("n").over(whole)).alias("fraction"))


def cfp_compare(a: DataFrame, b: DataFrame, column: str = "abs_diff") -> DataFrame:
    """One row: mean difference of either side and which lies further left (smaller mean)."""
    left = a.agg(F.avg(column).alias("area_a"))
    return left.crossJoin(b.agg(F.avg(column).alias("area_b"))).withColumn("better", F.when(F.col("area_a") < F.col("area_b"), "a").when(F.col("area_b") < F.col("area_a"), "b").otherwise("tie"))


def snr(comparison: DataFrame, unit: str = "db") -> DataFrame:
    """One row: variance of the original sector means over the mean squared difference.

    `db` is ten times the decimal logarithm, `ratio` the quotient. Sectors without sample
    rows are left out and counted in `empty`.
    """
    known = comparison.where("original is not null")
    sums = known.agg(F.var_pop("original").alias("_signal"), F.avg(F.pow(F.col("original") - F.col("sample"), 2)).alias("_noise"), F.sum(F.when(F.col("sample").isNull(), 1).otherwise(0)).alias("empty"))
    ratio = F.try_divide(F.col("_signal"), F.col("_noise"))
    return sums.select((10 * F.log10(ratio) if unit == "db" else ratio).alias("snr"), "empty")


def ks(a: DataFrame, b: DataFrame, col: str) -> DataFrame:
    """One row: the largest gap of the two cumulative distributions, after counting values."""
    counts = value_counts(a, col).withColumn("m", F.lit(0).cast("long")).unionByName(value_counts(b, col).select("v", F.lit(0).cast("long").alias("n"), F.col("n").alias("m"))).groupBy("v").agg(F.sum("n").alias("n"), F.sum("m").alias("m"))
    both = cumulative(counts, columns={"n": "_a", "m": "_b"})
    ends = both.agg(F.max("_a").alias("_na"), F.max("_b").alias("_nb"))
    return both.crossJoin(F.broadcast(ends)).agg(F.max(F.abs(F.col("_a") / F.col("_na") - F.col("_b") / F.col("_nb"))).alias("ks"))


def ks_binned(quotas: DataFrame) -> DataFrame:
    """The same gap at bin ends, predicted from ones and quotas."""
    bins = quotas.groupBy("bin").agg(F.sum("ones").alias("n"), F.sum("quota").alias("m"))
    run = Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    whole = Window.partitionBy()
    return bins.select((F.sum("n").over(run) / F.sum("n").over(whole) - F.sum("m").over(run) / F.sum("m").over(whole)).alias("gap")).agg(F.max(F.abs("gap")).alias("ks"))


def center_distance(a: DataFrame, b: DataFrame, dims: list[str], pairing: str = "index", by: tuple[str, ...] = ()) -> DataFrame:
    """One row: mean Euclidean distance of paired centres; by cluster number, or greedily by nearness.

    Paired by number, `b` may hold the centres of several samples, told apart by its columns `by`; each gets a row.
    """
    gap = F.sqrt(sum((F.pow(F.col(f"a.{d}") - F.col(f"b.{d}"), 2) for d in dims), F.lit(0.0)))
    if pairing == "index":
        return a.alias("a").join(b.alias("b"), F.col("a.cluster") == F.col("b.cluster")).groupBy(*by).agg(F.avg(gap).alias("distance"))
    pairs = sorted((r.g, r.i, r.j) for r in a.alias("a").crossJoin(b.alias("b")).select(gap.alias("g"), F.col("a.cluster").alias("i"), F.col("b.cluster").alias("j")).collect())  # k x k rows
    left, right, taken = set(), set(), []
    for g, i, j in pairs:
        if i not in left and j not in right:
            left.add(i)
            right.add(j)
            taken.append(g)
    return a.sparkSession.createDataFrame([(sum(taken) / len(taken) if taken else None,)], "distance double")


def joint_error(original: DataFrame, sample: DataFrame, pairs: list[tuple[str, str]]) -> DataFrame:
    """Rows (a, b, original, sample): correlation of attributes before and after, for each pair."""
    out = None
    for a, b in pairs:
        row = original.agg(F.corr(a, b).alias("original")).crossJoin(sample.agg(F.corr(a, b).alias("sample"))).select(F.lit(a).alias("a"), F.lit(b).alias("b"), "original", "sample")
        out = row if out is None else out.unionByName(row)
    return out
