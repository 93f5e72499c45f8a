"""Errors of a sample before it is drawn, from counts of bins alone."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from binstrata.functions.expressions import interval_bin
from binstrata.operators.metrics import line
from binstrata.operators.quota import cell_quotas


def predicted_counts(matrix: DataFrame, num: int, den: int, mode: str = "fractional", rule: str = "carry_all", seed: int | str = 0) -> DataFrame:
    """`matrix` with `sc`, the sample's rows in each cell: exact shares, or the sampler's own quotas."""
    if mode == "fractional":
        return matrix.withColumn("sc", F.col("ones") * (num / den))
    return cell_quotas(matrix, num, den, rule, seed).withColumn("sc", F.col("quota").cast("double")).drop("quota")


def with_rep(counts: DataFrame, reps: DataFrame) -> DataFrame:
    """Join cells with their bins' representatives (rows (bin, rep))."""
    return counts.join(reps.select("bin", "rep"), "bin")


def predict_moments(cells: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Mean and population variance from cells (sc, rep), over everything or for each of `by` (such as sector)."""
    grouped = cells.groupBy(*by) if by else cells.groupBy()
    sums = grouped.agg(F.sum("sc").alias("_n"), F.sum(F.col("sc") * F.col("rep")).alias("_s"))
    mean = F.try_divide(F.col("_s"), F.col("_n"))
    keys = by or []
    means = sums.select(*keys, mean.alias("mean"))
    back = cells.join(means, keys) if keys else cells.crossJoin(F.broadcast(means))  # one row
    spread = (back.groupBy(*keys) if keys else back.groupBy()).agg(F.sum("sc").alias("sc"), F.first("mean").alias("mean"), F.try_divide(F.sum(F.col("sc") * F.pow(F.col("rep") - F.col("mean"), 2)), F.sum("sc")).alias("variance"))
    return spread.select(*keys, "sc", "mean", "variance")


def predict_histogram(cells: DataFrame, lo: int, hi: int, intervals: int = 200) -> DataFrame:
    """Rows (key, value): each bin's share, put whole into the interval that holds its representative."""
    keyed = cells.groupBy(interval_bin(F.floor("rep").cast("long"), lo, hi, intervals).alias("key")).agg(F.sum("sc").alias("_n"))
    return keyed.crossJoin(F.broadcast(keyed.agg(F.sum("_n").alias("_all")))).select("key", F.try_divide(F.col("_n"), F.col("_all")).alias("value"))


def predict_quantiles(matrix: DataFrame, reps: DataFrame, q: int = 200, column: str = "quota") -> DataFrame:
    """Rows (key, value): the representative of the first bin whose running count exceeds s*j/q."""
    bins = matrix.groupBy("bin").agg(F.sum(column).cast("long").alias("n")).join(reps.select("bin", "rep"), "bin")
    run = Window.orderBy("rep", "bin").rowsBetween(Window.unboundedPreceding, 0)  # one row a bin
    return line(bins.select("rep", "n", F.sum("n").over(run).alias("upto")), q, "rep")


def quantile_bounds(matrix: DataFrame, bins: DataFrame, q: int = 200, column: str = "quota") -> DataFrame:
    """Rows (key, lower, value, upper): each predicted quantile with the ends of the bin that holds it.

    `bins`: rows (bin, lower, upper, rep). Bins do not overlap, so the walk meets the same
    bin whichever value stands for it, and its ends bound the quantile of the sample.
    """
    counts = matrix.groupBy("bin").agg(F.sum(column).cast("long").alias("n"))
    run = Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)  # one row a bin
    found = line(counts.select("bin", "n", F.sum("n").over(run).alias("upto")), q, "bin").select("key", F.col("value").cast("int").alias("bin"))
    return found.join(bins, "bin").select("key", "lower", F.col("rep").alias("value"), "upper")


def histogram_bounds(cells: DataFrame, bins: DataFrame, lo: int, hi: int, intervals: int = 200) -> DataFrame:
    """Rows (key, least, value, most): the share of each interval if bins that it cuts give it nothing, the bin's estimate, or everything.

    `bins`: rows (bin, lower, upper, rep); intervals that no bin reaches are left out.
    """
    rows = cells.groupBy("bin").agg(F.sum("sc").alias("sc")).join(bins, "bin")
    at = lambda c: interval_bin(F.floor(c).cast("long"), lo, hi, intervals)
    each = rows.select("sc", at("lower").alias("a"), at("upper").alias("b"), at("rep").alias("r")).withColumn("key", F.explode(F.sequence("a", "b")))
    whole = F.sum(F.when(F.col("a") == F.col("b"), F.col("sc")).otherwise(0.0))
    sums = each.groupBy("key").agg(whole.alias("least"), F.sum(F.when(F.col("r") == F.col("key"), F.col("sc")).otherwise(0.0)).alias("value"), F.sum("sc").alias("most"))
    total = rows.agg(F.sum("sc").alias("_all"))
    return sums.crossJoin(F.broadcast(total)).select("key", *(F.try_divide(F.col(c), F.col("_all")).alias(c) for c in ("least", "value", "most")))  # one row


def bounds(cells: DataFrame, bins: DataFrame) -> DataFrame:
    """One row: mean and variance predicted at the bins' lower ends, upper ends and estimates, and sound bounds.

    `bins`: rows (bin, lower, upper, rep). Bounds of the mean are true bounds. Variances at
    the ends are no bounds; `variance_most` and `variance_least` are: the farther end from
    the estimated mean, and the nearer one (0 where the bin holds the point) from any point.
    """
    rows = cells.groupBy("bin").agg(F.sum("sc").alias("sc")).join(bins.select("bin", "lower", "upper", "rep"), "bin")
    means = rows.agg(*(F.try_divide(F.sum(F.col("sc") * F.col(c)), F.sum("sc")).alias(f"mean_{c}") for c in ("lower", "rep", "upper")))
    wide = rows.crossJoin(F.broadcast(means))
    spread = lambda c: F.try_divide(F.sum(F.col("sc") * F.pow(F.col(c) - F.col(f"mean_{c}"), 2)), F.sum("sc")).alias(f"variance_{c}")
    most = F.try_divide(F.sum(F.col("sc") * F.greatest(F.pow(F.col("lower") - F.col("mean_rep"), 2), F.pow(F.col("upper") - F.col("mean_rep"), 2))), F.sum("sc")).alias("variance_most")
    out = wide.agg(*(F.first(f"mean_{c}").alias(f"mean_{c}") for c in ("lower", "rep", "upper")), *map(spread, ("lower", "rep", "upper")), most)
    # convex in the point, so the least value lies where one more bin end is passed; sums of
    # bins that end before a point and of those that start after it come from sorted ends
    powers = lambda c: [F.col("sc"), F.col("sc") * F.col(c), F.col("sc") * F.col(c) * F.col(c)]
    none = [F.lit(0.0)] * 3
    sides = [F.struct(F.col(c).alias("at"), *(x.cast("double").alias(f"{n}{i}") for n, xs in (("u", powers("upper") if c == "upper" else none), ("l", powers("lower") if c == "lower" else none)) for i, x in enumerate(xs))) for c in ("lower", "upper")]
    ends = rows.select(F.inline(F.array(*sides))).groupBy("at").agg(*(F.sum(f"{n}{i}").alias(f"{n}{i}") for n in "ul" for i in range(3)))
    in_order = Window.orderBy("at")  # two rows a bin
    before, after = in_order.rowsBetween(Window.unboundedPreceding, -1), in_order.rowsBetween(1, Window.unboundedFollowing)
    passed = [F.coalesce(F.sum(f"u{i}").over(before), F.lit(0.0)) + F.coalesce(F.sum(f"l{i}").over(after), F.lit(0.0)) for i in range(3)]
    total = rows.agg(F.sum("sc").alias("w"))
    least = ends.select("at", passed[0].alias("open"), passed[1].alias("pull"), passed[2].alias("square")).crossJoin(F.broadcast(total))  # one row
    least = least.withColumn("v", F.try_divide(F.greatest(F.lit(0.0), F.col("at") * F.col("at") * F.col("open") - 2 * F.col("at") * F.col("pull") + F.col("square")), F.col("w")))
    # between two ends the function is a parabola whose minimum may be lower: bounded below by v - (slope/2)^2/curvature
    best = least.agg(F.min(F.col("v") - F.try_divide(F.pow(F.abs(F.col("open") * F.col("at") - F.col("pull")), 2), F.col("open") * F.col("w"))).alias("_low"), F.min("v").alias("_v"))
    low = F.greatest(F.lit(0.0), F.least("_v", F.coalesce("_low", F.lit(0.0)))).alias("variance_least")
    return out.crossJoin(F.broadcast(best)).select(*out.columns, low)


def predicted_errors(predicted: DataFrame, profile: DataFrame) -> DataFrame:
    """Rows (key, predicted, exact, abs_error): predictions against the stored profile of the original."""
    a = predicted.select("key", F.col("value").alias("predicted"))
    b = profile.select("key", F.col("value").alias("exact"))
    return a.join(b, "key", "full_outer").withColumn("abs_error", F.abs(F.col("predicted") - F.col("exact")))


def standard_error(quotas: DataFrame) -> DataFrame:
    """One row: standard error of the stratified mean, from ones, quota, total and squares of cells.

    A cell with a quota of 0 counts with the rows it would get on average at the overall
    rate, so that a low rate does not look exact; the share of rows in such cells is
    `uncovered`. Variances within cells are of the sample form; cells of one row have none.
    """
    n = F.col("ones")
    within = (F.col("squares").cast("double") - F.pow(F.col("total").cast("double"), 2) / n) / F.greatest(n - 1, F.lit(1))
    every = quotas.agg(F.sum("ones").alias("_all"), (F.sum("quota") / F.sum("ones")).alias("_rate"))
    rows = quotas.crossJoin(F.broadcast(every))  # one row
    k = F.when(F.col("quota") > 0, F.col("quota").cast("double")).otherwise(n * F.col("_rate"))
    term = F.when(k > 0, F.pow(n / F.col("_all"), 2) * (1 - k / n) * within / k)
    return rows.agg(F.sqrt(F.greatest(F.sum(term), F.lit(0.0))).alias("standard_error"), (F.sum(F.when(F.col("quota") == 0, n).otherwise(0)) / F.sum(n)).alias("uncovered"))


def choose_rate(matrix: DataFrame, rates: list[tuple[int, int]], target: float, seed: int | str = 0) -> DataFrame:
    """Rows (num, den, standard_error, uncovered, chosen): the smallest rate whose standard error meets the target.

    All candidates are worked out from the matrix, without the data; rates are few.
    """
    parts = [standard_error(cell_quotas(matrix, num, den, seed=seed)).select(F.lit(num).alias("num"), F.lit(den).alias("den"), "standard_error", "uncovered") for num, den in rates]
    rows = parts[0]
    for part in parts[1:]:
        rows = rows.unionByName(part)
    fits = (F.col("standard_error") <= target) & (F.col("uncovered") < 1)
    least = F.min(F.when(fits, F.col("num") / F.col("den"))).over(Window.partitionBy())
    return rows.withColumn("chosen", F.coalesce(F.col("num") / F.col("den") == least, F.lit(False)))
