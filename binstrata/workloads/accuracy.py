"""Queries on prediction, accuracy measures and the experiments."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from binstrata.functions.expressions import div, interval_bin, sector_by_number
from binstrata.operators import baselines, binning, kmeans, metrics, predict, quota, remote, sampler
from binstrata.operators.index import build_index, coarse_matrix, count_matrix
from binstrata.operators.subset import touched
from binstrata.sources import tables
from binstrata.sources.store import hold
from binstrata.workloads.indexing import TRIPLE_SQL, triples
from binstrata.workloads.registry import SEED, Variable, base, base_sql, carried_sql, finish, picked_sql, query, sample_sql, variable, variable_sql
from binstrata.workloads.sampling import KEY_SQL, _stratified_sql, kd_sql

#: Representatives as whole numbers: sums of products are then exact in doubles, in any order.
def whole_reps(rows: DataFrame) -> DataFrame:
    cat = binning.with_representative(binning.catalog(rows, "v"), "mean")
    return cat.select("bin", F.floor("rep").cast("double").alias("rep"), F.col("least").cast("double").alias("lower"), F.col("greatest").cast("double").alias("upper"))


REPS_SQL = "reps AS (SELECT bin, floor(CAST(sum(v) AS DOUBLE) / count(*)) AS rep, CAST(min(v) AS DOUBLE) AS lower, CAST(max(v) AS DOUBLE) AS upper FROM rows_ GROUP BY bin),\n"


def cells_sql(name: str, bins: int, sectors: int, num: int, den: int, group: int = 1) -> str:
    return variable_sql(name, bins, sectors, group) + REPS_SQL + f"quotas AS ({carried_sql(num, den)}),\ncells AS (SELECT q.bin, q.sector, CAST(q.quota AS DOUBLE) AS sc, r.rep FROM quotas q JOIN reps r USING (bin)),\n"


def cells(v: Variable, num: int, den: int) -> tuple[DataFrame, DataFrame]:
    reps = whole_reps(v.rows)
    return predict.with_rep(predict.predicted_counts(v.matrix, num, den, "integer", seed=SEED), reps), reps


MOMENTS_SQL = "SELECT {k}sum(sc) AS sc, round(sum(sc * rep) / sum(sc), 6) AS mean, round(sum(sc * (rep - m) * (rep - m)) / sum(sc), 2) AS variance FROM (SELECT *, sum(sc * rep) OVER ({w}) / sum(sc) OVER ({w}) AS m FROM cells) {g}"


@query(finish(cells_sql("val", 442, 200, 1, 8), MOMENTS_SQL.format(k="", w="", g="")))
def predict_moments(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = predict.predict_moments(cells(variable(spark, sf_dir, "val", 442, 200), 1, 8)[0])
    return got.select("sc", F.round("mean", 6).alias("mean"), F.round("variance", 2).alias("variance"))


@query(finish(cells_sql("val", 40, 20, 1, 8), "SELECT sector, round(sum(sc * rep) / sum(sc), 6) AS mean FROM cells GROUP BY sector"))
def predict_sector_means(spark: SparkSession, sf_dir: str) -> DataFrame:
    return predict.predict_moments(cells(variable(spark, sf_dir, "val", 40, 20), 1, 8)[0], ["sector"]).select("sector", F.round("mean", 6).alias("mean"))


@query(finish(cells_sql("val", 40, 20, 1, 8), MOMENTS_SQL.format(k="sector, ", w="PARTITION BY sector", g="GROUP BY sector").replace("sum(sc) AS sc, round(sum(sc * rep) / sum(sc), 6) AS mean, ", "")))
def predict_sector_variances(spark: SparkSession, sf_dir: str) -> DataFrame:
    return predict.predict_moments(cells(variable(spark, sf_dir, "val", 40, 20), 1, 8)[0], ["sector"]).select("sector", F.round("variance", 2).alias("variance"))


HIST_SQL = "SELECT CAST((least(greatest(CAST(rep AS BIGINT), lo), hi) - lo) * 200 // (hi - lo + 1) AS INTEGER) AS key, round(sum(sc) / (SELECT sum(sc) FROM cells), 6) AS value FROM cells, span GROUP BY 1"


@query(finish(cells_sql("val", 442, 20, 1, 8), HIST_SQL))
def predict_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 442, 20)
    return predict.predict_histogram(cells(v, 1, 8)[0], v.bins.lo, v.bins.hi).select("key", F.round("value", 6).alias("value"))


def line_sql(steps: str, value: str, q: int) -> str:
    """Quantiles from (value, c): the first value whose running count exceeds n*j/q."""
    return f"SELECT CAST(j AS INTEGER) AS key, CAST(min({value}) AS DOUBLE) AS value FROM (SELECT unnest(range({q})) AS j), (SELECT {value}, sum(c) OVER (ORDER BY {value} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto, sum(c) OVER () AS n FROM {steps}) WHERE upto * {q} > n * j GROUP BY j"


@query(finish(cells_sql("val", 442, 20, 1, 8), line_sql("(SELECT rep, CAST(sum(sc) AS BIGINT) AS c FROM cells GROUP BY rep)", "rep", 200)))
def predict_quantiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 442, 20)
    return predict.predict_quantiles(quota.cell_quotas(v.matrix, 1, 8, seed=SEED), whole_reps(v.rows))


@query(
    finish(
        cells_sql("val", 442, 20, 1, 8, group=10) + "b AS (SELECT r.*, s.sc FROM reps r JOIN (SELECT bin, sum(sc) AS sc FROM cells GROUP BY bin) s USING (bin)),\nm AS (SELECT sum(sc * lower) / sum(sc) AS ml, sum(sc * rep) / sum(sc) AS mr, sum(sc * upper) / sum(sc) AS mu FROM b),",
        "SELECT round(max(ml), 6) AS mean_lower, round(max(mr), 6) AS mean_rep, round(max(mu), 6) AS mean_upper, round(sum(sc * (rep - mr) * (rep - mr)) / sum(sc), 2) AS variance_rep, round(sum(sc * greatest((lower - mr) * (lower - mr), (upper - mr) * (upper - mr))) / sum(sc), 2) AS variance_most FROM b, m",
    )
)
def predict_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    found, reps = cells(variable(spark, sf_dir, "val", 442, 20, 10), 1, 8)
    got = predict.bounds(found, reps)
    return got.select(*(F.round(c, d).alias(c) for c, d in (("mean_lower", 6), ("mean_rep", 6), ("mean_upper", 6), ("variance_rep", 2), ("variance_most", 2))))


B_SQL = cells_sql("val", 442, 20, 1, 8, group=10) + "b AS (SELECT r.*, s.sc FROM reps r JOIN (SELECT bin, sum(sc) AS sc FROM cells GROUP BY bin) s USING (bin)),\n"


@query(finish(B_SQL + f"lq AS ({line_sql('(SELECT lower, CAST(sc AS BIGINT) AS c FROM b)', 'lower', 200)}),\nrq AS ({line_sql('(SELECT rep, CAST(sc AS BIGINT) AS c FROM b)', 'rep', 200)}),\nuq AS ({line_sql('(SELECT upper, CAST(sc AS BIGINT) AS c FROM b)', 'upper', 200)}),", "SELECT key, lq.value AS lower, rq.value AS value, uq.value AS upper FROM lq JOIN rq USING (key) JOIN uq USING (key)"))
def predict_quantile_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 442, 20, 10)
    return predict.quantile_bounds(quota.cell_quotas(v.matrix, 1, 8, seed=SEED), whole_reps(v.rows))


def _interval(c: str) -> str:
    return f"CAST((CAST(floor({c}) AS BIGINT) - lo) * 200 // (hi - lo + 1) AS INTEGER)"


@query(finish(B_SQL + f"e AS (SELECT sc, {_interval('lower')} AS a, {_interval('upper')} AS z, {_interval('rep')} AS r FROM b, span),\nx AS (SELECT sc, a, z, r, CAST(unnest(range(a, z + 1)) AS INTEGER) AS key FROM e),\nw AS (SELECT sum(sc) AS w FROM b),", "SELECT key, round(sum(CASE WHEN a = z THEN sc ELSE 0 END) / max(w), 9) AS least, round(sum(CASE WHEN r = key THEN sc ELSE 0 END) / max(w), 9) AS value, round(sum(sc) / max(w), 9) AS most FROM x, w GROUP BY key"))
def predict_histogram_bounds(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 442, 20, 10)
    found, reps = cells(v, 1, 8)
    got = predict.histogram_bounds(found, reps, v.bins.lo, v.bins.hi)
    return got.select("key", *(F.round(c, 9).alias(c) for c in ("least", "value", "most")))


def _error_sql(group: int) -> str:
    return finish(
        cells_sql("drift", 442, 200, 1, 4, group) + "p AS (SELECT sector AS key, sum(sc * rep) / sum(sc) AS predicted FROM cells GROUP BY sector HAVING sum(sc) > 0),\no AS (SELECT sector AS key, CAST(sum(v) AS DOUBLE) / count(*) AS exact FROM rows_ GROUP BY sector),",
        "SELECT key, round(predicted, 6) AS predicted, round(exact, 6) AS exact FROM p FULL JOIN o USING (key)",
    )


def _predicted_error(group: int):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        v = variable(spark, sf_dir, "drift", 442, 200, group)
        means = predict.predict_moments(cells(v, 1, 4)[0], ["sector"]).where("sc > 0").select(F.col("sector").alias("key"), F.col("mean").alias("value"))
        return predict.predicted_errors(means, metrics.sector_means(v.rows, "v", v.n)).select("key", F.round("predicted", 6).alias("predicted"), F.round("exact", 6).alias("exact"))

    return run


query(_error_sql(1), "predicted_error_small")(_predicted_error(1))
query(_error_sql(10), "predicted_error_big")(_predicted_error(10))

RATES = [(1, 100), (1, 32), (1, 16), (1, 8), (1, 4)]
SE_SQL = "SELECT round(sqrt(sum((ones::DOUBLE / al) * (ones::DOUBLE / al) * (1 - k / ones) * ((squares - total * total / ones) / greatest(ones - 1, 1)) / k)), 4) AS standard_error, round(sum(CASE WHEN quota = 0 THEN ones ELSE 0 END) / max(al)::DOUBLE, 6) AS uncovered FROM (SELECT *, CASE WHEN quota > 0 THEN CAST(quota AS DOUBLE) ELSE ones * (ql / al::DOUBLE) END AS k FROM (SELECT q.*, m2.total, m2.squares, sum(q.ones) OVER () AS al, sum(q.quota) OVER () AS ql FROM {q} q JOIN (SELECT bin, sector, CAST(sum(v) AS DOUBLE) AS total, CAST(sum(CAST(v AS HUGEINT) * v) AS DOUBLE) AS squares FROM rows_ GROUP BY bin, sector) m2 USING (bin, sector)))"


@query(finish(variable_sql("val", 40, 4) + f"quotas AS ({carried_sql(1, 8)}),", SE_SQL.format(q="quotas")))
def standard_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 40, 4)
    got = predict.standard_error(quota.cell_quotas(count_matrix(v.rows, "v"), 1, 8, seed=SEED))
    return got.select(F.round("standard_error", 4).alias("standard_error"), F.round("uncovered", 6).alias("uncovered"))


def _choose_sql() -> str:
    ctes = variable_sql("val", 40, 4) + "".join(f"qa{den} AS ({carried_sql(num, den)}),\nse{den} AS ({SE_SQL.format(q=f'qa{den}')}),\n" for num, den in RATES)
    rows = " UNION ALL ".join(f"SELECT {num} AS num, {den} AS den, * FROM se{den}" for num, den in RATES)
    return finish(ctes + f"found AS ({rows}),", "SELECT num, den, standard_error, uncovered, coalesce(num / den::DOUBLE = (SELECT min(num / den::DOUBLE) FROM found WHERE standard_error <= 10 AND uncovered < 1), false) AS chosen FROM found")


@query(_choose_sql())
def choose_percent(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = predict.choose_rate(count_matrix(variable(spark, sf_dir, "val", 40, 4).rows, "v"), RATES, 10.0, SEED)
    return got.select("num", "den", F.round("standard_error", 4).alias("standard_error"), F.round("uncovered", 6).alias("uncovered"), "chosen")


# ---- measures on one sample -------------------------------------------------

PICK = sample_sql("drift", 442, 20, 1, 4)


def picked(spark: SparkSession, sf_dir: str, name: str = "drift", bins: int = 442, sectors: int = 20, num: int = 1, den: int = 4, group: int = 1) -> tuple[Variable, DataFrame]:
    v = variable(spark, sf_dir, name, bins, sectors, group)
    return v, sampler.sample(v.rows, v.matrix, num, den, SEED, cells=v.bins.count * sectors)


MEANS_SQL = "mo AS (SELECT CAST(rid * 200 // n AS INTEGER) AS key, CAST(sum(v) AS DOUBLE) / count(*) AS o FROM rows_ GROUP BY 1),\nms AS (SELECT CAST(rid * 200 // n AS INTEGER) AS key, CAST(sum(v) AS DOUBLE) / count(*) AS s FROM {p} GROUP BY 1),\nmd AS (SELECT key, o, s, abs(o - s) AS d FROM mo FULL JOIN ms USING (key)),\n"


@query(finish(PICK + MEANS_SQL.format(p="picked"), "SELECT key, round(o, 6) AS original, round(s, 6) AS sample FROM md"))
def sector_mean_diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, s = picked(spark, sf_dir)
    got = metrics.compare(metrics.sector_means(v.rows, "v", v.n), metrics.sector_means(s, "v", v.n))
    return got.select("key", F.round("original", 6).alias("original"), F.round("sample", 6).alias("sample"))


@query(finish(PICK + MEANS_SQL.format(p="picked"), "SELECT x, round(count(*) FILTER (WHERE r.d6 < x) / max(c)::DOUBLE, 6) AS fraction FROM (SELECT DISTINCT round(d, 4) AS x FROM md WHERE d IS NOT NULL), (SELECT round(d, 4) AS d6, count(*) OVER () AS c FROM md WHERE d IS NOT NULL) r GROUP BY x"))
def cfp_sector_means(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, s = picked(spark, sf_dir)
    got = metrics.compare(metrics.sector_means(v.rows, "v", v.n), metrics.sector_means(s, "v", v.n)).withColumn("abs_diff", F.round("abs_diff", 4))
    return metrics.cfp(got).select("x", F.round("fraction", 6).alias("fraction"))


@query(finish(PICK + "ho AS (SELECT CAST((v - lo) * 200 // (hi - lo + 1) AS INTEGER) AS key, count(*) AS c FROM rows_, span GROUP BY 1),\nhs AS (SELECT CAST((v - lo) * 200 // (hi - lo + 1) AS INTEGER) AS key, count(*) AS c FROM picked, span GROUP BY 1),", "SELECT key, round(coalesce(ho.c / (SELECT sum(c) FROM ho)::DOUBLE, 0), 6) AS original, round(coalesce(hs.c / (SELECT sum(c) FROM hs)::DOUBLE, 0), 6) AS sample FROM ho FULL JOIN hs USING (key)"))
def histogram_diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, s = picked(spark, sf_dir)
    got = metrics.compare(*(metrics.histogram(x, "v", v.bins.lo, v.bins.hi) for x in (v.rows, s)), missing=0.0)
    return got.select("key", F.round("original", 6).alias("original"), F.round("sample", 6).alias("sample"))


@query(finish(PICK + f"qo AS ({line_sql('(SELECT v, count(*) AS c FROM rows_ GROUP BY v)', 'v', 200)}),\nqs AS ({line_sql('(SELECT v, count(*) AS c FROM picked GROUP BY v)', 'v', 200)}),", "SELECT key, qo.value AS original, qs.value AS sample FROM qo FULL JOIN qs USING (key)"))
def quantile_diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, s = picked(spark, sf_dir)
    return metrics.qq_pairs(metrics.quantiles(v.rows, "v"), metrics.quantiles(s, "v"))


@query(finish(PICK, "SELECT CAST(count(*) AS BIGINT) AS n, round(CAST(sum(v) AS DOUBLE) / count(*), 6) AS mean, round(CAST(sum(CAST(v AS HUGEINT) * v) AS DOUBLE) / count(*) - (CAST(sum(v) AS DOUBLE) / count(*)) * (CAST(sum(v) AS DOUBLE) / count(*)), 0) AS variance FROM picked"))
def sample_moments(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.moments(picked(spark, sf_dir)[1], "v").select("n", F.round("mean", 6).alias("mean"), F.round("variance", 0).alias("variance"))


@query(finish(cells_sql("drift", 442, 200, 1, 4) + f"picked AS ({picked_sql()}),\np AS (SELECT sector, sum(sc * rep) / sum(sc) AS predicted FROM cells GROUP BY sector HAVING sum(sc) > 0),\na AS (SELECT sector, CAST(sum(v) AS DOUBLE) / count(*) AS actual FROM picked GROUP BY sector),", "SELECT sector AS key, round(predicted, 6) AS predicted, round(actual, 6) AS actual FROM p FULL JOIN a USING (sector)"))
def prediction_gap(spark: SparkSession, sf_dir: str) -> DataFrame:
    v, s = picked(spark, sf_dir, sectors=200)
    means = predict.predict_moments(cells(v, 1, 4)[0], ["sector"]).where("sc > 0").select(F.col("sector").alias("key"), F.col("mean").alias("value"))
    got = metrics.compare(means, metrics.sector_means(s, "v", v.n))
    return got.select("key", F.round("original", 6).alias("predicted"), F.round("sample", 6).alias("actual"))


# ---- five methods side by side ----------------------------------------------

METHODS = ("simple", "stratified", "kdtree", "big", "small")
KD = {"val": ("x", "y", "v"), "drift": ("x", "y", "v"), "price": ("X", "Y", "v")}


def five(spark: SparkSession, sf_dir: str, name: str, bins: int, num: int, den: int, depth: int = 8, sectors: int = 200) -> Variable:
    """The same rate by the three baselines and both index levels.

    The variable's rows are (rid, v, mask): bit i of the mask tells whether METHODS[i] takes a row.
    """
    v = variable(spark, sf_dir, name, bins, sectors)
    rows = v.rows.select("rid", *KD[name]).persist()  # read by every method; bins and sectors follow from it
    tree = baselines.kdtree_strata(rows, list(KD[name]), depth, n=v.n, held=True)
    sector, low, no = sector_by_number(F.col("rid"), v.n, sectors), v.bins.column(F.col("v")), F.lit(0)
    cut = {"simple": (no, no, 1), "stratified": (no, sector, sectors), "kdtree": (no, F.col("leaf"), 1 << depth), "big": (div(low, 10).cast("int"), sector, -(-bins // 10) * sectors), "small": (low, sector, bins * sectors)}
    tree = tree.select("rid", "v", "leaf").persist()
    tree.count()
    rows.unpersist()
    marked, found = tree, []
    for m in METHODS:
        bin_, part, cells = cut[m]
        of = tree.withColumns({"bin": bin_, "sector": part})
        if m == "simple":
            quotas = spark.createDataFrame([(0, 0, v.n, v.n * num // den)], "bin int, sector int, ones long, quota long")
        else:
            quotas = quota.cell_quotas(count_matrix(of), num, den, seed=SEED).persist()
        found.append(sampler.cell_ends(of, quotas, SEED, cells))
        marked = sampler.with_mark(marked.withColumns({"bin": bin_, "sector": part}), found[-1], m, SEED, cells)
    v.rows = hold(marked.select("rid", "v", sum((F.when(F.col(m), 1 << i).otherwise(0) for i, m in enumerate(METHODS)), F.lit(0)).cast("int").alias("mask")))
    for df in (tree, *found):
        df.unpersist()
    return v


def by_method(counts: DataFrame, keys: list[str], sums: list[str]) -> DataFrame:
    """Sums over all rows (`n_all`) and over each method's sample (`n_<method>`), from sums by mask."""
    taken = {"all": F.lit(True)} | {m: F.col("mask").bitwiseAND(1 << i) != 0 for i, m in enumerate(METHODS)}
    return counts.groupBy(*keys).agg(*(F.sum(F.when(t, F.col(c)).otherwise(0)).alias(f"{c}_{m}") for m, t in taken.items() for c in sums))


def value_steps(v: Variable) -> DataFrame:
    """Rows (v, n_*, upto_*): how often each value occurs in the original and the samples, and running sums."""
    counts = v.rows.where("v is not null").groupBy("v", "mask").agg(F.count(F.lit(1)).alias("n"))
    steps = by_method(counts, ["v"], ["n"]).persist()
    return metrics.cumulative(steps, columns={f"n_{m}": f"upto_{m}" for m in ("all", *METHODS)})


def gaps(steps: DataFrame) -> DataFrame:
    """Rows (method, ks): the measure of `metrics.ks` for all samples at once."""
    ends = steps.agg(*(F.max(f"upto_{m}").alias(f"end_{m}") for m in ("all", *METHODS)))
    # one row
    both = steps.crossJoin(F.broadcast(ends)).agg(*(F.max(F.abs(F.col("upto_all") / F.col("end_all") - F.try_divide(f"upto_{m}", f"end_{m}"))).alias(m) for m in METHODS))
    return both.select(F.inline(F.array(*(F.struct(F.lit(m).alias("method"), F.round(m, 6).alias("ks")) for m in METHODS))))


def sector_values(v: Variable, sectors: int = 200) -> DataFrame:
    """Rows (key, v_all, v_<method>...): means of each sector; null where a sample has no row."""
    wide = F.col("v").cast("decimal(38,0)")
    sums = v.rows.groupBy(sector_by_number(F.col("rid"), v.n, sectors).alias("key"), "mask").agg(F.count("v").alias("n"), F.sum(wide).cast("decimal(38,0)").alias("s"))
    sums = by_method(sums, ["key"], ["n", "s"])
    return sums.select("key", *(F.try_divide(F.col(f"s_{m}").cast("double"), f"n_{m}").alias(f"v_{m}") for m in ("all", *METHODS)))


def shares(v: Variable, intervals: int = 200) -> DataFrame:
    """Rows (key, v_all, v_<method>...): shares of rows in each value interval that has any."""
    counts = v.rows.where("v is not null").groupBy(interval_bin(F.col("v"), v.bins.lo, v.bins.hi, intervals).alias("key"), "mask").agg(F.count(F.lit(1)).alias("n"))
    counts = by_method(counts, ["key"], ["n"]).persist()
    ends = counts.agg(*(F.sum(f"n_{m}").alias(f"end_{m}") for m in ("all", *METHODS)))
    # one row
    return counts.crossJoin(F.broadcast(ends)).select("key", *(F.coalesce(F.try_divide(f"n_{m}", f"end_{m}"), F.lit(0.0)).alias(f"v_{m}") for m in ("all", *METHODS)))


def pairs(values: DataFrame, m: str) -> DataFrame:
    return values.select("key", F.col("v_all").alias("original"), F.col(f"v_{m}").alias("sample"), F.abs(F.col("v_all") - F.col(f"v_{m}")).alias("abs_diff"))


def signals(v: Variable) -> DataFrame:
    """Rows (method, snr, empty) of the sector means."""
    means = sector_values(v).persist()
    return union({m: metrics.snr(pairs(means, m)).select(F.round("snr", 3).alias("snr"), "empty") for m in METHODS})


def five_sql(name: str, bins: int, num: int, den: int, depth: int = 8, sectors: int = 200) -> str:
    """CTEs `s_<method>` with (rid, v), and rows_ with n."""
    out = variable_sql(name, bins, sectors) + f"quotas AS ({carried_sql(num, den)}),\ns_small AS (SELECT rid, v FROM ({picked_sql()})),\n"
    out += "rows_h AS (SELECT rows_.* REPLACE (CAST(bin // 10 AS INTEGER) AS bin) FROM rows_),\nmatrix_h AS (SELECT bin, sector, CAST(count(*) AS BIGINT) AS ones FROM rows_h GROUP BY bin, sector),\n"
    out += f"quotas_h AS ({carried_sql(num, den, matrix='matrix_h')}),\ns_big AS (SELECT rid, v FROM ({picked_sql('quotas_h', 'rows_h')})),\n"
    out += f"s_simple AS (SELECT rid, v FROM (SELECT rid, v, n, row_number() OVER (ORDER BY {KEY_SQL}, rid) AS place FROM base) WHERE place <= n * {num} // {den}),\n"
    strata = _stratified_sql("base", f"CAST(rid * {sectors} // n AS INTEGER)", num, den)
    out += strata.replace("strata AS", "strata_s AS").replace("FROM strata", "FROM strata_s").replace("matrix AS", "matrix_s AS").replace("FROM matrix", "FROM matrix_s").replace("quotas AS", "quotas_s AS").replace("JOIN quotas", "JOIN quotas_s").replace("picked AS", "s_stratified AS")
    tree = kd_sql(name, KD[name], depth)
    out += tree[tree.index("kd0 AS") :]
    leaf = _stratified_sql(f"kd{depth}", "leaf", num, den)
    out += leaf.replace("strata AS", "strata_k AS").replace("FROM strata", "FROM strata_k").replace("matrix AS", "matrix_k AS").replace("FROM matrix", "FROM matrix_k").replace("quotas AS", "quotas_k AS").replace("JOIN quotas", "JOIN quotas_k").replace("picked AS", "s_kdtree AS")
    return out


def union(parts: dict[str, DataFrame]) -> DataFrame:
    frames = [df.select(F.lit(m).alias("method"), *df.columns) for m, df in parts.items()]
    out = frames[0]
    for frame in frames[1:]:
        out = out.unionByName(frame)
    return out


def _ks_select() -> str:
    """Gaps only change at values of the original, which holds every sample."""
    parts = []
    for m in METHODS:
        parts.append(f"SELECT '{m}' AS method, round(max(abs(a / na - b / nb)), 6) AS ks FROM (SELECT v, CAST(sum(c) OVER w AS DOUBLE) AS a, CAST(sum(d) OVER w AS DOUBLE) AS b, CAST(sum(c) OVER () AS DOUBLE) AS na, CAST(sum(d) OVER () AS DOUBLE) AS nb FROM (SELECT v, sum(c) AS c, sum(d) AS d FROM (SELECT v, 1 AS c, 0 AS d FROM rows_ UNION ALL SELECT v, 0, 1 FROM s_{m}) GROUP BY v) WINDOW w AS (ORDER BY v ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW))")
    return " UNION ALL ".join(parts)


def _ks_sql(name: str, bins: int, num: int, den: int) -> str:
    return finish(five_sql(name, bins, num, den), _ks_select())


def _ks(name: str, bins: int, num: int, den: int):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return gaps(value_steps(five(spark, sf_dir, name, bins, num, den)))

    return run


query(_ks_sql("val", 442, 1, 8), "ks_methods_events")(_ks("val", 442, 1, 8))
query(_ks_sql("drift", 442, 1, 4), "ks_methods_drift")(_ks("drift", 442, 1, 4))
query(_ks_sql("price", 670, 1, 100), "ks_methods_price")(_ks("price", 670, 1, 100))


MEANS_OF_SECTORS = "mo AS (SELECT CAST(rid * 200 // n AS INTEGER) AS key, CAST(sum(v) AS DOUBLE) / count(*) AS o FROM rows_ GROUP BY 1),\nnn AS (SELECT max(n) AS n FROM rows_),\n"


def _snr_select() -> str:
    parts = [f"SELECT '{m}' AS method, round(10 * log10(var_pop(o) / avg((o - s) * (o - s))), 3) AS snr, CAST(count(*) FILTER (WHERE s IS NULL) AS BIGINT) AS empty FROM mo LEFT JOIN (SELECT CAST(rid * 200 // nn.n AS INTEGER) AS key, CAST(sum(v) AS DOUBLE) / count(*) AS s FROM s_{m}, nn GROUP BY 1) USING (key)" for m in METHODS]
    return " UNION ALL ".join(parts)


def _snr_sql(name: str, bins: int, num: int, den: int) -> str:
    return finish(five_sql(name, bins, num, den) + MEANS_OF_SECTORS, _snr_select())


def _snr(name: str, bins: int, num: int, den: int):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return signals(five(spark, sf_dir, name, bins, num, den))

    return run


query(_snr_sql("drift", 442, 1, 4), "snr_methods_drift")(_snr("drift", 442, 1, 4))
query(_snr_sql("price", 670, 1, 4), "snr_methods_price")(_snr("price", 670, 1, 4))


def rounded(value: Column, digits: int) -> Column:
    """`round` as the SQL does it: the product in doubles decides, not the decimal text of the value."""
    return F.round(value * float(10**digits)) / float(10**digits)


def _accuracy(name: str, bins: int, num: int, den: int):
    """Mean absolute difference of sector means, histogram and quantiles for each method."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        v = five(spark, sf_dir, name, bins, num, den)
        steps = value_steps(v).persist()
        lines = {m: metrics.line(steps.select("v", F.col(f"n_{m}").alias("n"), F.col(f"upto_{m}").alias("upto")), 200) for m in ("all", *METHODS)}
        means, parts = sector_values(v).persist(), shares(v).persist()
        measure = {
            "sector": (lambda m: pairs(means, m), 1),
            "histogram": (lambda m: pairs(parts, m), 8),
            "quantile": (lambda m: metrics.compare(lines["all"], lines[m]), 1),
        }
        out = None
        for what, (f, digits) in measure.items():
            part = union({m: f(m).agg(rounded(F.avg("abs_diff"), digits).alias("value")) for m in METHODS}).withColumn("measure", F.lit(what))
            out = part if out is None else out.unionByName(part)
        return out

    return run


def _accuracy_sql(name: str, bins: int, num: int, den: int) -> str:
    ctes = five_sql(name, bins, num, den) + "nn AS (SELECT max(n) AS n FROM rows_),\nmo AS (SELECT CAST(rid * 200 // n AS INTEGER) AS key, CAST(sum(v) AS DOUBLE) / count(*) AS o FROM rows_ GROUP BY 1),\nho AS (SELECT CAST((v - lo) * 200 // (hi - lo + 1) AS INTEGER) AS key, count(*) / max(n)::DOUBLE AS o FROM rows_, span GROUP BY 1),\n"
    ctes += f"qo AS ({line_sql('(SELECT v, count(*) AS c FROM rows_ GROUP BY v)', 'v', 200)}),\n"
    parts = []
    for m in METHODS:
        parts.append(f"SELECT '{m}' AS method, round(avg(abs(o - s)), 1) AS value, 'sector' AS measure FROM mo JOIN (SELECT CAST(rid * 200 // nn.n AS INTEGER) AS key, CAST(sum(v) AS DOUBLE) / count(*) AS s FROM s_{m}, nn GROUP BY 1) USING (key)")
        parts.append(f"SELECT '{m}', round(avg(abs(o - coalesce(s, 0))), 8), 'histogram' FROM ho LEFT JOIN (SELECT CAST((v - lo) * 200 // (hi - lo + 1) AS INTEGER) AS key, count(*) / (SELECT count(*) FROM s_{m})::DOUBLE AS s FROM s_{m}, span GROUP BY 1) USING (key)")
        parts.append(f"SELECT '{m}', round(avg(abs(qo.value - q.value)), 1), 'quantile' FROM qo JOIN ({line_sql(f'(SELECT v, count(*) AS c FROM s_{m} GROUP BY v)', 'v', 200)}) q USING (key)")
    return finish(ctes, " UNION ALL ".join(parts))


query(_accuracy_sql("drift", 442, 1, 4), "w3_accuracy_events")(_accuracy("drift", 442, 1, 4))
query(_accuracy_sql("price", 670, 1, 100), "w4_accuracy_price")(_accuracy("price", 670, 1, 100))


PUBLISHED = {"25": (1, 4), "12_5": (1, 8), "1": (1, 100), "0_1": (1, 1000)}


def _tables_sql(name: str, bins: int, num: int, den: int) -> str:
    """Both tables of the comparison at one rate: the gap of the distributions and the signal over the noise of sector means."""
    ctes = five_sql(name, bins, num, den) + MEANS_OF_SECTORS + f"gaps AS ({_ks_select()}),\nsignals AS ({_snr_select()}),\n"
    return finish(ctes, "SELECT method, ks, snr, empty FROM gaps JOIN signals USING (method)")


def _tables(name: str, bins: int, num: int, den: int):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        v = five(spark, sf_dir, name, bins, num, den)
        return gaps(value_steps(v)).join(signals(v), "method")

    return run


for _name, _bins in (("drift", 442), ("price", 670)):
    for _label, (_num, _den) in PUBLISHED.items():
        query(_tables_sql(_name, _bins, _num, _den), f"w5_w6_{_name}_{_label}")(_tables(_name, _bins, _num, _den))


# ---- clustering -------------------------------------------------------------

XYZ = ("VX", "VY", "VZ")


def kmeans_sql(source: str, starts: str, k: int, rounds: int, tag: str) -> str:
    """Unrolled iterations: CTEs `<tag>c0` (starts) to `<tag>c<rounds>`."""
    out = f"{tag}c0 AS (SELECT CAST(row_number() OVER (ORDER BY {KEY_SQL}, rid) - 1 AS INTEGER) AS cluster, " + ", ".join(f"CAST({d} AS DOUBLE) AS {d}" for d in XYZ) + f" FROM {starts} ORDER BY {KEY_SQL}, rid LIMIT {k}),\n"
    gap = " + ".join(f"(CAST(p.{d} AS DOUBLE) - c.{d}) * (CAST(p.{d} AS DOUBLE) - c.{d})" for d in XYZ)
    for i in range(1, rounds + 1):
        out += f"{tag}a{i} AS (SELECT rid, {', '.join(XYZ)}, cluster FROM (SELECT p.rid, {', '.join('p.' + d for d in XYZ)}, c.cluster, row_number() OVER (PARTITION BY p.rid ORDER BY {gap}, c.cluster) AS near FROM {source} p, {tag}c{i - 1} c) WHERE near = 1),\n"
        out += f"{tag}c{i} AS (SELECT c.cluster, " + ", ".join(f"coalesce(m.{d}, c.{d}) AS {d}" for d in XYZ) + f" FROM {tag}c{i - 1} c LEFT JOIN (SELECT cluster, " + ", ".join(f"CAST(sum({d}) AS DOUBLE) / count(*) AS {d}" for d in XYZ) + f" FROM {tag}a{i} GROUP BY cluster) m USING (cluster)),\n"
    return out


@query(finish(base_sql("price") + kmeans_sql("base", "base", 4, 3, "o"), "SELECT cluster, " + ", ".join(f"round({d}, 2) AS {d}" for d in XYZ) + " FROM oc3"))
def kmeans_centers_3it(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, _ = base(spark, sf_dir, "price")
    got = kmeans.lloyd(rows.cache(), list(XYZ), 4, 3, seed=SEED)
    return got.select("cluster", *(F.round(d, 2).alias(d) for d in XYZ))


W7 = TRIPLE_SQL + "matrix AS (SELECT bin, sector, CAST(count(*) AS BIGINT) AS ones FROM triples GROUP BY bin, sector),\n" + f"quotas AS ({carried_sql(1, 8)}),\npicked AS ({picked_sql(rows='triples')}),\n"


@query(finish(W7 + kmeans_sql("base", "base", 4, 3, "o") + kmeans_sql("picked", "base", 4, 3, "s"), "SELECT round(avg(sqrt(" + " + ".join(f"(o.{d} - s.{d}) * (o.{d} - s.{d})" for d in XYZ) + ")), 1) AS distance FROM oc3 o JOIN sc3 s USING (cluster)"))
def kmeans_center_distance(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, _ = triples(spark, sf_dir)
    rows = rows.cache()
    start = kmeans.first_centers(rows, list(XYZ), 4, SEED)
    part = sampler.sample(rows, count_matrix(rows), 1, 8, SEED).cache()
    a, b = (kmeans.lloyd(x, list(XYZ), 4, 3, start) for x in (rows, part))
    return metrics.center_distance(a, b, list(XYZ)).select(F.round("distance", 1).alias("distance"))


W7_METHODS = ("simple", "stratified", "kdtree", "index")


def four(rows: DataFrame, n: int, rates: list[tuple[int, int]], sectors: int = 20, depth: int = 7) -> DataFrame:
    """Rows (VX, VY, VZ, mask) of `triples` with their draws: bit j * len(rates) + i of the mask tells whether W7_METHODS[j] takes a row at rates[i].

    All orders are by the same keys, so one draw a row serves every sample, and the samples'
    ends are found together. No sample is moved.
    """
    tree = baselines.kdtree_strata(rows, ["X", "Y", *XYZ], depth, n=n, held=True)
    tree = hold(tree.select("rid", *XYZ, "bin", "sector", "draw", F.col("leaf").cast("int").alias("leaf")))
    no = F.lit(0)
    cut = {"simple": (no, no), "stratified": (no, F.col("sector")), "kdtree": (no, F.col("leaf")), "index": (F.col("bin"), F.col("sector"))}
    # the method's number leads the bin, so cells of all methods are told apart
    at = {m: (bin_.cast("long") * len(cut) + j, sector.cast("int")) for j, (m, (bin_, sector)) in enumerate(cut.items())}
    spread = tree.select("rid", "draw", F.inline(F.array(*(F.struct(b.alias("bin"), s.alias("sector")) for b, s in at.values()))))
    matrix = spread.groupBy("bin", "sector").agg(F.count(F.lit(1)).alias("ones")).persist()
    quotas = None
    for j, m in enumerate(cut):
        part = quota.quotas_at(matrix.where(F.pmod("bin", F.lit(len(cut))) == j), rates, SEED)
        if m == "simple":
            takes = F.array(*(F.lit(n * num // den).cast("long") for num, den in rates))
            part = part.withColumn("quota", F.get(takes, F.col("rate")))
        quotas = part if quotas is None else quotas.unionByName(part)
    quotas = quotas.persist()
    cells = quotas.count()
    ends = sampler.cell_ends(spread, quotas, SEED, cells, ("rate",), "draw").persist()
    marked, mask = tree, F.lit(0)
    for j, (b, s) in enumerate(at.values()):
        placed = marked.withColumns({"_bin": F.col("bin"), "_sector": F.col("sector"), "bin": b, "sector": s})
        placed = sampler.with_marks(placed, ends, len(rates), "draw", SEED, cells).withColumnRenamed("marks", f"marks{j}")
        marked = placed.withColumns({"bin": F.col("_bin"), "sector": F.col("_sector")}).drop("_bin", "_sector")
        mask = mask + F.col(f"marks{j}") * (1 << j * len(rates))
    marked = hold(marked.select(*XYZ, mask.cast("int").alias("mask")))
    for df in (matrix, quotas, ends):
        df.unpersist()
    return marked


@query()
def w7_center_distances(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mean distance of centres, four methods at four rates, 10 clusters and 10 iterations."""
    rows, n = triples(spark, sf_dir)
    rates, dims = list(PUBLISHED.values()), list(XYZ)
    rows = hold(rows.select("rid", "X", "Y", *XYZ, "bin", F.col("sector").cast("int").alias("sector"), sampler.draws(SEED).alias("draw")))
    start = kmeans.first_centers(rows, dims, 10, SEED)
    runs = [(m, den) for m in W7_METHODS for _, den in rates]
    whole, *samples = kmeans.lloyd_samples(four(rows, n, rates), dims, 10, 10, start, len(runs))
    places = ", ".join(f"{d} double" for d in dims)
    a = spark.createDataFrame([(i, *c) for i, c in enumerate(whole)], f"cluster int, {places}")
    b = spark.createDataFrame([(m, den, i, *c) for (m, den), centers in zip(runs, samples, strict=True) for i, c in enumerate(centers)], f"method string, den int, cluster int, {places}")
    # one task adds up, in one order
    return metrics.center_distance(a, b.coalesce(1), dims, by=("method", "den")).select("method", "distance", "den")


# ---- costs ------------------------------------------------------------------


@query("WITH n AS (SELECT count(*) AS n FROM events), r AS (SELECT * FROM (VALUES (1000), (125), (10), (1)) t(permille)), b AS (SELECT * FROM (VALUES (10), (100)) t(mbps)) SELECT permille, mbps, CAST(n * permille // 1000 AS BIGINT) AS rows, round(CAST(n * permille // 1000 * 40 AS DOUBLE) / (mbps * 1000000.0), 9) AS transfer_s FROM n, r, b")
def w1_remote_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows and seconds to send a sample of each rate, at two bandwidths; measured times are in bench.py."""
    n = tables.read(spark, sf_dir, "events").count()
    rows = [(p, b, n * p // 1000, round(remote.transfer_seconds(n * p // 1000 * 40, b), 9)) for p in (1000, 125, 10, 1) for b in (10, 100)]
    return spark.createDataFrame(rows, "permille int, mbps int, rows long, transfer_s double")


@query(finish(variable_sql("price", 670, 1) + "d AS (SELECT unnest(range(1, 11)) AS tenth),\nlim AS (SELECT tenth, lo + (hi - lo + 1) * tenth // 10 - 1 AS top, lo, hi FROM d, span),", "SELECT CAST(tenth AS INTEGER) AS tenth, CAST((SELECT count(DISTINCT bin) FROM rows_ WHERE bin <= (top - l.lo) * 670 // (l.hi - l.lo + 1)) AS BIGINT) AS bins, CAST((SELECT count(*) FROM rows_ WHERE v <= top) AS BIGINT) AS rows FROM lim l"))
def w13_value_subsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bins touched and rows kept as the value range widens; the index read shrinks with it."""
    v = variable(spark, sf_dir, "price", 670, 1)
    lo, hi = v.bins.lo, v.bins.hi
    counts = v.rows.groupBy("bin").agg(F.count(F.lit(1)).alias("n"))
    tops = {t: lo + (hi - lo + 1) * t // 10 - 1 for t in range(1, 11)}
    hit = {t: len(sum(touched(f"v <= {top}", "v", v.bins), [])) for t, top in tops.items()}
    limits = spark.createDataFrame([(t, top, hit[t]) for t, top in tops.items()], "tenth int, top long, touched int")
    rows = v.rows.select("v").join(F.broadcast(limits.select("tenth", "top")), F.col("v") <= F.col("top")).groupBy("tenth").agg(F.count(F.lit(1)).alias("rows"))  # ten rows
    occupied = counts.join(F.broadcast(limits.select("tenth", "touched")), F.col("bin") < F.col("touched")).groupBy("tenth").agg(F.count(F.lit(1)).alias("bins"))
    return occupied.join(rows, "tenth").select("tenth", "bins", "rows")


@query(finish(variable_sql("price", 67, 1), "SELECT CAST(tenth AS INTEGER) AS tenth, CAST(count(DISTINCT bin) AS BIGINT) AS bins, CAST(count(*) AS BIGINT) AS rows FROM rows_, (SELECT unnest(range(1, 11)) AS tenth) WHERE rid < n * tenth // 10 GROUP BY tenth"))
def w14_space_subsets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bins and rows of growing runs of positions: all bitvectors are still touched."""
    v = variable(spark, sf_dir, "price", 67, 1)
    tenths = spark.createDataFrame([(t, v.n * t // 10) for t in range(1, 11)], "tenth int, stop long")
    return v.rows.join(F.broadcast(tenths), F.col("rid") < F.col("stop")).groupBy("tenth").agg(F.countDistinct("bin").alias("bins"), F.count(F.lit(1)).alias("rows"))  # ten rows


def _sweep_sql() -> str:
    """Largest gap of a bin's total from its share, for several numbers of bins and sectors."""
    parts, ctes = [], base_sql("val") + "span AS (SELECT min(v) AS lo, max(v) AS hi FROM base),\n"
    for m in (10, 40, 442):
        for s in (1, 20, 200):
            ctes += f"mx{m}_{s} AS (SELECT CAST((v - lo) * {m} // (hi - lo + 1) AS INTEGER) AS bin, CAST(rid * {s} // n AS INTEGER) AS sector, CAST(count(*) AS BIGINT) AS ones FROM base, span GROUP BY 1, 2),\nqx{m}_{s} AS ({carried_sql(1, 8, matrix=f'mx{m}_{s}')}),\n"
            parts.append(f"SELECT {m} AS bins, {s} AS sectors, CAST(count(*) AS BIGINT) AS cells, CAST(sum(quota) AS BIGINT) AS rows, (SELECT round(max(abs(q - o / 8.0::DOUBLE)), 6) FROM (SELECT sum(quota) AS q, sum(ones) AS o FROM qx{m}_{s} GROUP BY bin)) AS bin_gap, (SELECT round(max(abs(q - o / 8.0::DOUBLE)), 6) FROM (SELECT sum(quota) AS q, sum(ones) AS o FROM qx{m}_{s} GROUP BY sector)) AS sector_gap FROM qx{m}_{s}")
    return finish(ctes, " UNION ALL ".join(parts))


@query(_sweep_sql())
def w19_bin_and_sector_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for m in (10, 40, 442):
        for s in (1, 20, 200):
            quotas = quota.cell_quotas(variable(spark, sf_dir, "val", m, s).matrix, 1, 8, seed=SEED)
            gap = lambda by, q=quotas: q.groupBy(by).agg((F.sum("quota") - F.sum("ones") / 8).alias("g")).agg(F.round(F.max(F.abs("g")), 6).alias(f"{by}_gap"))
            part = quotas.agg(F.lit(m).alias("bins"), F.lit(s).alias("sectors"), F.count(F.lit(1)).alias("cells"), F.sum("quota").alias("rows")).crossJoin(gap("bin")).crossJoin(gap("sector"))
            out = part if out is None else out.unionByName(part)
    return out


@query(finish("d AS (SELECT doc_id AS rid, n_chars AS v, count(*) OVER () AS n FROM documents),\nspan AS (SELECT min(v) AS lo, max(v) AS hi FROM d),\ni AS (SELECT (v - lo) * 20 // (hi - lo + 1) AS bin, count(*) AS c FROM d, span GROUP BY 1),", "SELECT CAST(max(c) AS BIGINT) AS largest, CAST(count(*) AS BIGINT) AS occupied FROM i"))
def w20_equal_interval_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Equal intervals over a heavy tail: most rows in one bin."""
    rows = tables.doc_lengths(spark, sf_dir)
    bins = binning.equal_interval_bins(rows, "n_chars", 20)
    return rows.groupBy(bins.column(F.col("n_chars")).alias("bin")).agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("largest"), F.count(F.lit(1)).alias("occupied"))


@query()
def w20_equal_density_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = tables.doc_lengths(spark, sf_dir)
    bins = binning.equal_density_bins(rows, "n_chars", 20)
    return rows.groupBy(bins.column(F.col("n_chars")).alias("bin")).agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("largest"), F.count(F.lit(1)).alias("occupied"))


@query(finish(variable_sql("val", 442, 200), "SELECT CAST(max(n) AS BIGINT) AS sample_generation, CAST(count(DISTINCT bin) AS BIGINT) AS predict_moments, CAST(count(DISTINCT (bin, sector)) AS BIGINT) AS predict_sectors, CAST(max(n) // 8 AS BIGINT) AS measure_moments FROM rows_"))
def w17_cost_counters(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 442, 200)
    return v.matrix.agg(F.lit(v.n).cast("long").alias("sample_generation"), F.countDistinct("bin").alias("predict_moments"), F.count(F.lit(1)).alias("predict_sectors"), F.lit(v.n // 8).cast("long").alias("measure_moments"))


@query(finish(variable_sql("val", 442, 20) + f"quotas AS ({carried_sql(1, 8)}),\nb AS (SELECT bin, sum(ones) AS o, sum(quota) AS q FROM quotas GROUP BY bin),", "SELECT round(max(abs(a / na - c / nc)), 6) AS ks FROM (SELECT CAST(sum(o) OVER w AS DOUBLE) AS a, CAST(sum(q) OVER w AS DOUBLE) AS c, CAST(sum(o) OVER () AS DOUBLE) AS na, CAST(sum(q) OVER () AS DOUBLE) AS nc FROM b WINDOW w AS (ORDER BY bin ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW))"))
def ks_predicted(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 442, 20)
    return metrics.ks_binned(quota.cell_quotas(v.matrix, 1, 8, seed=SEED)).select(F.round("ks", 6).alias("ks"))


@query(finish(variable_sql("val", 442, 20), "SELECT CAST(bin // 10 AS INTEGER) AS bin, sector, CAST(sum(ones) AS BIGINT) AS ones FROM matrix GROUP BY bin // 10, sector"))
def coarse_count_matrix(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 442, 20)
    return coarse_matrix(v.matrix, binning.coarsen(binning.catalog(v.rows, "v"), 10))


@query(finish(variable_sql("val", 442, 1), "SELECT CAST((v - lo) * 200 // (hi - lo + 1) AS INTEGER) AS interval, CAST(count(*) AS BIGINT) AS rows FROM rows_, span GROUP BY 1"))
def value_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 442, 1)
    return v.rows.groupBy(interval_bin(F.col("v"), v.bins.lo, v.bins.hi, 200).alias("interval")).agg(F.count(F.lit(1)).alias("rows"))


@query(finish(variable_sql("val", 442, 1), "SELECT CAST(count(*) * 4096 AS BIGINT) AS bytes, CAST(sum(c) AS BIGINT) AS ones FROM (SELECT bin, rid // 32768 AS chunk, count(*) AS c FROM rows_ GROUP BY 1, 2)"))
def index_bitmap_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = build_index(variable(spark, sf_dir, "val", 442, 1).rows)
    return rows.agg(F.sum(F.length("bits")).alias("bytes"), F.sum("ones").alias("ones"))


@query(finish(variable_sql("val", 442, 200) + REPS_SQL, "SELECT round(sum(ones * rep) / sum(ones), 6) AS mean, round(sum(ones) / 8.0::DOUBLE, 3) AS sc FROM matrix JOIN reps USING (bin)"))
def predict_fractional(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The plain form: shares are not rounded, so the mean does not depend on the rate."""
    v = variable(spark, sf_dir, "val", 442, 200)
    got = predict.predict_moments(predict.with_rep(predict.predicted_counts(v.matrix, 1, 8), whole_reps(v.rows)))
    return got.select(F.round("mean", 6).alias("mean"), F.round("sc", 3).alias("sc"))


@query(finish(cells_sql("val", 442, 20, 1, 8), "SELECT q.bin, q.sector, q.quota FROM quotas q"))
def predicted_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 442, 20)
    return predict.predicted_counts(v.matrix, 1, 8, "integer", seed=SEED).select("bin", "sector", F.col("sc").cast("long").alias("quota"))


@query(
    finish(
        PICK + MEANS_SQL.format(p="picked") + "big AS (SELECT rows_.* REPLACE (CAST(bin // 10 AS INTEGER) AS bin) FROM rows_),\nmatrix_b AS (SELECT bin, sector, CAST(count(*) AS BIGINT) AS ones FROM big GROUP BY bin, sector),\n" + f"quotas_b AS ({carried_sql(1, 4, matrix='matrix_b')}),\npicked_b AS ({picked_sql('quotas_b', 'big')}),\n"
        "mb AS (SELECT CAST(rid * 200 // n AS INTEGER) AS key, CAST(sum(v) AS DOUBLE) / count(*) AS s FROM picked_b GROUP BY 1),\na AS (SELECT avg(d) AS x FROM md),\nb AS (SELECT avg(abs(mo.o - mb.s)) AS x FROM mo JOIN mb USING (key)),",
        "SELECT round(a.x, 3) AS area_a, round(b.x, 3) AS area_b, CASE WHEN a.x < b.x THEN 'a' WHEN b.x < a.x THEN 'b' ELSE 'tie' END AS better FROM a, b",
    )
)
def cfp_small_against_big(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Which of the two index levels has the sector means nearer to the original's."""
    v, small = picked(spark, sf_dir)
    _, big = picked(spark, sf_dir, group=10)
    whole = metrics.sector_means(v.rows, "v", v.n)
    a, b = (metrics.compare(whole, metrics.sector_means(s, "v", v.n)) for s in (small, big))
    return metrics.cfp_compare(a, b).select(F.round("area_a", 3).alias("area_a"), F.round("area_b", 3).alias("area_b"), "better")
