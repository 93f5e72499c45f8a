import numpy as np
import pytest
from pyspark.sql import functions as F

from binstrata.functions.expressions import sector_by_number
from binstrata.operators import baselines, kmeans, metrics, predict, quota, remote, sampler
from binstrata.operators.binning import catalog, equal_interval_bins, medians, with_representative
from binstrata.operators.index import count_matrix


@pytest.fixture(scope="module")
def values():
    return np.random.default_rng(5).gamma(2.0, 500.0, 2000).astype(int)


@pytest.fixture(scope="module")
def rows(spark, values):
    df = spark.createDataFrame([(i, int(v)) for i, v in enumerate(values)], "rid long, v long")
    bins = equal_interval_bins(df, "v", 40)
    return df.withColumn("bin", bins.column(F.col("v"))).withColumn("sector", sector_by_number(F.col("rid"), 2000, 8)).cache()


def as_dict(df):
    return {r.key: r.value for r in df.collect()}


def test_moments_means_histogram_quantiles(rows, values):
    m = metrics.moments(rows, "v").first()
    assert (m.n, m.mean, m.variance) == (2000, pytest.approx(values.mean()), pytest.approx(values.var()))
    assert as_dict(metrics.sector_means(rows, "v", 2000, 8)) == pytest.approx({s: values[s * 250 : s * 250 + 250].mean() for s in range(8)})
    lo, hi = int(values.min()), int(values.max())
    keys, counts = np.unique((values - lo) * 20 // (hi - lo + 1), return_counts=True)
    assert as_dict(metrics.histogram(rows, "v", lo, hi, 20)) == pytest.approx(dict(zip(keys.tolist(), (counts / 2000).tolist(), strict=True)))
    ordered = np.sort(values)
    for q in (1, 7, 200, 3000):
        assert as_dict(metrics.quantiles(rows, "v", q)) == {j: float(ordered[2000 * j // q]) for j in range(q)}


def test_ks_snr_cfp(spark, rows, values):
    part = rows.where("rid % 5 = 0")
    grid = np.unique(values)
    gap = max(abs((values <= g).mean() - (values[::5] <= g).mean()) for g in grid)
    assert metrics.ks(rows, part, "v").first().ks == pytest.approx(gap)
    assert metrics.ks(rows, rows, "v").first().ks == 0
    a = np.array([values[s * 250 : s * 250 + 250].mean() for s in range(8)])
    b = np.array([values[s * 250 : s * 250 + 250][::5].mean() for s in range(8)])
    diffs = metrics.compare(metrics.sector_means(rows, "v", 2000, 8), metrics.sector_means(part, "v", 2000, 8))
    assert metrics.snr(diffs, "ratio").first().snr == pytest.approx(a.var() / ((a - b) ** 2).mean())
    assert metrics.snr(diffs).first().snr == pytest.approx(10 * np.log10(a.var() / ((a - b) ** 2).mean()))
    d = sorted(abs(a - b))
    got = {r.x: r.fraction for r in metrics.cfp(diffs).collect()}
    assert [got[x] for x in sorted(got)] == pytest.approx([i / 8 for i in range(len(d))])
    assert metrics.cfp_compare(diffs, diffs).first().better == "tie"


def test_prediction_equals_the_sample_for_distinct_bins(spark):
    df = spark.range(1600).select(F.col("id").alias("rid"), (F.col("id") % 8).alias("v"), (F.col("id") % 8).cast("int").alias("bin"), F.expr("cast(id div 400 as int)").alias("sector"))
    matrix = count_matrix(df, "v")
    picked = sampler.sample(df, matrix, 1, 10)
    reps = with_representative(catalog(df, "v"))
    for mode in ("fractional", "integer"):
        cells = predict.with_rep(predict.predicted_counts(matrix, 1, 10, mode), reps)
        told, seen = predict.predict_moments(cells).first(), metrics.moments(picked, "v").first()
        assert (told["mean"], told["variance"]) == (pytest.approx(seen["mean"]), pytest.approx(seen["variance"]))
        assert {r.sector: r["mean"] for r in predict.predict_moments(cells, ["sector"]).collect()} == pytest.approx(as_dict(metrics.sector_means(picked, "v", 1600, 4)))
        assert as_dict(predict.predict_histogram(cells, 0, 7, 8)) == pytest.approx(as_dict(metrics.histogram(picked, "v", 0, 7, 8)))
    quotas = quota.cell_quotas(matrix, 1, 10)
    assert as_dict(predict.predict_quantiles(quotas, reps, 16)) == as_dict(metrics.quantiles(picked, "v", 16))
    assert predict.standard_error(quotas).first().standard_error == pytest.approx(0.0)


def test_bounds_hold(rows):
    matrix = count_matrix(rows, "v")
    picked = sampler.sample(rows, matrix, 1, 5, 2)
    seen = metrics.moments(picked, "v").first()
    ends = with_representative(catalog(rows, "v")).select("bin", "rep", F.col("least").cast("double").alias("lower"), F.col("greatest").cast("double").alias("upper"))
    told = predict.bounds(predict.with_rep(predict.predicted_counts(matrix, 1, 5, "integer", seed=2), ends), ends).first()
    assert told.mean_lower <= seen["mean"] <= told.mean_upper
    assert told.variance_least <= seen["variance"] <= told.variance_most
    assert told.variance_least <= told.variance_rep


def test_rate_choice(rows):
    matrix = count_matrix(rows, "v")
    got = predict.choose_rate(matrix, [(1, 50), (1, 10), (1, 2)], 10.0).orderBy("den").collect()
    errors = [r.standard_error for r in got]
    assert errors == sorted(errors) and sum(r.chosen for r in got) == 1


def test_medians(rows, values):
    bins = np.array([r.bin for r in rows.orderBy("rid").collect()])
    got = {r.bin: r.rep for r in medians(rows, "v").collect()}
    assert got == {int(b): float(np.sort(values[bins == b])[(np.sum(bins == b) - 1) // 2]) for b in np.unique(bins)}


def test_kmeans_against_numpy(spark):
    draw = np.random.default_rng(1)
    points = np.vstack([draw.normal(c, 30, (150, 2)) for c in (0, 500, 1000)]).astype(int)
    df = spark.createDataFrame([(i, int(a), int(b)) for i, (a, b) in enumerate(points)], "rid long, a long, b long")
    start = kmeans.first_centers(df, ["a", "b"], 4, 3)
    centers = np.array(start)
    for _ in range(5):
        near = ((points[:, None] - centers) ** 2).sum(axis=2).argmin(axis=1)
        centers = np.array([points[near == i].mean(axis=0) if (near == i).any() else centers[i] for i in range(4)])
    got = kmeans.lloyd(df, ["a", "b"], 4, 5, start)
    assert np.allclose([(r.a, r.b) for r in got.orderBy("cluster").collect()], centers)
    moved = got.withColumn("a", F.col("a") + 3).withColumn("b", F.col("b") + 4)
    assert metrics.center_distance(got, moved, ["a", "b"]).first().distance == pytest.approx(5.0)
    assert metrics.center_distance(got, moved.withColumn("cluster", 3 - F.col("cluster")), ["a", "b"], "greedy").first().distance == pytest.approx(5.0)
    assert kmeans.lloyd(df.limit(0), ["a", "b"], 4, 2).count() == 0


def test_index_beats_baselines_on_values(rows):
    """Means over seeds: gaps of the cumulative distributions, small bins < big bins < simple sampling."""
    matrix = count_matrix(rows)
    big = rows.withColumn("bin", F.expr("cast(bin div 10 as int)"))
    score = {"small": [], "big": [], "simple": []}
    for seed in range(4):
        score["small"].append(metrics.ks(rows, sampler.sample(rows, matrix, 1, 10, seed), "v").first().ks)
        score["big"].append(metrics.ks(rows, sampler.sample(big, count_matrix(big), 1, 10, seed), "v").first().ks)
        score["simple"].append(metrics.ks(rows, baselines.simple_random(rows, 1, 10, seed), "v").first().ks)
    small, large, simple = (np.mean(score[k]) for k in ("small", "big", "simple"))
    assert small < large < simple


def test_cost_model():
    assert remote.transfer_seconds(10_000_000, 10) == 1.0
    assert remote.remote_cost(1000, 40, 10, 1.0, 2.0) == pytest.approx(3.004)
    assert remote.total_time(5.0, 1.0, 3, True) == 8.0 and remote.total_time(5.0, 1.0, 3, False) == 18.0
    assert remote.cost_counters(100, 5, 4, 10)["predict_sectors"] == 20
