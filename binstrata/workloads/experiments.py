"""The timed experiments: remote analysis, generation and error times, subsets, parallel blocks, preprocessing.

Each returns a list of rows; `report` prints them all. Times are medians of three runs
into a `noop` sink, with rows, bins and indices cached or written beforehand as the
experiment asks.
"""

from __future__ import annotations

import statistics
import time
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from binstrata.operators import baselines, kmeans, metrics, predict, quota, remote, sampler, subset
from binstrata.operators.index import build_index, count_matrix
from binstrata.operators.subset import touched
from binstrata.sources import store
from binstrata.workloads.accuracy import whole_reps
from binstrata.workloads.indexing import triples
from binstrata.workloads.registry import SEED, Variable, query, variable

RATES = [(1, 32), (1, 16), (1, 8), (1, 4)]


def seconds(run: Callable[[], object], times: int = 3) -> float:
    out = []
    for _ in range(times):
        began = time.perf_counter()
        run()
        out.append(time.perf_counter() - began)
    return statistics.median(out)


def drain(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def prepared(spark: SparkSession, sf_dir: str, name: str = "price", bins: int = 670, sectors: int = 200, group: int = 1) -> Variable:
    v = variable(spark, sf_dir, name, bins, sectors, group)
    v.rows = v.rows.persist()
    v.rows.count()
    return v


def remote_analysis(spark: SparkSession, sf_dir: str, k: int = 10, iterations: int = 10) -> list[dict]:
    """Sampling, sending and analysing at several rates against shipping everything.

    The analysis is a grid mean map (`map`) or clustering (`kmeans`); sending is modelled.
    """
    rows, n = triples(spark, sf_dir)
    rows = rows.persist()
    matrix = count_matrix(rows).persist()
    dims = ["VX", "VY", "VZ"]
    start = kmeans.first_centers(rows, dims, k, SEED)
    jobs = {
        "map": lambda df: drain(df.groupBy(F.expr("cast(X % 64 as int)"), F.expr("cast(Y % 64 as int)")).agg(F.avg("VX"))),
        "kmeans": lambda df: kmeans.lloyd(df, dims, k, iterations, start),
    }
    out = []
    for what, analyse in jobs.items():
        base: dict[int, float] = {}
        for num, den in ((1, 1), (1, 8), (1, 100), (1, 1000)):
            if num == den:
                part, sample_s = rows, 0.0
            else:
                part = sampler.sample(rows, matrix, num, den, SEED).persist()
                sample_s = seconds(part.count, 1)
            size, client_s = part.count(), seconds(lambda p=part: analyse(p), 1)
            for mbps in (10, 100):
                # the given tables are small; sizes are scaled to the 16 GB of the published run
                total = remote.remote_cost(size, int(16e9 / n), mbps, sample_s, client_s)
                base.setdefault(mbps, total)
                out.append({"job": what, "rate": num / den, "mb_per_s": mbps, "sample_s": round(sample_s, 2), "client_s": round(client_s, 2), "speedup": round(base[mbps] / total, 2)})
    return out


def efficiency(spark: SparkSession, sf_dir: str, rates: list[tuple[int, int]] = RATES, times: int = 3) -> list[dict]:
    """Generation time of five methods, error time by measuring and by prediction, totals over rounds."""
    low, high = prepared(spark, sf_dir), prepared(spark, sf_dir, group=10)
    strata = baselines.kdtree_strata(low.rows, ["X", "Y", "v"], 7).persist()
    strata.count()  # preprocessing is not part of the generation time
    matrices = {"small": low.matrix.persist(), "big": high.matrix.persist()}
    # measures of the whole variable need totals of bins alone: the first column of the matrix
    known = {m: predict.with_rep(x.groupBy("bin").agg(F.sum("ones").alias("ones")), whole_reps(v.rows)).coalesce(1).persist() for (m, x), v in zip(matrices.items(), (low, high), strict=True)}
    for df in known.values():
        df.count()
    out = []
    for num, den in rates:
        make = {
            "simple": lambda: baselines.simple_random(low.rows, num, den, SEED, low.n),  # noqa: B023
            "stratified": lambda: baselines.stratified(low.rows, "sector", num, den, SEED),  # noqa: B023
            "kdtree": lambda: baselines.stratified(strata, "leaf", num, den, SEED),  # noqa: B023
            "big": lambda: sampler.sample(high.rows, matrices["big"], num, den, SEED, cells=67 * 200),  # noqa: B023
            "small": lambda: sampler.sample(low.rows, matrices["small"], num, den, SEED, cells=670 * 200),  # noqa: B023
        }
        for method, f in make.items():
            generate = seconds(lambda f=f: drain(f()), times)
            if method in matrices:
                cells = predict.predicted_counts(known[method], num, den, "fractional")
                error = seconds(lambda c=cells: (predict.predict_moments(c).collect(), predict.predict_histogram(c, low.bins.lo, low.bins.hi).collect()), times)
            else:
                part = f().persist()
                part.count()
                error = seconds(lambda p=part: (metrics.moments(p, "v").collect(), metrics.histogram(p, "v", low.bins.lo, low.bins.hi).collect(), metrics.quantiles(p, "v").collect()), times)
                part.unpersist()
            out.append({"rate": f"{num}/{den}", "method": method, "generate_s": round(generate, 3), "error_s": round(error, 3), **{f"total_{r}": round(remote.total_time(generate, error, r, method in matrices), 2) for r in (1, 2, 4)}})
    return out


def subsets(spark: SparkSession, sf_dir: str) -> list[dict]:
    """Value and position subsets at a rate of 1/4, from an index on disk: bitmaps and bytes read, seconds."""
    v = prepared(spark, sf_dir, bins=670, sectors=1)
    path = f"{store.shared_folder(spark)}/index-{uuid.uuid4().hex}"
    store.save_index(build_index(v.rows), path, "v")
    lo, hi = v.bins.lo, v.bins.hi
    out = []
    for tenths in (1, 2, 5, 10):
        where = f"v <= {lo + (hi - lo + 1) * tenths // 10 - 1}"
        wanted = sum(touched(where, "v", v.bins), [])
        part = store.load_index(spark, path, "v", bins=wanted)
        size = subset.loaded(part, None).first()
        s = seconds(lambda: drain(subset.subset_from_index(store.load_index(spark, path, "v", bins=wanted), v.rows, "v", v.bins, where)))  # noqa: B023
        out.append({"kind": "value", "share": tenths / 10, "bins": size.bins, "bytes": size.bytes, "seconds": round(s, 2)})
        top = v.n * tenths // 10 - 1
        part = subset.load_bitvectors(store.load_index(spark, path, "v"), None, (0, top))
        size = subset.loaded(part, None).first()
        s = seconds(lambda: drain(subset.subset_from_index(store.load_index(spark, path, "v"), v.rows, "v", v.bins, None, (0, top))))  # noqa: B023
        out.append({"kind": "space", "share": tenths / 10, "bins": size.bins, "bytes": size.bytes, "seconds": round(s, 2)})
    return out


def preprocessing(spark: SparkSession, sf_dir: str) -> list[dict]:
    """Seconds to build both structures: index of m bins against a KD-tree."""
    v = prepared(spark, sf_dir)
    return [{"rows": v.n, "index_s": round(seconds(lambda: drain(build_index(v.rows)), 2), 2), "matrix_s": round(seconds(lambda: drain(v.matrix), 2), 2), "kdtree_s": round(seconds(lambda: drain(baselines.kdtree_strata(v.rows, ["X", "Y", "v"], 9)), 2), 2)}]


def scaling(sf_dir: str, session: Callable[[int], SparkSession], workers: tuple[int, ...] = (1, 2, 4, 8)) -> list[dict]:
    """Sampling at a rate of 1/4 with growing numbers of workers, each in a session of its own."""
    out = []
    for level, group in (("big", 10), ("small", 1)):

        def run(w: int, group: int = group) -> float:
            spark = session(w)
            v = prepared(spark, sf_dir, group=group)
            matrix = v.matrix.persist()
            matrix.count()
            s = seconds(lambda: drain(sampler.sample(v.rows, matrix, 1, 4, SEED, cells=v.bins.count * 200)))
            spark.stop()
            return s

        out += [{"level": level, "workers": w, "seconds": round(s, 2), "speedup": round(x, 2)} for w, s, x in remote.speedups(run, list(workers))]
    return out


def choosing(spark: SparkSession, sf_dir: str) -> list[dict]:
    """The smallest rate that meets a target: predicted from the matrix, or by sampling and measuring again and again."""
    v = prepared(spark, sf_dir)
    matrix = count_matrix(v.rows, "v").persist()
    matrix.count()
    rates = [(1, 200), (1, 100), (1, 32), (1, 16), (1, 8)]
    exact = metrics.moments(v.rows, "v").first()["mean"]
    target = 0.0005 * exact
    told = seconds(lambda: predict.choose_rate(matrix, rates, target, SEED).collect(), 1)
    rate = [(r.num, r.den) for r in predict.choose_rate(matrix, rates, target, SEED).where("chosen").collect()]
    measure = lambda num, den: abs(metrics.moments(baselines.simple_random(v.rows, num, den, SEED, v.n), "v").first()["mean"] - exact)
    began = time.perf_counter()
    found, history = baselines.resample_until(measure, rates, target)
    return [{"target": round(target, 1), "predicted_rate": rate, "predict_s": round(told, 2), "measured_rate": found, "rounds": len(history), "measure_s": round(time.perf_counter() - began, 2)}]


def quota_rules(spark: SparkSession, sf_dir: str, num: int = 1, den: int = 100) -> list[dict]:
    """What each rounding rule does to size, bins and sectors at a low rate."""
    v = prepared(spark, sf_dir, "drift", 442, 200)
    out = []
    for rule in quota.RULES:
        q = quota.cell_quotas(v.matrix, num, den, rule, SEED).persist()
        gap = lambda by, q=q: q.groupBy(by).agg((F.sum("quota") - F.sum("ones") * num / den).alias("g")).agg(F.max(F.abs("g"))).first()[0]
        out.append({"rule": rule, "rows": q.agg(F.sum("quota")).first()[0], "bin_gap": round(gap("bin"), 2), "sector_gap": round(gap("sector"), 2)})
    return out


def _as_frame(spark: SparkSession, rows: list[dict]) -> DataFrame:
    return spark.createDataFrame([{k: float(v) if isinstance(v, float) else v for k, v in r.items()} for r in rows])


@query()
def w10_w12_times(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Generation, error and total times of five methods at one rate, one run each."""
    return _as_frame(spark, efficiency(spark, sf_dir, [(1, 16)], 1))


@query()
def w13_w14_times(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _as_frame(spark, subsets(spark, sf_dir))


@query()
def w17_preprocessing_times(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _as_frame(spark, preprocessing(spark, sf_dir))


@query()
def quota_rule_gaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _as_frame(spark, [{**r, "bin_gap": float(r["bin_gap"]), "sector_gap": float(r["sector_gap"])} for r in quota_rules(spark, sf_dir)])


def table(rows: list[dict]) -> str:
    names = list(rows[0])
    return "\n".join(["| " + " | ".join(names) + " |", "|" + "---|" * len(names), *("| " + " | ".join(str(r[n]) for n in names) + " |" for r in rows)])


def report(spark: SparkSession, sf_dir: str) -> None:
    for f in (remote_analysis, efficiency, subsets, preprocessing, choosing, quota_rules):
        print(f"\n## {f.__name__}\n{table(f(spark, sf_dir))}", flush=True)
        spark.catalog.clearCache()
