"""Requests, stored metadata, and the steps from a request to a sample."""

from __future__ import annotations

import uuid
from dataclasses import asdict, dataclass, field, fields

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from binstrata.functions.expressions import sector_by_number
from binstrata.operators import binning, index, metrics, predict, quota, sampler, subset
from binstrata.plans.predicates import multi_level, parse
from binstrata.sources import store


@dataclass(frozen=True)
class SampleRequest:
    """What a client asks for. `rate` None: no sampling, the subset itself."""

    variable: str
    where: str | None = None
    within: tuple[tuple[str, int, int], ...] = ()
    rate: tuple[int, int] | None = None
    level: str = "low"
    seed: int | str = 0
    rule: str = "carry_all"


@dataclass(frozen=True)
class EngineConfig:
    """Trade-off of accuracy and cost: bins, size of their groups, sectors."""

    bins: int = 442
    group: int = 10
    sectors: int = 200
    intervals: int = 200
    quantiles: int = 200


PROFILE = ("sector", "histogram", "quantile", "moments")


@dataclass
class Metadata:
    """What is stored beside an index: bins, and as tables the catalog, the count matrix and the profile. All small."""

    bins: binning.Bins
    n: int
    config: EngineConfig
    catalog: DataFrame
    matrix: DataFrame
    profile: dict[str, DataFrame] = field(default_factory=dict)


class Engine:
    """An index on disk and what it answers: predictions and rates from the stored counts, samples and subsets from bitvectors.

    `build` reads the data once and writes the index, by level and group of bins, and its
    metadata; `load` opens them. Predicting opens metadata only. Requests load the
    bitvectors that a condition touches; raw rows are read to check values of edge bins,
    to test conditions on other dimensions, and to fetch what was chosen.
    """

    def __init__(self, spark: SparkSession, path: str, variable: str, meta: Metadata, rows: DataFrame | None = None):
        self.spark, self.path, self.variable, self.meta, self.rows = spark, path, variable, meta, rows
        self.config = meta.config

    @classmethod
    def build(cls, rows: DataFrame, variable: str, n: int, config: EngineConfig | None = None, path: str | None = None) -> Engine:
        """Index `rows` (rid 0..n-1 and the variable, whole numbers) under `path`, a folder that all executors see."""
        spark, c = rows.sparkSession, config or EngineConfig()
        path = path or f"{store.shared_folder(spark)}/index-{uuid.uuid4().hex}"
        bins = binning.equal_interval_bins(rows, variable, c.bins)
        binned = rows.select("rid", variable).withColumn("bin", bins.column(F.col(variable))).withColumn("sector", sector_by_number(F.col("rid"), n, c.sectors))
        binned = binned.persist(StorageLevel.DISK_ONLY)  # read by each part; what a lost executor held is read anew
        put = lambda df, name: df.write.mode("overwrite").parquet(f"{path}/{variable}/{name}")
        store.save_index(index.build_index(binned.select("rid", "bin")), f"{path}/{variable}/bits", variable)
        put(index.count_matrix(binned, variable), "matrix")
        put(binning.coarsen(binning.catalog(binned, variable), c.group), "catalog")
        low = store.load_index(spark, f"{path}/{variable}/bits", variable)
        high = index.rollup_index(low, spark.read.parquet(f"{path}/{variable}/catalog"))
        store.save_index(high, f"{path}/{variable}/bits_high", variable, level="high")
        put(metrics.sector_means(binned, variable, n, c.sectors), "profile_sector")
        put(metrics.histogram(binned, variable, bins.lo, bins.hi, c.intervals), "profile_histogram")
        put(metrics.quantiles(binned, variable, c.quantiles), "profile_quantile")
        put(metrics.moments(binned, variable), "profile_moments")
        facts = {"lo": bins.lo, "hi": bins.hi, "count": bins.count, "n": n, **asdict(c)}
        put(spark.createDataFrame([tuple(facts.values())], ", ".join(f"`{k}` long" for k in facts)), "facts")
        binned.unpersist()
        return cls.load(spark, path, variable, rows)

    @classmethod
    def load(cls, spark: SparkSession, path: str, variable: str, rows: DataFrame | None = None) -> Engine:
        """Open a stored index; without `rows`, requests give positions (bin, sector, rid) and conditions must not need values."""
        get = lambda name: spark.read.parquet(f"{path}/{variable}/{name}")
        facts = get("facts").first().asDict()
        config = EngineConfig(**{f.name: facts[f.name] for f in fields(EngineConfig)})
        # `count` is the number of bins found, `bins` the number asked for
        meta = Metadata(binning.Bins(facts["lo"], facts["hi"], facts["count"]), facts["n"], config, get("catalog"), get("matrix"), {p: get(f"profile_{p}") for p in PROFILE})
        return cls(spark, path, variable, meta, rows)

    def matrix(self, level: str = "low") -> DataFrame:
        return self.meta.matrix if level == "low" else index.coarse_matrix(self.meta.matrix, self.meta.catalog)

    def reps(self, level: str = "low", kind: str = "mean") -> DataFrame:
        cat = self.meta.catalog if level == "low" else binning.parents(self.meta.catalog)
        return binning.with_representative(cat, kind)

    def touched(self, where: str | None) -> tuple[list[int] | None, list[int], int]:
        """Interior and edge bins of a condition, and how many bins were looked at: high-level ones first, low ones under those it cuts."""
        if not where:
            return None, [], 0
        group, bins = self.config.group, self.meta.bins
        children = {h: [(b, *bins.bounds(b)) for b in range(h * group, min(bins.count, (h + 1) * group))] for h in range(-(-bins.count // group))}
        high = [(h, below[0][1], below[-1][2]) for h, below in children.items()]
        condition = parse(where)
        inside, edge, seen = multi_level(condition, self.variable, high, children)
        return ([*inside, -1] if condition.of_null() else inside), edge, seen

    def bitvectors(self, wanted: list[int] | None = None, rids: tuple[int, int] | None = None) -> DataFrame:
        """Stored bitvectors of some bins: their groups prune directories, a range of positions prunes chunks."""
        got = store.load_index(self.spark, f"{self.path}/{self.variable}/bits", self.variable, bins=wanted)
        return subset.load_bitvectors(got, None, rids)

    def chosen(self, where: str | None = None, within: dict[str, tuple[int, int]] | None = None) -> DataFrame:
        """Rows (bin, sector, rid) that meet the conditions, from touched bitvectors."""
        within = dict(within or {})
        rids = within.pop("rid", None)
        inside, edge, _ = self.touched(where)
        got = index.positions(self.bitvectors(inside, rids))
        if edge:
            some = index.positions(self.bitvectors(edge, rids))
            got = got.unionByName(some.join(self._raw().where(parse(where).sql()).select("rid"), "rid", "left_semi").select("bin", "rid"))
        if rids is not None:
            got = got.where(F.col("rid").between(*rids))
        if within:
            got = got.join(subset.subset(self._raw(), None, within).select("rid"), "rid", "left_semi").select("bin", "rid")
        return got.withColumn("sector", sector_by_number(F.col("rid"), self.meta.n, self.config.sectors))

    def _raw(self) -> DataFrame:
        if self.rows is None:
            raise ValueError("this request needs raw rows; pass them to load()")
        return self.rows

    def subset_matrix(self, where: str | None = None, rids: tuple[int, int] | None = None) -> DataFrame:
        """Rows (bin, sector, ones) of a subset: whole cells from the stored matrix, only cells that the conditions cut are counted again."""
        inside, edge, _ = self.touched(where)
        whole = self.meta.matrix.select("bin", "sector", "ones")
        if rids is None and not edge:
            return whole if inside is None else whole.where(F.col("bin").isin(inside) if inside else F.lit(False))
        n, sectors = self.meta.n, self.config.sectors
        first, last = (0, sectors - 1) if rids is None else (-(-max(rids[0], 0) * sectors // n), (min(rids[1], n - 1) + 1) * sectors // n - 1)
        starts = lambda s: -(-s * n // sectors)  # noqa: E731  first position of a sector
        if rids is not None and first <= last:
            first, last = first + (starts(first) < rids[0]), last - (starts(last + 1) - 1 > rids[1])
        kept = F.col("sector").between(first, last)
        known = whole.where(kept & (F.lit(True) if inside is None else F.col("bin").isin(inside) if inside else F.lit(False)))
        recount = []
        if rids is not None:  # the sectors at both ends
            low, high = max(rids[0], 0), min(rids[1], n - 1)
            ends = [(low, high)] if first > last else [(low, starts(first) - 1), (starts(last + 1), high)]
            recount = [index.positions(self.bitvectors(inside, span)).where(F.col("rid").between(*span)) for span in ends if span[0] <= span[1]]
        if edge:
            some = index.positions(self.bitvectors(edge, rids))
            some = some.join(self._raw().where(parse(where).sql()).select("rid"), "rid", "left_semi").select("bin", "rid")
            recount.append(some if rids is None else some.where(F.col("rid").between(*rids)))
        for part in recount:
            cells = part.withColumn("sector", sector_by_number(F.col("rid"), n, sectors)).groupBy("bin", "sector").agg(F.count(F.lit(1)).alias("ones"))
            known = known.unionByName(cells)
        return known.groupBy("bin", "sector").agg(F.sum("ones").alias("ones"))

    def predict(self, num: int, den: int, level: str = "low", kind: str = "mean", mode: str = "integer", seed: int | str = 0, where: str | None = None, rids: tuple[int, int] | None = None) -> dict[str, DataFrame]:
        """Sector means, histogram, quantiles and moments of a sample that is not drawn.

        Without conditions only stored metadata are read; with a condition on the value or
        a range of positions, bitvectors and values of the cells that it cuts are as well.
        """
        matrix = self.matrix(level) if where is None and rids is None else self.subset_matrix(where, rids)
        if level != "low" and (where is not None or rids is not None):
            matrix = index.coarse_matrix(matrix, self.meta.catalog)
        matrix, reps = matrix.where("bin >= 0"), self.reps(level, kind)
        cells = predict.with_rep(predict.predicted_counts(matrix, num, den, mode, seed=seed), reps)
        quotas = quota.cell_quotas(matrix, num, den, seed=seed)
        c, b = self.config, self.meta.bins
        by_sector = predict.predict_moments(cells, ["sector"]).where("sc > 0").select(F.col("sector").alias("key"), F.col("mean").alias("value"), "variance")
        return {"sector": by_sector, "histogram": predict.predict_histogram(cells, b.lo, b.hi, c.intervals), "quantile": predict.predict_quantiles(quotas, reps, c.quantiles), "moments": predict.predict_moments(cells)}

    def choose(self, rates: list[tuple[int, int]], target: float, level: str = "low") -> tuple[int, int] | None:
        """The smallest rate whose predicted standard error meets the target: the only value that comes back."""
        row = predict.choose_rate(self.matrix(level), rates, target).where("chosen").first()
        return None if row is None else (row.num, row.den)

    def execute(self, request: SampleRequest) -> DataFrame:
        """Positions from the index, sampled if a rate is asked for, with their records if raw rows are known."""
        got = self.chosen(request.where, {d: (a, b) for d, a, b in request.within})
        if request.rate is not None:
            if request.level != "low":
                got = got.withColumn("bin", F.when(F.col("bin") < 0, F.col("bin")).otherwise(F.expr(f"bin div {self.config.group}")).cast("int"))
            whole = not request.where and not request.within
            matrix = self.matrix(request.level) if whole else index.count_matrix(got)
            got = sampler.sample(got, matrix, *request.rate, request.seed, request.rule, n=self.meta.n, cells=self.meta.bins.count * self.config.sectors)
        return got if self.rows is None else self.rows.join(got, "rid")

    def sample_to_target(self, rates: list[tuple[int, int]], target: float, level: str = "low", seed: int | str = 0) -> DataFrame | None:
        """Predict over all rates, then sample once."""
        rate = self.choose(rates, target, level)
        return None if rate is None else self.execute(SampleRequest(self.variable, rate=rate, level=level, seed=seed))


def sample_query(spark: SparkSession, view: str, variable: str, n: int, where: str | None = None, within: tuple = (), rate: tuple[int, int] | None = None, config: EngineConfig | None = None, **options) -> DataFrame:
    """A request on a view with column rid, as SQL text for its value condition."""
    engine = Engine.build(spark.table(view), variable, n, config)
    return engine.execute(SampleRequest(variable, where, tuple(within), rate, **options))
