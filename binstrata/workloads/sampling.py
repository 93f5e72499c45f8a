"""Queries on quotas, samples, subsets, levels, blocks and baselines."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from binstrata.functions.expressions import sector_by_grid, sector_by_number
from binstrata.operators import baselines, multires, parallel, quota, sampler, subset
from binstrata.operators.index import build_index, count_matrix, loaded_sizes, positions
from binstrata.operators.metrics import joint_error, sector_means
from binstrata.plans.engine import Engine, EngineConfig, SampleRequest
from binstrata.sources import tables
from binstrata.workloads.indexing import TRIPLE_SQL, triples
from binstrata.workloads.registry import SEED, base, base_sql, carried_sql, finish, picked_sql, query, sample_sql, variable, variable_sql

MATRIX = variable_sql("val", 40, 20)
RULES_SQL = {
    "floor": "SELECT bin, sector, ones, CAST(ones // 8 AS BIGINT) AS quota FROM matrix",
    "half_up": "SELECT bin, sector, ones, CAST((ones * 2 + 8) // 16 AS BIGINT) AS quota FROM matrix",
    "ceil": "SELECT bin, sector, ones, CAST((ones + 7) // 8 AS BIGINT) AS quota FROM matrix",
    "at_least_one": "SELECT bin, sector, ones, CAST(least(ones, greatest(1, (ones * 2 + 8) // 16)) AS BIGINT) AS quota FROM matrix",
    "random_round": f"SELECT bin, sector, ones, CAST(ones // 8 + CASE WHEN CAST(concat('0x', substr(md5(concat('{SEED}:', CAST(bin AS VARCHAR), ':', CAST(sector AS VARCHAR))), 1, 8)) AS BIGINT) * 8 < (ones % 8) * 4294967296 THEN 1 ELSE 0 END AS BIGINT) AS quota FROM matrix",
    "carry_bin": carried_sql(1, 8, partition="bin"),
    "carry_all": carried_sql(1, 8),
}


def _quotas(rule: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        v = variable(spark, sf_dir, "val", 40, 20)
        return quota.cell_quotas(v.matrix, 1, 8, rule, SEED).select("bin", "sector", "ones", "quota")

    return run


for _rule in quota.RULES:
    query(finish(MATRIX, RULES_SQL[_rule]) if _rule in RULES_SQL else None, f"quotas_{_rule}")(_quotas(_rule))


def _sample(spark: SparkSession, sf_dir: str, name: str, bins: int, sectors: int, num: int, den: int, group: int = 1, **options) -> DataFrame:
    v = variable(spark, sf_dir, name, bins, sectors, group)
    return sampler.sample(v.rows, v.matrix, num, den, SEED, n=v.n, cells=v.bins.count * sectors, **options)


@query(finish(sample_sql("val", 40, 20, 1, 8), "SELECT rid, v, bin, sector FROM picked"))
def index_sample_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _sample(spark, sf_dir, "val", 40, 20, 1, 8).select("rid", "v", "bin", "sector")


@query(finish(sample_sql("val", 40, 20, 1, 8, group=4), "SELECT rid, v, bin, sector FROM picked"))
def index_sample_big(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _sample(spark, sf_dir, "val", 40, 20, 1, 8, group=4).select("rid", "v", "bin", "sector")


@query(finish(sample_sql("price", 670, 200, 1, 4), "SELECT rid, v, bin, sector FROM picked"))
def index_sample_particles(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _sample(spark, sf_dir, "price", 670, 200, 1, 4).select("rid", "v", "bin", "sector")


@query(finish(sample_sql("val", 40, 1, 1, 8), "SELECT rid, v, bin, sector FROM picked"))
def index_sample_one_sector(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _sample(spark, sf_dir, "val", 40, 1, 1, 8).select("rid", "v", "bin", "sector")


GRID_SQL = (
    variable_sql("val", 40, 1).replace("matrix AS (", "matrix0 AS (")
    + "ext AS (SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1 FROM base),\ngrid AS (SELECT rows_.* REPLACE (CAST((x - x0) * 5 // (x1 - x0 + 1) * 4 + (y - y0) * 4 // (y1 - y0 + 1) AS INTEGER) AS sector) FROM rows_, ext),\nmatrix AS (SELECT bin, sector, CAST(count(*) AS BIGINT) AS ones FROM grid GROUP BY bin, sector),\n"
)


@query(finish(GRID_SQL + f"quotas AS ({carried_sql(1, 8)}),\npicked AS ({picked_sql(rows='grid')}),", "SELECT rid, v, bin, sector FROM picked"))
def index_sample_grid_sector(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 40, 1)
    e = v.rows.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    rows = v.rows.withColumn("sector", sector_by_grid([(F.col("x"), e[0] or 0, e[1] or 0, 5), (F.col("y"), e[2] or 0, e[3] or 0, 4)]))
    return sampler.sample(rows, count_matrix(rows), 1, 8, SEED, cells=800).select("rid", "v", "bin", "sector")


@query(finish(sample_sql("price", 67, 20, 1, 16), "SELECT rid, v, bin, sector FROM picked"))
def index_sample_threshold(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _sample(spark, sf_dir, "price", 67, 20, 1, 16, plan="threshold").select("rid", "v", "bin", "sector")


@query()
def index_sample_from_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "price", 67, 1)
    rows = v.rows.withColumn("sector", F.expr("cast(rid div 32768 as int)"))
    return sampler.index_sample_from_bits(build_index(rows), quota.cell_quotas(count_matrix(rows), 1, 16, seed=SEED), SEED)


@query(finish(sample_sql("val", 40, 20, 1, 8), "SELECT e.event_id, e.user_id, e.event_type, e.value FROM events e WHERE e.event_id IN (SELECT rid FROM picked)"))
def sample_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    rids = _sample(spark, sf_dir, "val", 40, 20, 1, 8).select("rid")
    events = tables.with_rid(tables.read(spark, sf_dir, "events"), key="event_id")
    return sampler.materialise(events, rids).select("event_id", "user_id", "event_type", "value")


ENTROPY_SQL = """
cells AS (SELECT CAST(l_linenumber - 1 AS INTEGER) AS bin, 0 AS sector, CAST(count(*) * 16 AS BIGINT) AS ones FROM lineitem GROUP BY l_linenumber),
share AS (SELECT ones / (sum(ones) OVER ())::DOUBLE AS p FROM cells)
"""


@query("WITH" + ENTROPY_SQL + ", h AS (SELECT round(sum(-p * ln(p) / ln(2)), 6) AS h FROM share) SELECT h AS original, h AS half, h AS sixteenth FROM h")
def entropy_preserved(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every line number 16 times over, so that rates of 1/2 and 1/16 give whole quotas."""
    cells = tables.read(spark, sf_dir, "lineitem").groupBy((F.col("l_linenumber") - 1).cast("int").alias("bin")).agg((F.count(F.lit(1)) * 16).alias("ones")).withColumn("sector", F.lit(0))
    of = lambda df, c, name: sampler.entropy(df, c).select(F.round("entropy", 6).alias(name))
    half, low = (quota.cell_quotas(cells, 1, d, seed=SEED) for d in (2, 16))
    return of(cells, "ones", "original").crossJoin(of(half, "quota", "half")).crossJoin(of(low, "quota", "sixteenth"))


def _subset_sql(condition: str, num: int, den: int) -> str:
    return (
        variable_sql("price", 67, 20).replace("matrix AS (SELECT bin, sector, CAST(count(*) AS BIGINT) AS ones FROM rows_", "kept AS (SELECT * FROM rows_ WHERE " + condition + "),\nmatrix AS (SELECT bin, sector, CAST(count(*) AS BIGINT) AS ones FROM kept")
        + f"quotas AS ({carried_sql(num, den)}),\npicked AS ({picked_sql(rows='kept')}),"
    )


VALUE, SPACE = "v BETWEEN 2000000 AND 3500000", "rid BETWEEN 1000 AND 20000"


STORED: dict[tuple[str, str], Engine] = {}


def stored(spark: SparkSession, sf_dir: str) -> Engine:
    """The particle variable's index on disk, built once in a session and opened by all queries on subsets."""
    key = (spark.sparkContext.applicationId, sf_dir)
    if key not in STORED:
        rows, n = base(spark, sf_dir, "price")
        STORED.clear()
        STORED[key] = Engine.build(rows.select("rid", "v"), "v", n, EngineConfig(bins=67, group=10, sectors=20))
    return STORED[key]


@query(finish(_subset_sql(VALUE, 1, 4), "SELECT rid, v FROM picked"))
def subset_value(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Only touched bitvectors are loaded; raw values are read for edge bins and for the result."""
    return stored(spark, sf_dir).execute(SampleRequest("v", VALUE, rate=(1, 4), seed=SEED)).select("rid", "v")


@query(finish(_subset_sql(SPACE, 1, 4), "SELECT rid, v FROM picked"))
def subset_space(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stored(spark, sf_dir).execute(SampleRequest("v", None, (("rid", 1000, 20000),), (1, 4), seed=SEED)).select("rid", "v")


@query(finish(_subset_sql(f"{VALUE} AND {SPACE}", 1, 4), "SELECT rid, v FROM picked"))
def subset_both(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stored(spark, sf_dir).execute(SampleRequest("v", VALUE, (("rid", 1000, 20000),), (1, 4), seed=SEED)).select("rid", "v")


@query(finish(_subset_sql(f"{VALUE} AND {SPACE}", 1, 4), "SELECT rid, v FROM picked"))
def subset_from_raw_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same without an index: conditions that reach the scan."""
    return subset.sample_subset(variable(spark, sf_dir, "price", 67, 20).rows, 1, 4, VALUE, {"rid": (1000, 20000)}, SEED).select("rid", "v")


@query(finish(_subset_sql(f"{VALUE} AND {SPACE}", 1, 4) + "reps AS (SELECT bin, CAST(sum(v) AS DOUBLE) / count(*) AS rep FROM rows_ GROUP BY bin),", "SELECT CAST(sum(quota) AS DOUBLE) AS sc, round(sum(quota * rep) / sum(quota), 2) AS mean FROM quotas JOIN reps USING (bin)"))
def predict_subset(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The mean of a sample of a subset before it is drawn: whole cells from the stored matrix, cut cells counted again."""
    told = stored(spark, sf_dir).predict(1, 4, seed=SEED, where=VALUE, rids=(1000, 20000))["moments"]
    return told.select("sc", F.round("mean", 2).alias("mean"))


@query(finish(variable_sql("price", 67, 20), "SELECT CAST(max(n) AS BIGINT) AS n, round(CAST(sum(v) AS DOUBLE) / count(*), 4) AS mean, CAST((SELECT count(*) FROM matrix) AS BIGINT) AS cells, CAST(count(DISTINCT bin) AS BIGINT) AS bins FROM rows_"))
def stored_metadata(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What the catalog, the matrix and the profile on disk say of the variable."""
    meta = stored(spark, sf_dir).meta
    counts = meta.matrix.agg(F.sum("ones").alias("n"), F.count(F.lit(1)).alias("cells"))
    return counts.crossJoin(meta.profile["moments"].select(F.round("mean", 4).alias("mean"))).crossJoin(meta.catalog.agg(F.count(F.lit(1)).alias("bins"))).select("n", "mean", "cells", "bins")  # one row each


MIXED = "v < 500000 OR v IN (1234567, 90100) OR NOT (v <= 10000000)"


@query(finish(base_sql("price"), f"SELECT rid, v FROM base WHERE {MIXED}"))
def subset_no_sampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    return subset.subset(base(spark, sf_dir, "price")[0], MIXED).select("rid", "v")


@query(finish(base_sql("price"), f"SELECT rid FROM base WHERE ({MIXED}) AND {SPACE}"))
def subset_edge_recheck(spark: SparkSession, sf_dir: str) -> DataFrame:
    """From the index, with raw values read for edge bins only."""
    return stored(spark, sf_dir).chosen(MIXED, {"rid": (1000, 20000)}).select("rid")


@query(finish(variable_sql("price", 67, 1), f"SELECT CAST(count(DISTINCT bin) AS BIGINT) AS bins, CAST(count(DISTINCT (bin, rid // 32768)) AS BIGINT) AS bitmaps FROM rows_ WHERE bin IN (SELECT DISTINCT CAST((x - lo) * 67 // (hi - lo + 1) AS INTEGER) FROM span, (SELECT unnest(range(2000000, 3500001, 500)) AS x))"))
def subset_bins_loaded(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "price", 67, 1)
    inside, edge = subset.touched(VALUE, "v", v.bins)
    return subset.loaded(build_index(v.rows), inside + edge).select("bins", "bitmaps")


PRICE_ALL = sample_sql("price", 67, 20, 1, 4)


@query(finish(PRICE_ALL, f"SELECT rid, v FROM picked WHERE {VALUE}"))
def post_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.post_filter(_sample(spark, sf_dir, "price", 67, 20, 1, 4), VALUE).select("rid", "v")


MULTI_SQL = TRIPLE_SQL + "matrix AS (SELECT bin, sector, CAST(count(*) AS BIGINT) AS ones FROM triples GROUP BY bin, sector),\n" + f"quotas AS ({carried_sql(1, 8)}),\npicked AS ({picked_sql(rows='triples')}),\n"


@query(finish(MULTI_SQL, "SELECT rid, bin, sector FROM picked"))
def multi_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, _ = triples(spark, sf_dir)
    return sampler.sample(rows, count_matrix(rows), 1, 8, SEED).select("rid", "bin", "sector")


@query(finish(MULTI_SQL, "SELECT o.bin, o.n AS original, coalesce(s.n, 0) AS sample FROM (SELECT bin, CAST(count(*) AS BIGINT) AS n FROM triples GROUP BY bin) o LEFT JOIN (SELECT bin, CAST(count(*) AS BIGINT) AS n FROM picked GROUP BY bin) s ON o.bin = s.bin"))
def joint_distribution_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, _ = triples(spark, sf_dir)
    picked = sampler.sample(rows, count_matrix(rows), 1, 8, SEED)
    a = rows.groupBy("bin").agg(F.count(F.lit(1)).alias("original"))
    return a.join(picked.groupBy("bin").agg(F.count(F.lit(1)).alias("sample")), "bin", "left").fillna(0, ["sample"])


HALVES = [(1, 2)] * 5


def _levels_sql() -> str:
    out, now = variable_sql("val", 40, 20), "matrix"
    for i in range(1, 6):
        out += f"q{i} AS ({carried_sql(1, 2, f'{SEED}/{i}', now)}),\nm{i} AS (SELECT bin, sector, quota AS ones FROM q{i}),\n"
        now = f"m{i}"
    depth = " + ".join(f"CASE WHEN place <= q{i}.quota THEN 1 ELSE 0 END" for i in range(1, 6))
    joins = " ".join(f"JOIN q{i} ON r.bin = q{i}.bin AND r.sector = q{i}.sector" for i in range(1, 6))
    return out + f"levels AS (SELECT rid, r.bin, r.sector, CAST({depth} AS TINYINT) AS deepest_level FROM (SELECT *, row_number() OVER (PARTITION BY bin, sector ORDER BY md5(concat('{SEED}:', CAST(rid AS VARCHAR))), rid) AS place FROM rows_) r {joins}),\n"


def levels(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 40, 20)
    return multires.build_levels(v.rows, v.matrix, HALVES, SEED)


@query(finish(_levels_sql(), "SELECT rid, bin, sector, CAST(deepest_level AS INTEGER) AS deepest_level FROM levels"))
def levels_nested(spark: SparkSession, sf_dir: str) -> DataFrame:
    return levels(spark, sf_dir).select("rid", "bin", "sector", F.col("deepest_level").cast("int").alias("deepest_level"))


@query(finish(_levels_sql(), "SELECT CAST(deepest_level AS INTEGER) AS deepest_level, CAST(count(*) AS BIGINT) AS rows FROM levels GROUP BY deepest_level"))
def level_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return levels(spark, sf_dir).groupBy(F.col("deepest_level").cast("int").alias("deepest_level")).agg(F.count(F.lit(1)).alias("rows"))


@query(finish(_levels_sql(), "SELECT rid, 'add' AS action FROM levels WHERE deepest_level = 2"))
def level_delta(spark: SparkSession, sf_dir: str) -> DataFrame:
    return multires.level_delta(levels(spark, sf_dir), 3, 2)


@query(finish(_levels_sql(), "SELECT CAST(lv AS INTEGER) AS level, CAST(count(*) AS BIGINT) AS rows, CAST(count(DISTINCT rid // 32768) * 4096 AS BIGINT) AS bitset_bytes, CAST(count(*) * 40 AS BIGINT) AS copy_bytes FROM levels, (SELECT unnest(range(1, 6)) AS lv) WHERE deepest_level >= lv GROUP BY lv"))
def level_bitset_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return multires.level_storage(levels(spark, sf_dir), 5, 40)


@query(finish(sample_sql("val", 40, 20, 1, 8), "SELECT block, CAST(count(*) AS BIGINT) AS rows FROM (SELECT CAST(rid * 4 // n AS INTEGER) AS block FROM picked) GROUP BY block"))
def parallel_equals_serial(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 40, 20)
    indices = parallel.build_block_indices(parallel.plan_blocks(v.rows, v.n, 4, align=False))
    picked = parallel.parallel_sample(indices, quota.cell_quotas(v.matrix, 1, 8, seed=SEED), lambda rid: sector_by_number(rid, v.n, 20), SEED)
    return picked.groupBy("block").agg(F.count(F.lit(1)).alias("rows"))


KEY_SQL = f"md5(concat('{SEED}:', CAST(rid AS VARCHAR)))"
SIMPLE_SQL = f"SELECT rid FROM (SELECT rid, n, row_number() OVER (ORDER BY {KEY_SQL}, rid) AS place FROM base) WHERE place <= n // 8"


@query(finish(base_sql("val"), SIMPLE_SQL))
def simple_random_fixed(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, n = base(spark, sf_dir, "val")
    return baselines.simple_random(rows, 1, 8, SEED, n).select("rid")


@query(finish(base_sql("val"), f"SELECT rid FROM base WHERE CAST(concat('0x', substr({KEY_SQL}, 1, 8)) AS BIGINT) * 8 < 4294967296"))
def simple_random_bernoulli(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.bernoulli_md5(base(spark, sf_dir, "val")[0], 1, 8, SEED).select("rid")


@query()
def simple_random_native(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.simple_bernoulli(base(spark, sf_dir, "val")[0], 1, 8, SEED).select("rid")


def _stratified_sql(rows: str, stratum: str, num: int, den: int) -> str:
    return f"strata AS (SELECT r.*, 0 AS bin, {stratum} AS sector FROM {rows} r),\nmatrix AS (SELECT bin, sector, CAST(count(*) AS BIGINT) AS ones FROM strata GROUP BY bin, sector),\nquotas AS ({carried_sql(num, den)}),\npicked AS ({picked_sql(rows='strata')}),\n"


@query(finish(base_sql("val") + _stratified_sql("base", "CAST(rid * 20 // n AS INTEGER)", 1, 8), "SELECT rid, sector FROM picked"))
def stratified_sector(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 40, 20)
    return baselines.stratified(v.rows, "sector", 1, 8, SEED).select("rid", "sector")


@query(finish(base_sql("val") + "ext AS (SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1 FROM base),\nwide AS (SELECT * FROM base, ext),\n" + _stratified_sql("wide", "CAST((x - x0) * 5 // (x1 - x0 + 1) * 4 + (y - y0) * 4 // (y1 - y0 + 1) AS INTEGER)", 1, 8), "SELECT rid, sector FROM picked"))
def stratified_grid(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, _ = base(spark, sf_dir, "val")
    e = rows.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    rows = rows.withColumn("sector", sector_by_grid([(F.col("x"), e[0] or 0, e[1] or 0, 5), (F.col("y"), e[2] or 0, e[3] or 0, 4)]))
    return baselines.stratified(rows, "sector", 1, 8, SEED).select("rid", "sector")


DIMS = ("x", "y", "v")


def kd_sql(name: str, dims: tuple[str, ...], depth: int) -> str:
    out, now = base_sql(name) + "kd0 AS (SELECT *, CAST(0 AS BIGINT) AS leaf FROM base),\n", "kd0"
    for level in range(depth):
        dim = dims[level % len(dims)]
        out += f"kd{level + 1} AS (SELECT * EXCLUDE (leaf, r_, c_), CAST(leaf * 2 + CASE WHEN r_ * 2 > c_ THEN 1 ELSE 0 END AS BIGINT) AS leaf FROM (SELECT *, row_number() OVER (PARTITION BY leaf ORDER BY {dim}, rid) AS r_, count(*) OVER (PARTITION BY leaf) AS c_ FROM {now})),\n"
        now = f"kd{level + 1}"
    return out


@query(finish(kd_sql("val", DIMS, 6), "SELECT leaf, CAST(count(*) AS BIGINT) AS rows, CAST(sum(v) AS BIGINT) AS total FROM kd6 GROUP BY leaf"))
def kdtree_leaves(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.kdtree_strata(base(spark, sf_dir, "val")[0], list(DIMS), 6).groupBy("leaf").agg(F.count(F.lit(1)).alias("rows"), F.sum("v").alias("total"))


@query(finish(kd_sql("val", DIMS, 6) + _stratified_sql("kd6", "leaf", 1, 8), "SELECT rid, leaf FROM picked"))
def kdtree_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.kdtree_sample(base(spark, sf_dir, "val")[0], list(DIMS), 6, 1, 8, SEED).select("rid", "leaf")


@query(finish(kd_sql("val", ("x", "y"), 4), "SELECT leaf, CAST(row_number() OVER (PARTITION BY leaf ORDER BY rid) - 1 AS INTEGER) AS pos, rid FROM kd4"))
def kdtree_permutation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.kdtree_permutation(baselines.kdtree_strata(base(spark, sf_dir, "val")[0], ["x", "y"], 4))


@query()
def kdtree_approximate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return baselines.kdtree_strata(base(spark, sf_dir, "price")[0], ["X", "Y", "v"], 8, exact=False).groupBy("leaf").agg(F.count(F.lit(1)).alias("rows"))


@query(finish(sample_sql("val", 40, 20, 1, 8), "SELECT CAST(rid * 20 // n AS INTEGER) AS key, round(CAST(sum(v) AS DOUBLE) / count(*), 6) AS value FROM picked GROUP BY 1"))
def sample_sector_means(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 40, 20)
    return sector_means(sampler.sample(v.rows, v.matrix, 1, 8, SEED, cells=800), "v", v.n, 20).select("key", F.round("value", 6).alias("value"))


@query(finish(variable_sql("price", 670, 1), "SELECT CAST(count(*) AS BIGINT) AS bitmaps, CAST(sum(c) AS BIGINT) AS ones, CAST(count(*) * 4096 AS BIGINT) AS bytes FROM (SELECT bin, rid // 32768 AS chunk, count(*) AS c FROM rows_ GROUP BY 1, 2)"))
def index_storage(spark: SparkSession, sf_dir: str) -> DataFrame:
    return loaded_sizes(build_index(variable(spark, sf_dir, "price", 670, 1).rows))


@query(finish(MULTI_SQL, " UNION ALL ".join(f"SELECT '{a}' AS a, '{b}' AS b, round((SELECT corr({a}, {b}) FROM triples), 4) AS original, round((SELECT corr({a}, {b}) FROM picked), 4) AS sample" for a, b in (("VX", "VY"), ("VX", "VZ"), ("VY", "VZ")))))
def joint_correlations(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, _ = triples(spark, sf_dir)
    got = joint_error(rows, sampler.sample(rows, count_matrix(rows), 1, 8, SEED), [("VX", "VY"), ("VX", "VZ"), ("VY", "VZ")])
    return got.select("a", "b", F.round("original", 4).alias("original"), F.round("sample", 4).alias("sample"))


@query(finish(_levels_sql() + "reps AS (SELECT bin, floor(CAST(sum(v) AS DOUBLE) / count(*)) AS rep FROM rows_ GROUP BY bin),", "SELECT CAST(sum(q3.quota) AS DOUBLE) AS sc, round(sum(q3.quota * rep) / sum(q3.quota), 6) AS mean FROM q3 JOIN reps USING (bin)"))
def level_predicted(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 40, 20)
    reps = v.rows.groupBy("bin").agg(F.floor(F.sum("v").cast("double") / F.count(F.lit(1))).cast("double").alias("rep"))
    return multires.predict_level(v.matrix, HALVES, 3, reps, SEED).select("sc", F.round("mean", 6).alias("mean"))


@query(finish(variable_sql("val", 40, 20), "SELECT block, CAST(block % 3 AS INTEGER) AS worker FROM (SELECT DISTINCT CAST(rid * 8 // n AS INTEGER) AS block FROM rows_)"))
def blocks_assigned(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, n = base(spark, sf_dir, "val")
    return parallel.assign(parallel.plan_blocks(rows, n, 8, align=False), 3)


@query(finish(sample_sql("val", 40, 20, 1, 8), "SELECT bin, CAST(rid // 32768 + 1 AS BIGINT) AS chunk, CAST(count(*) AS BIGINT) AS ones, CAST(sum(rid % 32768) AS BIGINT) AS places FROM picked GROUP BY 1, 2"))
def sampled_bitvectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sample as bitvectors of its own, one for each bin; read back bit by bit."""
    bits = sampler.sampled_bitvectors(_sample(spark, sf_dir, "val", 40, 20, 1, 8))
    places = positions(bits).groupBy("bin", F.expr("rid div 32768 + 1").alias("chunk")).agg(F.sum(F.expr("rid % 32768")).alias("places"))
    return bits.select("bin", "chunk", "ones").join(places, ["bin", "chunk"])


FIG3 = "SELECT rid, n, coalesce(z, -1) AS bin, CAST(rid * 4 // n AS INTEGER) AS sector FROM ev"
WORD = "reverse(lpad(bin(CAST(sum({b}) AS BIGINT)), 32, '0'))"
BIT = "CAST(1 AS BIGINT) << CAST({r}.rid % 32 AS INTEGER)"


@query(finish(base_sql("val") + f"rows_ AS ({FIG3}),\nmatrix AS (SELECT bin, sector, CAST(count(*) AS BIGINT) AS ones FROM rows_ GROUP BY bin, sector),\nquotas AS ({carried_sql(1, 2)}),\npicked AS ({picked_sql()}),", f"SELECT r.bin, CAST(r.rid // 32 AS BIGINT) AS word, {WORD.format(b=BIT.format(r='r'))} AS bits, {WORD.format(b='CASE WHEN p.rid IS NULL THEN 0 ELSE ' + BIT.format(r='p') + ' END')} AS sampled FROM rows_ r LEFT JOIN picked p ON r.rid = p.rid GROUP BY r.bin, r.rid // 32"))
def fig3_worked_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bitvectors of the event types over four sectors, and half of the ones of each bitvector and sector; 32 positions a row, where any is set."""
    rows, n = base(spark, sf_dir, "val")
    rows = rows.select("rid", F.coalesce("z", F.lit(-1)).alias("bin"), F.expr(f"cast(rid * 4 div {max(n, 1)} as int)").alias("sector"))
    picked = sampler.sample(rows, count_matrix(rows), 1, 2, SEED)
    bits = lambda c: F.reverse(F.lpad(F.bin(F.coalesce(F.sum(c), F.lit(0).cast("long"))), 32, "0"))
    one = F.expr("shiftleft(1L, cast(rid % 32 as int))")
    both = rows.select("rid", "bin", one.alias("b"), F.lit(0).cast("long").alias("s")).unionByName(picked.select("rid", "bin", F.lit(0).cast("long").alias("b"), one.alias("s")))
    return both.groupBy("bin", F.expr("rid div 32").alias("word")).agg(bits("b").alias("bits"), bits("s").alias("sampled"))


@query(finish(variable_sql("val", 40, 1), "SELECT variable, block, CAST(count(*) AS BIGINT) AS bitvectors, CAST(sum(c) AS BIGINT) AS ones FROM (SELECT 'val' AS variable, CAST(rid * 4 // n AS INTEGER) AS block, bin, count(*) AS c FROM rows_ GROUP BY 1, 2, 3 UNION ALL SELECT 'user', CAST(rid * 4 // n AS INTEGER), CAST(y % 10 AS INTEGER), count(*) FROM rows_ GROUP BY 1, 2, 3) GROUP BY variable, block"))
def parallel_by_variable(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Variables and blocks of positions at once: an index for each of them, in one job."""
    v = variable(spark, sf_dir, "val", 40, 1)
    rows = parallel.plan_blocks(v.rows.withColumn("user", F.expr("cast(y % 10 as int)")), v.n, 4, align=False)
    indices = build_index(parallel.blocks_by_variable(rows, {"val": "bin", "user": "user"}), by=["variable", "block"])
    return indices.groupBy("variable", "block", "bin").agg(F.sum("ones").alias("c")).groupBy("variable", "block").agg(F.count(F.lit(1)).alias("bitvectors"), F.sum("c").alias("ones"))


@query("SELECT 0 AS block, CAST(count(DISTINCT event_type) AS BIGINT) AS bitvectors, CAST(count(*) AS BIGINT) AS ones FROM events")
def parallel_by_file(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each file has an index of its own; the given tables are one file each."""
    rows = parallel.blocks_by_file(tables.read(spark, sf_dir, "events")).select(F.col("event_id").alias("rid"), "event_type", F.col("block").cast("int").alias("block"))
    codes = rows.withColumn("bin", F.array_position(F.array(*(F.lit(x) for x in ("click", "error", "purchase", "signup", "view"))), F.col("event_type")).cast("int"))
    indices = parallel.build_block_indices(codes)
    return indices.groupBy("block", "bin").agg(F.sum("ones").alias("c")).groupBy("block").agg(F.count(F.lit(1)).alias("bitvectors"), F.sum("c").alias("ones"))
