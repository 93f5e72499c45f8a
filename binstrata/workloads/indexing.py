"""Queries on bins, bitvectors, count matrices and codecs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from binstrata.functions import codecs
from binstrata.functions.expressions import CHUNK, interval_bin, mixed_radix
from binstrata.operators import binning, index, parallel
from binstrata.sources import tables
from binstrata.workloads.registry import base, base_sql, finish, query, variable, variable_sql

EIGHT = (4, 1, 2, 2, 3, 4, 3, 1)


def eight(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(enumerate(EIGHT)), "rid long, v int")


TYPES_SQL = "typed AS (SELECT CAST(event_id AS BIGINT) AS rid, event_type AS v FROM events),\ncodes AS (SELECT v, CAST(row_number() OVER (ORDER BY v) - 1 AS INTEGER) AS bin FROM (SELECT DISTINCT v FROM typed WHERE v IS NOT NULL)),"


def event_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.read(spark, sf_dir, "events").select(F.col("event_id").cast("long").alias("rid"), F.col("event_type").alias("v"))


@query(finish(TYPES_SQL, "SELECT coalesce(bin, -1) AS bin, rid FROM typed LEFT JOIN codes USING (v)"))
def fig2_low_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A bitvector for each distinct value, decoded."""
    rows = event_types(spark, sf_dir)
    return index.positions(index.build_index(binning.assign_distinct(rows, "v", binning.distinct_bins(rows, "v"))))


@query(finish(TYPES_SQL, "SELECT CAST(bin // 2 AS INTEGER) AS bin, rid FROM typed JOIN codes USING (v)"))
def fig2_high_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bitvectors of two neighbouring values each, joined from those of the values."""
    rows = event_types(spark, sf_dir)
    bins = binning.distinct_bins(rows, "v")
    low = index.build_index(binning.assign_distinct(rows, "v", bins))
    return index.positions(index.rollup_index(low, binning.coarsen(bins, 2)))


@query("SELECT CAST(l_quantity AS BIGINT) AS value, CAST(row_number() OVER (ORDER BY CAST(l_quantity AS BIGINT)) - 1 AS INTEGER) AS bin, CAST(count(*) AS BIGINT) AS count FROM lineitem GROUP BY CAST(l_quantity AS BIGINT)")
def bins_distinct_quantity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return binning.distinct_bins(tables.read(spark, sf_dir, "lineitem").select(F.col("l_quantity").cast("long").alias("q")), "q")


CATALOG_SQL = variable_sql("val", 442, 1)


@query(finish(CATALOG_SQL, "SELECT bin, CAST(count(*) AS BIGINT) AS count, CAST(sum(v) AS BIGINT) AS total, min(v) AS least, max(v) AS greatest FROM rows_ GROUP BY bin"))
def bins_equal_interval_value(spark: SparkSession, sf_dir: str) -> DataFrame:
    cat = binning.catalog(variable(spark, sf_dir, "val", 442, 1).rows, "v")
    return cat.select("bin", "count", F.col("total").cast("long").alias("total"), "least", "greatest")


@query(
    finish(
        base_sql("val"),
        """SELECT CAST(row_number() OVER (ORDER BY low) - 1 AS INTEGER) AS bin, (SELECT CAST(count(*) AS BIGINT) FROM base b WHERE b.v >= low AND (nxt IS NULL OR b.v < nxt)) AS count FROM (
SELECT min(v) AS low, lead(min(v)) OVER (ORDER BY min(v)) AS nxt FROM (
SELECT v, (upto - c) * 50 // total AS part FROM (SELECT v, c, sum(c) OVER (ORDER BY v ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS upto, sum(c) OVER () AS total FROM (SELECT v, count(*) AS c FROM base GROUP BY v))) GROUP BY part)""",
    )
)
def bins_equal_density_value(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, _ = base(spark, sf_dir, "val")
    bins = binning.equal_density_bins(rows, "v", 50, exact=True)
    return rows.groupBy(bins.column(F.col("v")).alias("bin")).agg(F.count(F.lit(1)).alias("count"))


@query(finish(CATALOG_SQL, "SELECT CAST(bin // 10 AS INTEGER) AS bin, CAST(count(*) AS BIGINT) AS count, CAST(count(DISTINCT bin) AS BIGINT) AS children FROM rows_ GROUP BY bin // 10"))
def bins_coarsened(spark: SparkSession, sf_dir: str) -> DataFrame:
    return binning.parents(binning.coarsen(binning.catalog(variable(spark, sf_dir, "val", 442, 1).rows, "v"), 10)).select("bin", "count", "children")


@query(finish(CATALOG_SQL, "SELECT bin, round(CAST(sum(v) AS DOUBLE) / count(*), 6) AS rep_mean, (min(v) + max(v)) / 2.0::DOUBLE AS rep_mid FROM rows_ GROUP BY bin"))
def bin_representatives(spark: SparkSession, sf_dir: str) -> DataFrame:
    cat = binning.catalog(variable(spark, sf_dir, "val", 442, 1).rows, "v")
    mid = binning.with_representative(cat, "mid").select("bin", F.col("rep").alias("rep_mid"))
    return binning.with_representative(cat).select("bin", F.round("rep", 6).alias("rep_mean")).join(mid, "bin")


@query(finish(variable_sql("price", 67, 1), f"SELECT bin, CAST(rid // {CHUNK} + 1 AS BIGINT) AS chunk, CAST(count(*) AS BIGINT) AS ones FROM rows_ GROUP BY bin, rid // {CHUNK}"))
def bitvector_ones_per_chunk(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index.build_index(variable(spark, sf_dir, "price", 67, 1).rows).select("bin", "chunk", F.bitmap_count("bits").alias("ones"))


@query(finish(variable_sql("val", 40, 1), "SELECT bin, rid FROM rows_"))
def bitvector_positions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index.positions(index.build_index(variable(spark, sf_dir, "val", 40, 1).rows))


@query(finish(variable_sql("val", 40, 1), "SELECT CAST(bin // 4 AS INTEGER) AS bin, rid FROM rows_"))
def rollup_index_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = variable(spark, sf_dir, "val", 40, 1).rows
    parents = binning.coarsen(binning.catalog(rows, "v"), 4).select("bin", "parent")
    return index.positions(index.rollup_index(index.build_index(rows), parents))


TRIPLE_SQL = (
    base_sql("price")
    + "ends AS (SELECT "
    + ", ".join(f"min({c}) AS lo{c}, max({c}) AS hi{c}" for c in ("VX", "VY", "VZ"))
    + " FROM base),\ncoded AS (SELECT base.*, "
    + ", ".join(f"CAST(({c} - lo{c}) * 13 // (hi{c} - lo{c} + 1) AS INTEGER) AS b{c}" for c in ("VX", "VY", "VZ"))
    + " FROM base, ends),\ntriples AS (SELECT *, CAST(((CAST(bVX + 2 AS BIGINT) * 15 + bVY + 2) * 15 + bVZ + 2) AS BIGINT) AS bin, CAST(rid * 20 // n AS INTEGER) AS sector FROM coded),\n"
)


def triples(spark: SparkSession, sf_dir: str, bins: int = 13, sectors: int = 20) -> tuple[DataFrame, int]:
    """Particles with the code of their three-attribute bin; about 2,000 codes, of which few are occupied."""
    rows, n = base(spark, sf_dir, "price")
    ends = rows.agg(*(f(c).alias(f"{c}{i}") for c in ("VX", "VY", "VZ") for i, f in enumerate((F.min, F.max)))).first()
    coded = [(interval_bin(F.col(c), ends[f"{c}0"] or 0, ends[f"{c}1"] or 0, bins), bins) for c in ("VX", "VY", "VZ")]
    return rows.withColumn("bin", mixed_radix(coded)).withColumn("sector", F.expr(f"cast(rid * {sectors} div {max(n, 1)} as int)")), n


@query(finish(TRIPLE_SQL, "SELECT bin, CAST(count(*) AS BIGINT) AS ones FROM triples GROUP BY bin"))
def multi_bins_price_triple(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index.build_index(triples(spark, sf_dir)[0]).groupBy("bin").agg(F.sum("ones").alias("ones"))


@query(finish(variable_sql("val", 40, 4), "SELECT bin, sector, CAST(count(*) AS BIGINT) AS ones, CAST(sum(v) AS BIGINT) AS total FROM rows_ GROUP BY bin, sector"))
def count_matrix_value(spark: SparkSession, sf_dir: str) -> DataFrame:
    matrix = index.count_matrix(variable(spark, sf_dir, "val", 40, 4).rows, "v")
    return matrix.select("bin", "sector", "ones", F.col("total").cast("long").alias("total"))


@query("WITH n AS (SELECT count(*) AS n FROM lineitem), r AS (SELECT CAST(l_quantity AS BIGINT) - 1 AS bin, (row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey) - 1) * 8 // n.n AS sector FROM lineitem, n) SELECT CAST(bin AS INTEGER) AS bin, CAST(sector AS INTEGER) AS sector, CAST(count(*) AS BIGINT) AS ones FROM r GROUP BY ROLLUP (bin, sector) HAVING bin IS NOT NULL")
def count_matrix_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, n = base(spark, sf_dir, "price")
    return index.matrix_with_totals(rows.select((F.col("MASS") - 1).cast("int").alias("bin"), F.expr(f"cast(rid * 8 div {max(n, 1)} as int)").alias("sector")))


@query(finish(variable_sql("val", 8, 4), "SELECT bin, " + ", ".join(f"CAST(count(*) FILTER (WHERE sector = {s}) AS BIGINT) AS c{s}" for s in range(4)) + " FROM rows_ GROUP BY bin"))
def count_matrix_wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    return index.matrix_wide(variable(spark, sf_dir, "val", 8, 4).matrix, 4)


@query(finish(variable_sql("val", 40, 8), "SELECT CAST(rid * 8 // n AS INTEGER) AS block, CAST(count(*) AS BIGINT) AS rows, min(rid) AS first_rid, max(rid) AS last_rid, min(y) AS y_min, max(y) AS y_max, min(v) AS v_min, max(v) AS v_max FROM rows_ GROUP BY rid * 8 // n"))
def manifest_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, n = base(spark, sf_dir, "val")
    return index.build_manifest(parallel.plan_blocks(rows, n, 8, align=False), ["y", "v"])


@query("SELECT CAST(count(*) * 442 AS BIGINT) AS low_bits, CAST(count(*) * 45 AS BIGINT) AS high_bits FROM events")
def index_raw_bits(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = tables.read(spark, sf_dir, "events").agg(F.count(F.lit(1)).alias("n"))
    return n.select((F.col("n") * index.raw_index_bits(1, 442)).alias("low_bits"), (F.col("n") * index.raw_index_bits(1, 45)).alias("high_bits"))


@query("SELECT CAST(count(*) AS BIGINT) AS ones, CAST(count(*) AS BIGINT) AS covered, true AS sound FROM events")
def index_verified(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 40, 1)
    return index.verify_index(index.build_index(v.rows), v.n)


@query(finish(variable_sql("val", 40, 1), "SELECT bin, rid FROM rows_"))
def index_appended(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = variable(spark, sf_dir, "val", 40, 1)
    old = index.build_index(v.rows.where(F.col("rid") < v.n * 3 // 4))
    return index.positions(index.append_index(old, v.rows.where(F.col("rid") >= v.n * 3 // 4)))


@query(finish(variable_sql("val", 40, 1), "SELECT variable, bin, CAST(count(*) AS BIGINT) AS ones FROM (SELECT 'val' AS variable, bin FROM rows_ UNION ALL SELECT 'z', CAST(z AS INTEGER) FROM rows_) GROUP BY variable, bin"))
def indices_of_two_variables(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = variable(spark, sf_dir, "val", 40, 1).rows
    return index.build_indices(rows, {"val": "bin", "z": "z"}).groupBy("variable", "bin").agg(F.sum("ones").alias("ones"))


def _sizes(spark: SparkSession, sf_dir: str, encode) -> DataFrame:
    rows = index.build_index(variable(spark, sf_dir, "val", 442, 1).rows)
    coded = rows.select(F.length("bits").alias("raw"), F.length(codecs.column_function(encode)("bits")).alias("size"))
    return coded.agg(F.count(F.lit(1)).alias("bitmaps"), F.sum("raw").alias("raw_bytes"), F.sum("size").alias("coded_bytes"))


@query()
def wah_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _sizes(spark, sf_dir, codecs.wah_encode)


@query()
def bytealign_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _sizes(spark, sf_dir, codecs.bytealign_encode)


@query()
def hybrid_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _sizes(spark, sf_dir, codecs.pack)


@query("WITH f AS (SELECT CAST(round(value * 100) AS BIGINT) >= 5000 AS a, user_id % 3 = 0 AS b FROM events) SELECT CAST(count(*) FILTER (WHERE a AND b) AS BIGINT) AS both, CAST(count(*) FILTER (WHERE a OR b) AS BIGINT) AS either, CAST(count(*) FILTER (WHERE a <> b) AS BIGINT) AS one, CAST(count(*) FILTER (WHERE a AND NOT b) AS BIGINT) AS first_only FROM f")
def bitops_and_or_xor(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, _ = base(spark, sf_dir, "val")
    a = index.build_index(rows.where("v >= 5000").withColumn("bin", F.lit(0))).select("chunk", F.col("bits").alias("a"))
    b = index.build_index(rows.where("y % 3 = 0").withColumn("bin", F.lit(0))).select("chunk", F.col("bits").alias("b"))
    both = a.join(b, "chunk", "full_outer")
    ops = {"both": "and", "either": "or", "one": "xor", "first_only": "andnot"}
    counts = both.select(*(F.bitmap_count(codecs.pair_function(op)("a", "b")).alias(name) for name, op in ops.items()))
    return counts.agg(*(F.sum(name).alias(name) for name in ops))


@query(finish(variable_sql("val", 40, 1), "SELECT bin, CAST(min(v) AS DOUBLE) AS rep FROM (SELECT *, row_number() OVER (PARTITION BY bin ORDER BY v) AS k, count(*) OVER (PARTITION BY bin) AS c FROM rows_) WHERE k * 2 >= c GROUP BY bin"))
def bin_medians(spark: SparkSession, sf_dir: str) -> DataFrame:
    return binning.medians(variable(spark, sf_dir, "val", 40, 1).rows, "v")


@query(finish(variable_sql("val", 442, 1), "SELECT bin, CAST(bin // 10 AS INTEGER) AS parent1, CAST(bin // 100 AS INTEGER) AS parent2 FROM (SELECT DISTINCT bin FROM rows_)"))
def bins_hierarchy(spark: SparkSession, sf_dir: str) -> DataFrame:
    return binning.hierarchy(binning.catalog(variable(spark, sf_dir, "val", 442, 1).rows, "v"), [10, 10]).select("bin", "parent1", "parent2")


@query(finish(variable_sql("val", 442, 1) + "c AS (SELECT bin, count(*) AS c FROM rows_ GROUP BY bin),\nr AS (SELECT bin, c, sum(c) OVER (ORDER BY bin ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) - c AS before, sum(c) OVER () AS total FROM c),", "SELECT CAST(least(9, before * 10 // total) AS INTEGER) AS bin, CAST(sum(c) AS BIGINT) AS count, CAST(count(*) AS BIGINT) AS children FROM r GROUP BY 1"))
def bins_coarsened_by_density(spark: SparkSession, sf_dir: str) -> DataFrame:
    cat = binning.coarsen(binning.catalog(variable(spark, sf_dir, "val", 442, 1).rows, "v"), by="density", groups=10)
    return binning.parents(cat).select("bin", "count", "children")


@query(finish(base_sql("val"), "SELECT CASE WHEN v < 1000 THEN 0 WHEN v < 5000 THEN 1 WHEN v < 20000 THEN 2 ELSE 3 END AS bin, CAST(count(*) AS BIGINT) AS count FROM base GROUP BY 1"))
def bins_explicit(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows, _ = base(spark, sf_dir, "val")
    return rows.groupBy(binning.explicit_bins([0, 1000, 5000, 20_000, 1_000_000]).column(F.col("v")).alias("bin")).agg(F.count(F.lit(1)).alias("count"))
