import collections

import numpy as np
import pytest
from pyspark.sql import functions as F

from binstrata.functions.expressions import sector_by_number
from binstrata.operators import baselines, multires, quota, sampler, subset
from binstrata.operators.binning import equal_interval_bins
from binstrata.operators.index import build_index, count_matrix
from binstrata.plans.engine import Engine, EngineConfig, SampleRequest, sample_query


@pytest.fixture(scope="module")
def rows(spark):
    draw = np.random.default_rng(8)
    values = np.concatenate([draw.exponential(300, 3000), draw.normal(2000, 100, 1000)]).astype(int)
    df = spark.createDataFrame([(i, int(v)) for i, v in enumerate(values)], "rid long, v long")
    bins = equal_interval_bins(df, "v", 30)
    return df.withColumn("bin", bins.column(F.col("v"))).withColumn("sector", sector_by_number(F.col("rid"), 4000, 10)).cache()


@pytest.fixture(scope="module")
def matrix(rows):
    return count_matrix(rows).cache()


def rids(df):
    return {r.rid for r in df.select("rid").collect()}


@pytest.mark.parametrize("rule", quota.RULES)
@pytest.mark.parametrize("rate", [(1, 8), (1, 100), (1, 1), (0, 1)])
def test_quotas(matrix, rule, rate):
    num, den = rate
    got = quota.cell_quotas(matrix, num, den, rule, seed=3).collect()
    assert all(0 <= r.quota <= r.ones for r in got)
    share = lambda x: x * num / den
    if num == den:
        assert all(r.quota == r.ones for r in got)
    if rule in ("floor", "half_up", "ceil", "carry_bin", "carry_all"):
        assert all(abs(r.quota - share(r.ones)) <= 1 for r in got)
    bins, sectors = collections.Counter(), collections.Counter()
    for r in got:
        bins[r.bin] += r.quota - share(r.ones)
        sectors[r.sector] += r.quota - share(r.ones)
    if rule in ("carry_bin", "carry_all"):
        assert all(abs(x) <= 1 for x in bins.values())
    if rule in ("carry_all", "diffuse"):
        assert abs(sum(bins.values())) <= 1
    if rule == "diffuse":
        assert all(abs(x) <= 1 for x in sectors.values())


def test_sample_has_its_quotas_and_depends_on_the_seed_alone(spark, rows, matrix):
    quotas = {(r.bin, r.sector): r.quota for r in quota.cell_quotas(matrix, 1, 8, seed=1).collect() if r.quota}
    got = sampler.sample(rows, matrix, 1, 8, 1).collect()
    assert collections.Counter((r.bin, r.sector) for r in got) == quotas
    for parts in (1, 7):
        assert rids(sampler.sample(rows.repartition(parts), matrix, 1, 8, 1)) == {r.rid for r in got}
    assert rids(sampler.sample(rows, matrix, 1, 8, 2)) != {r.rid for r in got}
    assert rids(sampler.sample(rows, matrix, 1, 1)) == set(range(4000)) and not rids(sampler.sample(rows, matrix, 0, 1))


def test_threshold_plan_meets_quotas(rows, matrix):
    for num, den in ((1, 8), (1, 100)):
        quotas = quota.cell_quotas(matrix, num, den, seed=1)
        got = collections.Counter((r.bin, r.sector) for r in sampler.index_sample(rows, quotas, 1, plan="threshold").collect())
        assert got == {(r.bin, r.sector): r.quota for r in quotas.collect() if r.quota}


def test_sample_from_bits(spark):
    rows = spark.range(100_000).select(F.col("id").alias("rid"), (F.col("id") % 5).cast("int").alias("bin"), F.expr("cast(id div 32768 as int)").alias("sector"))
    quotas = quota.cell_quotas(count_matrix(rows), 1, 50)
    got = sampler.index_sample_from_bits(build_index(rows), quotas, 1).collect()
    assert collections.Counter((r.bin, r.sector) for r in got) == {(r.bin, r.sector): r.quota for r in quotas.collect()}
    assert all(r.rid % 5 == r.bin and r.rid // 32_768 == r.sector for r in got) and len({r.rid for r in got}) == len(got)


def test_worked_half_sample(spark):
    """32 rows in 4 sectors, the first value 12 times: half of every cell, 6 of the first."""
    values = [1, 1, 1, 1, 2, 2, 3, 3, 1, 1, 2, 2, 3, 3, 4, 4, 1, 1, 1, 1, 2, 2, 4, 4, 1, 1, 2, 2, 3, 3, 4, 4]
    df = spark.createDataFrame([(i, v - 1, i // 8) for i, v in enumerate(values)], "rid long, bin int, sector int")
    got = sampler.sample(df, count_matrix(df), 1, 2).collect()
    assert len(got) == 16 and sum(r.bin == 0 for r in got) == 6
    assert collections.Counter((r.bin, r.sector) for r in got) == {k: n // 2 for k, n in collections.Counter((v - 1, i // 8) for i, v in enumerate(values)).items()}
    whole, half = (count_matrix(x).groupBy("bin").agg(F.sum("ones").alias("ones")) for x in (df, sampler.sample(df, count_matrix(df), 1, 2)))
    assert sampler.entropy(whole).first()[0] == pytest.approx(sampler.entropy(half).first()[0])


def test_every_row_is_as_likely(spark):
    df = spark.range(200).select(F.col("id").alias("rid"), (F.col("id") % 4).cast("int").alias("bin"), F.lit(0).alias("sector"))
    matrix, hits = count_matrix(df), collections.Counter()
    for seed in range(60):
        hits.update(rids(sampler.sample(df, matrix, 1, 4, seed)))
    mean = sum(hits.values()) / 200
    assert abs(mean - 15) < 0.2 and max(abs(n - 15) for n in hits.values()) < 5 * (60 * 0.25 * 0.75) ** 0.5


def test_levels_nest(rows, matrix):
    levels = multires.build_levels(rows, matrix, [(1, 2)] * 4, 5).cache()
    sets = [rids(multires.at_level(levels, i)) for i in range(5)]
    assert all(a >= b for a, b in zip(sets, sets[1:], strict=False)) and [len(s) for s in sets] == pytest.approx([4000, 2000, 1000, 500, 250], abs=3)
    out = {r.rid for r in multires.level_delta(levels, 1, 3).collect()}
    assert sets[1] - out == sets[3]
    walk = multires.Explorer(levels, 4)
    now = rids(walk.fetch())
    now |= rids(walk.finer())
    assert now == sets[3]
    assert now - rids(walk.coarser()) == sets[4] and walk.coarser().count() == 0


def test_subsets(rows):
    bins = equal_interval_bins(rows, "v", 30)
    index = build_index(rows)
    for where in ("v between 100 and 333", "v < 50 or v > 2000", "not v > 40"):
        want = rids(rows.where(where))
        assert rids(subset.subset_from_index(index, rows, "v", bins, where)) == want
        assert rids(subset.subset_from_index(index, rows, "v", bins, where, edge_policy="snap")) >= want
        assert rids(subset.subset_from_index(index, rows, "v", bins, where, (500, 900))) == {r for r in want if 500 <= r <= 900}
        got = rids(subset.sample_subset(rows, 1, 4, where, {"rid": (0, 3000)}))
        assert got <= {r for r in want if r <= 3000} and abs(len(got) - len({r for r in want if r <= 3000}) / 4) <= 1
    inside, edge = subset.touched("v between 100 and 333", "v", bins)
    assert subset.loaded(index, inside + edge).first().bytes < subset.loaded(index, None).first().bytes


def test_baselines(rows):
    assert len(rids(baselines.simple_random(rows, 1, 8, 1))) == 500
    strata = baselines.kdtree_strata(rows, ["rid", "v"], 5)
    sizes = collections.Counter(r.leaf for r in strata.collect())
    assert len(sizes) == 32 and max(sizes.values()) - min(sizes.values()) <= 1
    assert len(rids(baselines.kdtree_sample(rows, ["rid", "v"], 5, 1, 8, 1))) == 500
    near = collections.Counter(r.leaf for r in baselines.kdtree_strata(rows, ["rid", "v"], 3, exact=False).collect())
    assert len(near) == 8 and max(near.values()) < 2 * min(near.values())
    assert len(rids(baselines.stratified(rows, "sector", 1, 8, 1))) == 500
    assert baselines.resample_until(lambda a, b: b / 100, [(1, 64), (1, 32), (1, 4)], 0.4)[0] == (1, 32)


def test_ranged_tree_has_the_same_leaves(spark, rows):
    ties = rows.withColumn("v", F.col("v") % 7)
    for df, dims in ((rows, ["v", "rid"]), (ties, ["v", "sector"])):
        a = {(r.rid, r.leaf) for r in baselines.kdtree_strata(df, dims, 4).collect()}
        assert {(r.rid, r.leaf) for r in baselines.kdtree_strata_ranged(df, dims, 4, ranges=8).collect()} == a


def test_plan_of_a_sample(spark):
    """Rows move once, by cell; quotas are broadcast; nothing runs in Python; a threshold comes before the move."""
    rows = spark.range(1000).select(F.col("id").alias("rid"), (F.col("id") % 3).cast("int").alias("bin"), F.lit(0).alias("sector"))
    quotas = spark.createDataFrame([(0, 0, 333, 5), (1, 0, 333, 5)], "bin int, sector int, ones long, quota long")
    plan = sampler.index_sample(rows, quotas, cells=3, plan="rank")._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "Python" not in plan
    assert plan.count("hashpartitioning(bin") == 1 and "SinglePartition" not in plan
    plan = sampler.index_sample(rows, quotas, cells=3)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "SinglePartition" not in plan
    assert rids(sampler.index_sample(rows, quotas, cells=3, plan="rank")) == rids(sampler.index_sample(rows, quotas, cells=3))


def test_simple_random_by_counted_keys(spark, rows, monkeypatch):
    want = rids(baselines.simple_random(rows, 1, 3, 5))
    monkeypatch.setattr(baselines, "SMALL", 10)
    assert rids(baselines.simple_random(rows, 1, 3, 5)) == want and len(want) == 1333


def test_trees_of_large_nodes_use_ranges(rows, monkeypatch):
    want = {(r.rid, r.leaf) for r in baselines.kdtree_strata(rows, ["rid", "v"], 4).collect()}
    monkeypatch.setattr(baselines, "NODE_ROWS", 1200)
    assert {(r.rid, r.leaf) for r in baselines.kdtree_strata(rows, ["rid", "v"], 4).collect()} == want


@pytest.fixture(scope="module")
def engine(spark, rows, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("engine"))
    rows.select("rid", "v", (F.col("rid") % 7).alias("w")).write.parquet(f"{path}/raw")
    return Engine.build(spark.read.parquet(f"{path}/raw"), "v", 4000, EngineConfig(bins=30, group=5, sectors=10, intervals=20, quantiles=20), f"{path}/index")


def test_engine(spark, rows, engine):
    low = engine.execute(SampleRequest("v", rate=(1, 8), seed=1))
    high = engine.execute(SampleRequest("v", rate=(1, 8), seed=1, level="high"))
    assert rids(low) == rids(sampler.sample(rows, count_matrix(rows), 1, 8, 1))
    assert low.count() == high.count() and high.select("bin").distinct().count() <= 6
    for where in ("v > 1000", "v between 100 and 333 or v in (5, 2000)", "not v < 250"):
        assert rids(engine.execute(SampleRequest("v", where=where))) == rids(rows.where(where))
    inside, edge, seen = engine.touched("v between 100 and 333")
    assert len(edge) == 2 and seen < 6 + 30
    part = rows.where("v < 500 and rid between 300 and 2222 and rid % 7 between 2 and 4")
    got = engine.execute(SampleRequest("v", "v < 500", (("rid", 300, 2222), ("w", 2, 4)), (1, 4), seed=3))
    assert rids(got) <= rids(part) and abs(got.count() - part.count() / 4) <= 1
    rate = engine.choose([(1, 100), (1, 8), (1, 2)], 5.0)
    assert rate is not None and engine.sample_to_target([(1, 100), (1, 8), (1, 2)], 5.0).count() > 0
    assert engine.choose([(1, 100)], 1e-9) is None
    exact = engine.meta.profile["moments"].first()
    assert engine.predict(1, 8)["moments"].first()["mean"] == pytest.approx(exact["mean"], rel=0.02)
    rows.select("rid", "v").createOrReplaceTempView("plain")
    got = sample_query(spark, "plain", "v", 4000, "v < 500", (("rid", 0, 1999),), (1, 4), EngineConfig(bins=30, sectors=10))
    assert abs(got.count() - rows.where("v < 500 and rid < 2000").count() / 4) <= 1


def test_prediction_opens_metadata_only_and_requests_touched_bitvectors(spark, engine):
    again = Engine.load(spark, engine.path, "v")
    for df in (*again.predict(1, 4).values(), *again.predict(1, 4, level="high").values()):
        files = df.inputFiles()
        assert files and all("/matrix/" in f or "/catalog/" in f for f in files)
    bins = engine.meta.bins
    aligned = f"v between {bins.bounds(2)[0]} and {bins.bounds(6)[1]}"
    assert again.touched(aligned)[1] == []
    files = again.chosen(aligned).inputFiles()
    assert files and all("/bits/" in f for f in files)
    assert rids(again.execute(SampleRequest("v", where=aligned))) == rids(engine.rows.where(aligned))
    with pytest.raises(ValueError):
        again.execute(SampleRequest("v", where="v < 77"))


def test_prediction_on_a_subset(rows, engine):
    """Counts are those of the subset, whichever cells the conditions cut."""
    for where, span in (("v between 100 and 333", None), (None, (0, 399)), (None, (137, 2950)), (None, (410, 450)), ("v > 1000", (400, 1234)), ("v < 90", (5, 3999)), (None, (3700, 9000))):
        kept = rows.where(where or "true").where(F.col("rid").between(*span) if span else F.lit(True))
        want = {tuple(r) for r in kept.groupBy("bin", "sector").count().collect()}
        assert {tuple(r) for r in engine.subset_matrix(where, span).where("ones > 0").collect()} == want, (where, span)
    told = engine.predict(1, 4, where="v between 100 and 333", rids=(137, 2950))
    real = rows.where("v between 100 and 333 and rid between 137 and 2950").agg(F.avg("v")).first()[0]
    assert told["moments"].first()["mean"] == pytest.approx(real, rel=0.05)


def test_marks_are_the_index_sample(spark, rows):
    """Cells are cut where their quotas end, without moving rows that are surely in or out; short cells are ranked in full."""
    matrix = count_matrix(rows)
    for num, den in ((1, 4), (1, 100)):
        quotas = quota.cell_quotas(matrix, num, den, seed=5)
        want = rids(sampler.index_sample(rows, quotas, 5))
        ends = sampler.cell_ends(rows, quotas, 5, 500)
        assert rids(sampler.with_mark(rows, ends, "taken", 5, 500).where("taken")) == want
    one = rows.withColumns({"bin": F.lit(0), "sector": F.lit(0)})
    quotas = spark.createDataFrame([(0, 0, 4000, 1333)], "bin int, sector int, ones long, quota long")
    far = quotas.withColumn("ones", F.lit(400_000).cast("long"))  # looked for in a wrong place
    for q in (quotas, far):
        assert rids(sampler.with_mark(one, sampler.cell_ends(one, q, 5, 1), "taken", 5, 1).where("taken")) == rids(baselines.simple_random(rows, 1, 3, 5))


def test_tree_is_cut_without_moving_rows(rows, monkeypatch):
    """Medians among ties, nulls and negative values; nothing is ranked but a few rows."""
    odd = rows.select("rid", F.when(F.col("rid") % 5 > 0, F.col("v") % 3 - 1).alias("v"), "sector")
    for df, dims, depth in ((rows, ["v", "sector"], 5), (odd, ["v", "sector"], 5), (odd.where("rid < 9"), ["v", "sector"], 5), (rows.where("rid < 0"), ["v"], 2)):
        want = {(r.rid, r.leaf) for r in baselines.kdtree_strata(df, dims, depth).collect()}
        monkeypatch.setattr(baselines, "RANKED", 10)
        monkeypatch.setattr(baselines, "SLOTS", 64)
        got = baselines.kdtree_strata_ranged(df, dims, depth, ranges=4)
        assert {(r.rid, r.leaf) for r in got.collect()} == want
        assert "hashpartitioning(leaf" not in got._jdf.queryExecution().executedPlan().toString()
        monkeypatch.undo()
