import numpy as np
import pytest

from binstrata.llm.neighbours import Tree, nearest
from binstrata.llm.queries import op2_nearest

SF = "/root/testdata/sf0.01"


def plain(rows, query_ids, k):
    sound = {i: np.array(v, dtype=np.float64) for i, v in rows if v is not None and all(x is not None and np.isfinite(x) for x in v) and any(x != 0 for x in v)}
    out = {}
    for q in query_ids:
        if q in sound:
            found = sorted(((-float(sum(a * b for a, b in zip(sound[q], x, strict=True))), i) for i, x in sound.items() if i != q and len(x) == len(sound[q])))[:k]
            out[q] = [(i, -s) for s, i in found]
    return out


def test_tree_is_exact_with_factor_one():
    draw = np.random.default_rng(0)
    vectors = np.vstack([draw.normal(size=(700, 5)), draw.normal(size=(300, 5)) * 0.05 + 2])
    norm = np.sqrt((vectors**2).sum(axis=1)).max()
    tree = Tree.from_bytes(Tree(np.arange(1000), vectors, norm, leaf=16).to_bytes())
    queries = draw.normal(size=(60, 5)) * draw.uniform(0.1, 9, (60, 1))
    ids, products = tree.search(queries, 7, factor=1.0)
    want = -np.sort(-(queries @ vectors.T), axis=1)[:, :7]
    assert np.allclose(-np.sort(-products, axis=1), want)
    relaxed = tree.search(queries, 7, factor=0.6)[0]
    assert np.mean([len(set(a) & set(b)) / 7 for a, b in zip(ids.tolist(), relaxed.tolist(), strict=True)]) > 0.5


def test_ties_of_distinct_vectors(spark):
    """Small integers: very many equal products of distinct vectors, and norms from tiny to large."""
    draw = np.random.default_rng(6)
    grid = draw.permutation(np.unique(draw.integers(-2, 3, (3000, 5)), axis=0))
    for scale in (1.0, 2.0**-40, 2.0**40):
        rows = [(int(i), [float(x) * scale for x in v]) for i, v in zip(draw.permutation(len(grid)), grid, strict=True) if v.any()]
        df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
        asked = [i for i, _ in rows if i % 20 == 0]
        got = {}
        for r in nearest(df, df.where("vec_id % 20 = 0"), k=20, factor=1.0, shard_rows=500, lot_rows=50).orderBy("query_id", "rank").collect():
            got.setdefault(r.query_id, []).append((r.vec_id, r.score))
        ids, vectors = np.array([i for i, _ in rows]), np.array([v for _, v in rows])
        for q in asked:
            products = vectors @ vectors[ids == q][0]
            order = [j for j in np.lexsort((ids, -products)) if ids[j] != q][:20]
            assert got[q] == [(int(ids[j]), float(products[j])) for j in order]


def test_edge_cases(spark):
    draw = np.random.default_rng(1)
    rows = [(i, [float(x) for x in draw.normal(size=4)]) for i in range(60)]
    rows += [(i, [1.0, 2.0, 0.5, 0.0]) for i in range(100, 160)]  # a common vector
    rows += [(200, None), (201, [0.0] * 4), (202, [1.0, None, 1.0, 1.0]), (203, [float("nan")] * 4), (204, [float("inf"), 0.0, 0.0, 0.0]), (205, []), (206, [1.0, 1.0]), (207, [2.0, 1.0])]
    df = spark.createDataFrame([(i, v, "s", 0) for i, v in rows], "vec_id long, embedding array<double>, score string, rank int")
    got = {}
    for r in nearest(df, df, k=5, factor=1.0, shard_rows=20, lot_rows=16).orderBy("query_id", "rank").collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    want = plain(rows, [i for i, _ in rows], 5)
    assert got.keys() == {q for q, found in want.items() if found}
    for q, found in got.items():
        assert [x[0] for x in found] == list(range(1, len(found) + 1))
        assert [x[1] for x in found] == [i for i, _ in want[q]]
        assert [x[2] for x in found] == pytest.approx([s for _, s in want[q]], abs=1e-12)
    assert nearest(df.limit(0), df.limit(0)).count() == 0


def test_query_recall(spark):
    rows = [(r.vec_id, r.embedding) for r in spark.read.parquet(f"{SF}/embeddings.parquet").collect()]
    want = plain(rows, [i for i, _ in rows if i % 20 == 0], 20)
    got = {}
    for r in op2_nearest(spark, SF).collect():
        got.setdefault(r.query_id, set()).add(r.vec_id)
    assert got.keys() == want.keys() and all(len(x) == 20 for x in got.values())
    assert np.mean([len(got[q] & {i for i, _ in want[q]}) / 20 for q in want]) >= 0.95
