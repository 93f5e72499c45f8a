"""Approximate nearest neighbours by inner product: a vantage-point tree for each shard.

The largest inner product becomes the smallest Euclidean distance once every vector gets
one more component that brings it to the common largest norm, and queries get a zero
there; distances then obey the triangle inequality. A tree node holds a vantage point and
the range of distances from it to either half of its points. A half is left out if the
triangle inequality puts all of it beyond `factor` times the distance of the k-th best
point so far: with factor one nothing that counts is lost, a smaller factor prunes more.
Distances come from a difference of squares, so bounds are slackened by what rounding may
do at the common norm. Products that decide are computed apart for each pair, in one way
everywhere, and equal ones are ordered by id.

Equal vectors are indexed once; of a class of equal vectors no query can need more than
the k+1 smallest ids, so only these are kept beside it.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from binstrata.llm.common import cut

LEAF = 128
#: Vectors in a shard and queries in a lot, on average: what a task holds at once.
SHARD_ROWS = 16_384
LOT_ROWS = 16_384
FACTOR = 0.85
#: Shares of the norm: what rounding may take from a distance, and from a product in a table of products.
SLACK, ROUNDING = 1e-6, 1e-12


class Tree:
    """Points in leaf order with a flat list of nodes.

    A node is (leaf, from, to) or (vantage row, near child, far child, near range, far range).
    """

    def __init__(self, ids: np.ndarray, vectors: np.ndarray, norm: float, leaf: int = LEAF, seed: int = 1):
        rest = np.sqrt(np.maximum(norm * norm - (vectors * vectors).sum(axis=1), 0.0))
        self.points = np.hstack([vectors, rest[:, None]])
        self.ids, self.norm, self.leaf = ids, float(norm), leaf
        self.draw = np.random.default_rng(seed)
        order = np.arange(len(ids))
        self.nodes: list[tuple] = []
        self._split(order, 0, len(order))
        self.points, self.ids = self.points[order], ids[order]
        self.vantage = {n: self.points_of[n] for n in range(len(self.nodes)) if n in self.points_of}
        del self.draw, self.points_of

    points_of: dict[int, np.ndarray]

    def to_bytes(self) -> bytes:
        """Plain arrays and tuples, so that any process can read them."""
        return pickle.dumps({"ids": self.ids, "norm": self.norm, "points": self.points, "nodes": self.nodes, "vantage": self.vantage})

    @classmethod
    def from_bytes(cls, data: bytes) -> Tree:
        tree = cls.__new__(cls)
        tree.__dict__.update(pickle.loads(data))
        return tree

    def _split(self, order: np.ndarray, low: int, high: int) -> int:
        me = len(self.nodes)
        if not me:
            self.points_of = {}
        self.nodes.append(())
        if high - low <= self.leaf:
            self.nodes[me] = (True, low, high)
            return me
        rows = order[low:high]
        some = self.draw.choice(rows, min(8, len(rows)), replace=False)
        others = self.points[self.draw.choice(rows, min(64, len(rows)), replace=False)]
        spread = [np.var(np.sqrt(np.maximum(((others - self.points[s]) ** 2).sum(axis=1), 0))) for s in some]
        point = self.points[some[int(np.argmax(spread))]]
        self.points_of[me] = point
        distance = np.sqrt(np.maximum(((self.points[rows] - point) ** 2).sum(axis=1), 0))
        by = np.lexsort((rows, distance))
        order[low:high], distance = rows[by], distance[by]
        half = (high - low) // 2
        ranges = (distance[0], distance[half - 1]), (distance[half], distance[-1])
        near = self._split(order, low, low + half)
        far = self._split(order, low + half, high)
        self.nodes[me] = (False, near, far, *ranges)
        return me

    def search(self, queries: np.ndarray, k: int, factor: float = FACTOR) -> tuple[np.ndarray, np.ndarray]:
        """The k best rows of each query found, by (product, id), and their products; -1 where there are fewer."""
        k = max(1, k)
        points, norm = self.points[:, :-1], self.norm
        length = np.sqrt((queries * queries).sum(axis=1))
        per_norm = np.where(length > 0, norm / np.where(length > 0, length, 1.0), 0.0)
        scaled = np.hstack([queries * per_norm[:, None], np.zeros((len(queries), 1))])
        best = np.full((len(queries), k), -np.inf)
        rows = np.full((len(queries), k), -1, dtype=np.int64)
        ids = np.append(self.ids, np.iinfo(np.int64).max)  # row -1: none

        def distances(products: np.ndarray) -> np.ndarray:
            """Distances in the tree from products with a query of the common norm."""
            return np.sqrt(np.maximum(2 * norm * norm - 2 * products, 0.0))

        def take(active: np.ndarray, low: int, high: int) -> None:
            table = queries[active] @ points[low:high].T
            least = best[active, -1] - ROUNDING * length[active] * norm
            one, other = np.nonzero(table >= least[:, None])
            if not len(one):
                return
            owners = np.unique(one)
            products = np.einsum("nd,nd->n", queries[active[one]], points[low + other])
            kept = active[owners]
            owner = np.concatenate([np.repeat(kept, k), active[one]])
            product = np.concatenate([best[kept].ravel(), products])
            row = np.concatenate([rows[kept].ravel(), low + other])
            order = np.lexsort((ids[row], -product, owner))
            owner, starts = owner[order], np.searchsorted(owner[order], np.sort(kept))
            place = np.arange(len(owner)) - np.repeat(starts, np.diff(np.append(starts, len(owner))))
            first = place < k
            best[owner[first], place[first]] = product[order][first]
            rows[owner[first], place[first]] = row[order][first]

        def visit(node: int, active: np.ndarray) -> None:
            if not len(active):
                return
            what = self.nodes[node]
            if what[0]:
                take(active, what[1], what[2])
                return
            _, near, far, near_range, far_range = what
            d = distances(scaled[active] @ self.vantage[node])
            bound = [np.maximum(np.maximum(lo - d, d - hi), 0.0) for lo, hi in (near_range, far_range)]
            first = bound[0] <= bound[1]

            def left(which: np.ndarray, b: np.ndarray) -> np.ndarray:
                worst = best[active, -1]
                limit = np.where(worst == -np.inf, np.inf, distances(np.where(worst == -np.inf, 0.0, worst) * per_norm[active]))
                return active[which & (b <= factor * limit + SLACK * norm)]

            visit(near, left(first, bound[0]))
            visit(far, left(~first, bound[1]))
            visit(far, left(first, bound[1]))
            visit(near, left(~first, bound[0]))

        visit(0, np.arange(len(queries)))
        return np.where(rows >= 0, self.ids[rows], -1), best


def usable(df: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """Rows (id, vector array<double>, dim) without null, zero and non-finite vectors."""
    rows = df.select(df[id_col].cast("long").alias("id"), df[vector_col].cast("array<double>").alias("vector")).where("id is not null and vector is not null")
    sound = F.forall("vector", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != float("inf")))
    return rows.where(sound & F.exists("vector", lambda x: x != 0)).withColumn("dim", F.size("vector"))


def build(distinct: DataFrame, norms: dict[int, float], shards: int, leaf: int = LEAF) -> DataFrame:
    """Rows (dim, shard, tree binary): one vantage-point tree for each shard, over all vectors."""

    def plant(key: tuple, part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values("id")
        tree = Tree(part["id"].to_numpy(), np.vstack(part["vector"].to_numpy()).astype(np.float64), norms[int(key[0])], leaf)
        return pd.DataFrame({"dim": [key[0]], "shard": [key[1]], "tree": [tree.to_bytes()]})

    keyed = distinct.select("dim", F.pmod(F.xxhash64("id"), F.lit(shards)).alias("shard"), "id", "vector")
    return keyed.groupBy("dim", "shard").applyInPandas(plant, "dim int, shard long, tree binary")


def nearest(df: DataFrame, queries: DataFrame, k: int = 20, factor: float = FACTOR, id_col: str = "vec_id", vector_col: str = "embedding", shard_rows: int = SHARD_ROWS, lot_rows: int = LOT_ROWS) -> DataFrame:
    """Rows (query_id, rank, vec_id, score): the k rows of largest inner product found for each query.

    The query's own row (by id) is not a candidate. Ranks start at 1; ties go to the
    smaller id. With `factor` one the result is exact, with less it is approximate. Null,
    zero and non-finite vectors take no part on either side; vectors meet only vectors of
    their own length. Queries with fewer candidates than k get them all; an empty table
    gives no rows. Ids are taken to be unique; a repeated row counts as a candidate once
    for each distinct vector it has.
    """
    rows = usable(df, id_col, vector_col)
    asked = cut(usable(queries, id_col, vector_col).distinct())
    by_vector = Window.partitionBy("dim", "vector").orderBy("id")
    # a constant bound on row_number lets each map task drop all but its k+1 smallest ids of a vector
    members = cut(rows.distinct().withColumn("n", F.row_number().over(by_vector)).where(F.col("n") <= k + 1))
    distinct = members.where("n = 1").select("dim", "vector", "id")
    square = F.aggregate("vector", F.lit(0.0), lambda a, x: a + x * x)
    facts = distinct.groupBy("dim").agg(F.count(F.lit(1)).alias("n"), F.max(F.sqrt(square)).alias("norm")).collect()  # one row for each vector length
    norms = {r.dim: r.norm for r in facts}
    shards = max(1, -(-max((r.n for r in facts), default=1) // shard_rows))
    index = cut(build(distinct, norms, shards))
    # the same vector asked more than once is searched once
    wanted = cut(asked.groupBy("dim", "vector").agg(F.min("id").alias("qid")))
    lots = max(1, -(-wanted.count() // lot_rows))
    each = wanted.withColumn("lot", F.pmod(F.xxhash64("qid"), F.lit(lots))).withColumn("shard", F.explode(F.sequence(F.lit(0), F.lit(shards - 1)).cast("array<long>")))
    trees = index.withColumn("lot", F.explode(F.sequence(F.lit(0), F.lit(lots - 1)).cast("array<long>")))
    depth = k + 1  # the query's own vector may be among them

    def look(key: tuple, left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left) or not len(right):
            return pd.DataFrame({"qid": [], "rep": [], "score": []}).astype({"qid": "int64", "rep": "int64", "score": "float64"})
        tree = Tree.from_bytes(left["tree"].iloc[0])
        found, score = tree.search(np.vstack(right["vector"].to_numpy()).astype(np.float64), min(depth, len(tree.ids)), factor)
        out = pd.DataFrame({"qid": np.repeat(right["qid"].to_numpy(), found.shape[1]), "rep": found.ravel(), "score": score.ravel()})
        return out[out["rep"] >= 0]

    on = ["dim", "shard", "lot"]
    hits = trees.groupBy(*on).cogroup(each.groupBy(*on)).applyInPandas(look, "qid long, rep long, score double")
    best = Window.partitionBy("qid").orderBy(F.desc("score"), "rep")
    hits = hits.withColumn("n", F.row_number().over(best)).where(F.col("n") <= k + 1).select("qid", "rep", "score")
    ids = members.join(distinct.select("dim", "vector", F.col("id").alias("rep")), ["dim", "vector"]).select("rep", F.col("id").alias("vec_id"))
    lists = hits.join(ids, "rep").withColumn("n", F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("score"), "vec_id"))).where(F.col("n") <= k + 1)
    lists = lists.groupBy("qid").agg(F.sort_array(F.collect_list(F.struct("n", "vec_id", "score"))).alias("list"))  # k+1 entries at most
    people = asked.join(wanted, ["dim", "vector"]).select("qid", F.col("id").alias("query_id"))
    mine = people.join(lists, "qid").withColumn("list", F.slice(F.filter("list", lambda x: x["vec_id"] != F.col("query_id")), 1, k))
    out = mine.select("query_id", F.posexplode("list").alias("pos", "x"))
    return out.select("query_id", (F.col("pos") + 1).alias("rank"), F.col("x.vec_id").alias("vec_id"), F.col("x.score").alias("score"))
