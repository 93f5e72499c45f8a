"""Toxicity: a factorization machine over hashed terms.

Terms of a text are its lower-cased words, their beginnings of three to six characters
and their runs of five characters, each hashed into a bucket. Documents are sets of
buckets, so texts of any length compare. Training counts, over a bounded sample of
labelled rows, in how many documents of each label a bucket occurs, keeps the buckets
that tell labels apart best, and fits the machine to them: a weight for each term and a
vector whose products score pairs, so that two terms may count together for more, or
less, than they do alone.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from binstrata.llm.common import once_per_worker, slices

BUCKETS = 1 << 18
WORD = re.compile(r"[^\W\d_]+")
WORDS_KEPT = 150_000


def terms(word: str) -> list[int]:
    """Buckets of a lower-cased word."""
    found = {"=" + word}
    found.update("^" + word[:n] for n in range(3, 7) if len(word) > n)
    found.update(word[i : i + 5] for i in range(len(word) - 4))
    return [zlib.crc32(t.encode("utf-8")) % BUCKETS for t in found]


class Reader:
    """Texts to the slots of chosen buckets; remembers what a word holds."""

    def __init__(self, slot_of: dict[int, int] | None = None):
        self.slot_of = slot_of
        self.known: dict[str, tuple[int, ...]] = {}

    def _fresh(self, word: str) -> tuple[int, ...]:
        got = terms(word)
        if self.slot_of is not None:
            got = [self.slot_of[b] for b in got if b in self.slot_of]
        if len(self.known) >= WORDS_KEPT:
            self.known.clear()
        self.known[word] = out = tuple(got)
        return out

    def read(self, text: str | None) -> list[int]:
        found: set[int] = set()
        known, fresh = self.known, self._fresh
        for word in set(WORD.findall((text or "").lower())):
            got = known.get(word)
            found.update(fresh(word) if got is None else got)
        return sorted(found)


@dataclass
class Machine:
    """bias, weights (n) and factors (n, k) over `buckets`."""

    buckets: np.ndarray
    bias: float
    weights: np.ndarray
    factors: np.ndarray

    def score(self, slots: list[int]) -> float:
        rows = self.factors[slots]
        total = rows.sum(axis=0)
        z = self.bias + self.weights[slots].sum() + 0.5 * float((total * total).sum() - (rows * rows).sum())
        return float(1.0 / (1.0 + np.exp(-np.clip(z, -30.0, 30.0))))


def fit(rows: list, labels: np.ndarray, n: int, factors: int = 4, epochs: int = 30, rate: float = 0.05, decay: float = 1e-4, batch: int = 256, seed: int = 5) -> tuple[float, np.ndarray, np.ndarray]:
    """Logistic loss by mini-batches with Adam steps; the same input gives the same machine."""
    draw = np.random.default_rng(seed)
    flat = np.concatenate([np.asarray(r, dtype=np.int64) for r in rows]) if rows else np.zeros(0, dtype=np.int64)
    ends = np.concatenate([[0], np.cumsum([len(r) for r in rows])]).astype(np.int64)
    theta = np.zeros((n + 1, 1 + factors))
    theta[:n, 1:] = draw.normal(0.0, 0.05, (n, factors))
    first, second = np.zeros_like(theta), np.zeros_like(theta)
    bias, step = float(np.log((labels.sum() + 1) / (len(labels) - labels.sum() + 1))), 0
    for _ in range(epochs):
        order = draw.permutation(len(rows))
        for at in range(0, len(order), batch):
            ids = order[at : at + batch]
            sizes = ends[ids + 1] - ends[ids]
            owner = np.repeat(np.arange(len(ids)), sizes)
            slots = flat[np.concatenate([np.arange(ends[i], ends[i + 1]) for i in ids])] if sizes.sum() else np.zeros(0, dtype=np.int64)
            part = theta[slots]
            sums = np.zeros((len(ids), 1 + factors))
            np.add.at(sums, owner, part)
            squares = np.zeros(len(ids))
            np.add.at(squares, owner, (part[:, 1:] ** 2).sum(axis=1))
            z = bias + sums[:, 0] + 0.5 * ((sums[:, 1:] ** 2).sum(axis=1) - squares)
            error = 1.0 / (1.0 + np.exp(-np.clip(z, -30, 30))) - labels[ids]
            grad = np.zeros_like(theta)
            pull = error[owner][:, None]
            np.add.at(grad[:, :1], slots, pull)
            np.add.at(grad[:, 1:], slots, pull * (sums[owner, 1:] - part[:, 1:]))
            grad = grad / len(ids) + decay * theta
            step += 1
            first = 0.9 * first + 0.1 * grad
            second = 0.999 * second + 0.001 * grad * grad
            theta -= rate * (first / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.999**step)) + 1e-8)
            bias -= rate * float(error.mean())
    return bias, theta[:n, 0].copy(), theta[:n, 1:].copy()


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", max_rows: int = 16_000, keep: int = 4096, least: int = 5) -> Machine:
    """Fit to at most `max_rows` labelled rows, half of them of either label if there are so many.

    The rows are those whose hashed ids are smallest, so the sample does not depend on
    how tables are stored. Rows without a label or text teach nothing. Without rows of
    both labels the machine gives everything the share of label 1. If a label's rows are
    more than the sample takes, the bias is moved back to the odds of all labelled rows,
    so that a score means the same at every size. The machine's terms are the `keep`
    buckets that tell the labels of the sample apart best, of those in `least` of its
    documents or more; both bound the model, not the texts that are scored.
    """
    marked = labels.where(F.col(label_col).isin(0, 1)).groupBy(F.col(id_col).alias("lid")).agg(F.max(label_col).cast("int").alias("label"))
    order = (F.xxhash64("lid"), "lid")
    # at most max_rows rows of two numbers: small enough to send to every executor
    picked = F.broadcast(marked.where("label = 1").orderBy(*order).limit(max_rows // 2).unionByName(marked.where("label = 0").orderBy(*order).limit(max_rows // 2)))
    sample = docs.where(F.col(text_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(text_col).cast("string").alias("text")).join(picked, F.col("id") == F.col("lid")).select("text", "label")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader, seen = Reader(), (Counter(), Counter())
        for part in slices(batches):
            for text, label in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                seen[label].update(reader.read(text))
        every = sorted(seen[0].keys() | seen[1].keys())
        yield pa.record_batch([pa.array(every, pa.int32()), pa.array([seen[0][b] for b in every], pa.int64()), pa.array([seen[1][b] for b in every], pa.int64())], names=["bucket", "n0", "n1"])

    sizes = {r.label: r["count"] for r in sample.groupBy("label").count().collect()}
    total0, total1 = sizes.get(0, 0), sizes.get(1, 0)
    if not total0 or not total1:
        share = total1 / (total0 + total1) if total0 + total1 else 0.0
        return Machine(np.zeros(0, dtype=np.int64), float(np.log(max(share, 1e-9) / max(1 - share, 1e-9))), np.zeros(0), np.zeros((0, 1)))
    counts = sample.mapInArrow(count, "bucket int, n0 long, n1 long").groupBy("bucket").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1")).where(f"n0 + n1 >= {least}")
    gap = F.abs(F.log((F.col("n1") + 0.5) / (total1 + 1)) - F.log((F.col("n0") + 0.5) / (total0 + 1))) * F.sqrt(F.col("n0") + F.col("n1"))
    chosen = counts.select("bucket", gap.alias("gap")).orderBy(F.desc("gap"), "bucket").limit(keep).collect()
    buckets = np.array(sorted(r.bucket for r in chosen), dtype=np.int64)
    slot_of = {b: i for i, b in enumerate(buckets.tolist())}

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = Reader(slot_of)
        for part in slices(batches):
            yield pa.record_batch([part.column(1), pa.array([np.array(reader.read(t), dtype="<i4").tobytes() for t in part.column(0).to_pylist()], pa.binary())], names=["label", "slots"])

    # at most max_rows rows, packed: a driver holds them as bytes and views, not as lists
    rows = sorted((r.label, bytes(r.slots)) for r in sample.mapInArrow(read, "label int, slots binary").collect())
    y = np.array([label for label, _ in rows], dtype=float)
    bias, weights, factors = fit([np.frombuffer(slots, dtype="<i4") for _, slots in rows], y, len(buckets))
    every = {r.label: r["count"] for r in marked.groupBy("label").count().collect()}
    taken = [min(1.0, max_rows // 2 / every[label]) for label in (0, 1)]
    return Machine(buckets, bias + float(np.log(taken[0] / taken[1])), weights, factors)


def score(docs: DataFrame, machine: Machine, id_col: str = "doc_id", text_col: str = "text", key: str = "toxicity") -> DataFrame:
    """Rows (id, score): one for each input row; null and empty texts have the score of no terms."""
    shared = docs.sparkSession.sparkContext.broadcast(machine)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        reader = once_per_worker(key, (model.bias, float(model.weights.sum())), lambda: Reader({b: i for i, b in enumerate(model.buckets.tolist())}))
        for part in slices(batches):
            out = [model.score(reader.read(t)) for t in part.column(1).to_pylist()]
            yield pa.record_batch([part.column(0), pa.array(out, pa.float64())], names=["id", "score"])

    kind = dict(docs.dtypes)[id_col]
    return docs.select(docs[id_col].alias("id"), docs[text_col].cast("string")).mapInArrow(run, f"id {kind}, score double").withColumnRenamed("id", id_col)


def keep_below(docs: DataFrame, machine: Machine, limit: float, text_col: str = "text", key: str = "toxicity") -> DataFrame:
    """The rows, with all their columns, whose texts score below `limit`; nothing is shuffled."""
    shared = docs.sparkSession.sparkContext.broadcast(machine)
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        reader = once_per_worker(key, (model.bias, float(model.weights.sum())), lambda: Reader({b: i for i, b in enumerate(model.buckets.tolist())}))
        for part in slices(batches):
            yield part.filter(pa.array([model.score(reader.read(t)) < limit for t in part.column(at).to_pylist()], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
