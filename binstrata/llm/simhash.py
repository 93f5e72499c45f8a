"""SimHash near-duplicates: 64-bit fingerprints linked within three bits through Golay keys.

The perfect binary Golay code maps any 23 bits to the one codeword within three errors.
A fingerprint is cut into segments of 23, 23 and 18 bits (the last filled with zeros).
Three differing bits leave at least two segments with one difference at most. Words one
bit apart have codewords in common: the codeword of the one is among the codewords that
the other reaches by flipping at most one bit, six at most. So for each two of the three
segments a fingerprint gives its near codewords of the first with its own of the second,
and on the other side its own of the first with its near ones of the second; each linked
pair meets under such a key of 24 bits, and the distance is then checked.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from binstrata.llm.common import BLANKS, cut, once_per_worker, slices
from binstrata.llm.components import components

#: Generator polynomial and lengths of the code.
GENERATOR, LENGTH, CHECK_BITS = 0b101011100011, 23, 11
SEGMENTS = ((0, 23), (23, 23), (46, 18))
MAX_DISTANCE = 3
SHINGLES_AT_ONCE = 1 << 16
#: Sets of up to so many shingles are searched by shingles, exactly; classes of size are so many steps of a similarity wide.
SHORT, STEPS = 64, 8
#: Least hashes of a set that say whether others hold them too, and the share of them that a set with a partner has in common with some:
#: 0.8 of its shingles, of which a partner a quarter larger has 0.8 among its own least, less four standard deviations.
SKETCH, SEEN = 32, 0.3
#: Buckets that the hashes of crowded texts are counted in, a power of two; the counts are all that the driver sees of them.
BUCKETS = 1 << 16


def shingle_hashes(text: str | None, words: int, seed: int) -> np.ndarray:
    """Hashes of all shingles in turn, repeats included; a text of fewer words is one shingle, one without words has none."""
    import xxhash

    upper = bytes(range(65, 91))
    body = (text or "").encode("utf-8").translate(bytes.maketrans(upper, upper.lower()))
    found = [w for w in re.split(BLANKS.encode(), body) if w]
    if not found:
        return np.zeros(0, dtype=np.uint64)
    joined = b" ".join(found)
    ends = np.cumsum(np.fromiter(map(len, found), dtype=np.int64, count=len(found)) + 1) - 1
    k = min(words, len(found))
    starts = np.concatenate([[0], ends[:-1] + 1])[: len(found) - k + 1].tolist()
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(joined[a:b], seed) for a, b in zip(starts, ends[k - 1 :].tolist(), strict=True)), dtype=np.uint64, count=len(starts))


def fingerprint(text: str | None, words: int = 3, seed: int = 42) -> int:
    """Majority of the bits of all shingle hashes; 0 for a text without words."""
    hashes = shingle_hashes(text, words, seed)
    total = np.zeros(64, dtype=np.int64)
    for at in range(0, len(hashes), SHINGLES_AT_ONCE):
        bits = np.unpackbits(hashes[at : at + SHINGLES_AT_ONCE].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        total += bits.sum(axis=0, dtype=np.int64)
    return int(np.packbits(total * 2 > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(df: DataFrame, id_col: str, text_col: str, words: int, seed: int) -> DataFrame:
    """Rows (id, fp long); the long holds the 64 bits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            out = np.array([fingerprint(t, words, seed) for t in part.column(1).to_pylist()], dtype=np.uint64).view(np.int64)
            yield pa.record_batch([part.column(0), pa.array(out)], names=["id", "fp"])

    kind = dict(df.dtypes)[id_col]
    return df.select(df[id_col].alias("id"), df[text_col].cast("string")).mapInArrow(run, f"id {kind}, fp long")


def syndromes(words: np.ndarray) -> np.ndarray:
    """Remainders of 23-bit words by the generator polynomial."""
    rest = words.astype(np.int64)
    for shift in range(LENGTH - 1, CHECK_BITS - 1, -1):
        rest = np.where(rest >> shift & 1, rest ^ GENERATOR << shift - CHECK_BITS, rest)
    return rest


def error_patterns() -> np.ndarray:
    """For each syndrome six error patterns; each leads to a codeword that one flip can reach.

    The first is the coset's only pattern of up to three errors. If it has three, five
    patterns of four errors follow; else it is repeated.
    """
    table = np.zeros((1 << CHECK_BITS, 6), dtype=np.int64)
    filled = np.zeros(1 << CHECK_BITS, dtype=np.int64)
    for errors in range(4):
        bits = np.array([sum(1 << i for i in c) for c in combinations(range(LENGTH), errors)], dtype=np.int64)
        table[syndromes(bits)] = bits[:, None]
    light = np.bitwise_count(table[:, 0]) < 3
    bits = np.array([sum(1 << i for i in c) for c in combinations(range(LENGTH), 4)], dtype=np.int64)
    for word, rest in zip(bits.tolist(), syndromes(bits).tolist(), strict=True):
        if not light[rest]:
            filled[rest] += 1
            table[rest, filled[rest]] = word
    return table


def codewords(words: np.ndarray, patterns: np.ndarray) -> np.ndarray:
    """Six 12-bit codeword numbers for each 23-bit word, its own first; repeats are possible."""
    return (words[:, None] ^ patterns[syndromes(words)]) >> CHECK_BITS


def keys(fps: np.ndarray, patterns: np.ndarray, sides_apart: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Arrays (row, key, left) of all keys of 64-bit fingerprints.

    The key of a fingerprint's own two codewords is on both sides; without `sides_apart`
    it comes once.
    """
    near = [codewords((fps >> np.uint64(at) & np.uint64((1 << n) - 1)).astype(np.int64), patterns) for at, n in SEGMENTS]
    several = [np.where(x[:, 1] != x[:, 0], 6, 1) for x in near]
    rows, out, sides = [], [], []
    for pair, (a, b) in enumerate(combinations(range(len(SEGMENTS)), 2)):
        for left in (True, False):
            first = near[a] if left else near[a][:, :1]
            second = near[b][:, :1] if left else near[b]
            used = np.arange(6) < several[a if left else b][:, None]
            used[:, 0] &= left or sides_apart
            grid = pair << 24 | first << 12 | second
            row = np.broadcast_to(np.arange(len(fps))[:, None], grid.shape)[used]
            rows.append(row)
            out.append(grid[used])
            sides.append(np.full(len(row), left))
    return np.concatenate(rows), np.concatenate(out), np.concatenate(sides)


def links(distinct: DataFrame) -> DataFrame:
    """Rows (u, v): each two of the distinct fingerprints in column fp that differ in up to three bits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        patterns = once_per_worker("golay", None, error_patterns)
        for part in slices(batches, 8192):
            fps = part.column(0).to_numpy()
            row, key, left = keys(fps.view(np.uint64), patterns)
            yield pa.record_batch([pa.array(key), pa.array(fps[row]), pa.array(left)], names=["key", "fp", "left"])

    keyed = distinct.select("fp").mapInArrow(run, "key long, fp long, left boolean")
    one = keyed.where("left").select("key", F.col("fp").alias("u"))
    other = keyed.where("not left").select("key", F.col("fp").alias("v"))
    near = F.bit_count(F.col("u").bitwiseXOR(F.col("v"))) <= MAX_DISTANCE
    return one.join(other, (one["key"] == other["key"]) & (F.col("u") < F.col("v")) & near).select("u", "v").distinct()


def near_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 3, seed: int = 42) -> DataFrame:
    """One row for each input row: id, fingerprint (16 hex digits), component_id.

    component_id is the smallest id that links of up to three bits reach, the row's own
    included. Texts without words (null, empty, blank) have fingerprint zero and link like
    any other. Equal fingerprints count once in the search, so copies cost nothing there.
    Null ids get the component of their fingerprint. Other columns are left out.
    """
    rows = cut(fingerprints(df, id_col, text_col, words, seed))
    distinct = rows.groupBy("fp").agg(F.min("id").alias("low"))
    rooted = components(links(distinct))
    classes = cut(distinct.join(rooted, F.col("fp") == F.col("node"), "left").select("fp", "low", F.coalesce("root", "fp").alias("root")))
    named = classes.join(_least(classes), "root").select("fp", "component_id")
    return rows.join(named, "fp").select(F.col("id").alias(id_col), F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def _least(classes: DataFrame) -> DataFrame:
    """The smallest id of each root; written, so that the join with it shuffles both sides anew and a hot root's rows can be split."""
    return cut(classes.groupBy("root").agg(F.min("low").alias("component_id")))


def fingerprints_of(text: str | None, words: int, tables: int, seed: int = 42) -> list[int]:
    """The size of the set of a text's shingles, and `tables` fingerprints of it, each from another mix of the hashes."""
    return fingerprints_from(np.unique(shingle_hashes(text, words, seed)), tables)


def fingerprints_from(hashes: np.ndarray, tables: int) -> list[int]:
    """The same for the sorted hashes of a set."""
    out = [len(hashes)]
    if not len(hashes):
        return out + [0] * tables
    for table in range(tables):
        h = hashes ^ np.uint64(0x9E3779B97F4A7C15 * (table + 1) & (1 << 64) - 1)
        h = h * np.uint64(0xBF58476D1CE4E5B9)
        h ^= h >> np.uint64(31)
        h *= np.uint64(0x94D049BB133111EB)
        h ^= h >> np.uint64(29)
        total = np.zeros(64, dtype=np.int64)
        for at in range(0, len(h), SHINGLES_AT_ONCE):
            bits = np.unpackbits(h[at : at + SHINGLES_AT_ONCE].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
            total += bits.sum(axis=0, dtype=np.int64)
        out.append(int(np.packbits(total * 2 > len(h), bitorder="little").view("<u8")[0]))
    return out


def differing_bits(similarity: float, bits: int, slack: float = 1.0) -> int:
    """Most differing bits for a Jaccard similarity: what it gives on average, and `slack` standard deviations."""
    share = float(np.arccos(2 * similarity / (1 + similarity)) / np.pi)
    return int(bits * share + slack * (bits * share * (1 - share)) ** 0.5)


def least_hashes(hashes: np.ndarray, similarity: float) -> np.ndarray:
    """As many of the sorted hashes of a set as any set so alike must share one of."""
    return hashes[: len(hashes) - int(np.ceil(similarity * len(hashes) - 1e-9)) + 1]


def rarity(sets: DataFrame) -> np.ndarray:
    """The rank of each bucket of hashes by how many hashes of all sets fall into it; BUCKETS numbers whatever the input."""
    counts = np.zeros(BUCKETS, dtype=np.int64)
    bucket = F.col("h").bitwiseAND(F.lit(BUCKETS - 1).cast("long")).alias("bucket")
    for row in sets.select(F.explode("set").alias("h")).groupBy(bucket).count().toLocalIterator():
        counts[row["bucket"]] = row["count"]
    ranks = np.empty(BUCKETS, dtype=np.uint32)
    ranks[np.argsort(counts, kind="stable")] = np.arange(BUCKETS, dtype=np.uint32)
    return ranks


def leading(hashes: np.ndarray, own: np.ndarray, ranks: np.ndarray, similarity: float) -> tuple[int, np.ndarray]:
    """How many hashes of a set other sets hold too, and the rarest of them: any set so alike shares one.

    `own` are those that no other holds. Sets order their hashes alike, by the rank of the
    bucket and the hash; the first one that two alike sets share has all others they share
    behind it, so it is among the first of either.
    """
    rest = np.setdiff1d(hashes, own, assume_unique=True)
    most = len(rest) - int(np.ceil(similarity * len(hashes) - 1e-9)) + 1
    if not len(rest) or most < 1:
        return len(rest), rest[:0]
    return len(rest), rest[np.lexsort((rest, ranks[rest & (BUCKETS - 1)]))[:most]]


def apart(one: str, other: str) -> Column:
    """Differing bits of two arrays of fingerprints."""
    return F.aggregate(F.zip_with(one, other, lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda s, x: s + x)


def similar_documents(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5, similarity: float = 0.8, tables: int = 6, seed: int = 42, exact: bool = False) -> DataFrame:
    """One row for each input row: id, component_id, the smallest id that links of similar texts reach.

    Texts are alike if the Jaccard similarity of their sets of shingles is at least
    `similarity`. Three bits in 64 are too few for that, so all fingerprints, each with its
    Golay keys, look for candidates; the bits in which they differ drop those that are far
    apart, with a wide margin, and the sets themselves decide. Sets so alike are of like
    size, so keys also hold a class of size; a set that one as alike in the class below
    could belong to is in both, so that classes keep no pair apart. Fingerprints of few
    shingles say little: pairs with a set of up to SHORT meet under the least hashes of
    either set, of which they have one in common if they are alike.
    The two texts of a key are compared. Texts of keys with more than two are searched
    among themselves, without loss: each two that are alike share one of the rarest hashes
    of either set that other such texts hold too. They meet under these, across groups only,
    and where the hashes from there on suffice; so a crowd that shares a passage does not
    meet under it. Before all that are in different groups meet, one text of each group is
    compared with the one that has most hashes behind, which brings most texts of a group
    of near copies together by some pairs for each.

    With `exact`, sets of any size meet under their least hashes, of which each two that
    are alike share one: no pair is missed, at the price of a key for each fifth shingle.

    Texts of fewer words than a shingle are one shingle; null and blank ones are alike.
    Null ids get the component of their text. Other columns are left out.
    """
    short = 1 << 62 if exact else SHORT

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            out, few, sketch = [], [], []
            for text in part.column(2).to_pylist():
                hashes = np.unique(shingle_hashes(text, words, seed))
                out.append(fingerprints_from(hashes, tables))
                sketch.append(hashes[:SKETCH].view(np.int64))
                few.append(least_hashes(hashes, similarity).view(np.int64) if len(hashes) * similarity <= short else hashes[:0].view(np.int64))
            grid = np.array(out, dtype=np.uint64).reshape(-1, tables + 1).view(np.int64)
            ends = pa.array(np.arange(part.num_rows + 1, dtype=np.int32) * tables)
            fps = pa.ListArray.from_arrays(ends, pa.array(np.ascontiguousarray(grid[:, 1:]).ravel()))
            yield pa.record_batch([part.column(0), part.column(1), pa.array(grid[:, 0]), fps, pa.array(few, pa.list_(pa.int64())), pa.array(sketch, pa.list_(pa.int64()))], names=["id", "mark", "size", "fps", "few", "sketch"])

    kind = dict(df.dtypes)[id_col]
    marked = df.select(df[id_col].alias("id"), F.xxhash64(df[text_col].cast("string")).alias("mark"), df[text_col].cast("string").alias("text"))
    rows = cut(marked.mapInArrow(read, f"id {kind}, mark long, size long, fps array<long>, few array<long>, sketch array<long>").withColumn("node", F.xxhash64("size", "fps")))
    # texts with the same fingerprints are one node, so copies cost nothing in the search
    nodes = cut(rows.groupBy("node").agg(F.min("fps").alias("fps"), F.min("size").alias("size"), F.min("few").alias("few"), F.min("sketch").alias("sketch"), F.min("id").alias("low"), F.min("mark").alias("mark")))

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        patterns = once_per_worker("golay", None, error_patterns)
        for part in slices(batches, 4096):
            node, size, few = part.column(0).to_numpy(), part.column(2).to_numpy(), part.column(3)
            # keys below zero: the least hashes; their texts have no probe, so the sets decide
            row = np.repeat(np.arange(part.num_rows), few.value_lengths().to_numpy())
            yield pa.record_batch([pa.array(few.flatten().to_numpy() | np.int64(-1 << 63)), pa.array(node[row]), pa.array(np.zeros(len(row), dtype=np.int64))], names=["key", "node", "probe"])
            long = np.flatnonzero(size > short)
            fps = part.column(1).flatten().to_numpy().view(np.uint64).reshape(-1, tables)[long]
            scale = np.log(size[long]) / (-STEPS * np.log(similarity))
            group = np.floor(scale).astype(np.int64)
            low = scale - group <= 1 / STEPS + 1e-9
            for table in range(tables):
                row, key, _ = keys(np.ascontiguousarray(fps[:, table]), patterns, sides_apart=False)
                probe = fps[:, (table + 1) % tables].view(np.int64)
                for down in (0, 1):
                    used = row[low[row]] if down else row
                    full = (key[low[row]] if down else key) | table << 28 | group[used] - down + 1 << 36
                    yield pa.record_batch([pa.array(full), pa.array(node[long][used]), pa.array(probe[used])], names=["key", "node", "probe"])

    def alone(sets: DataFrame, column: str) -> DataFrame:
        """Rows (node, h): the hashes of a node's array that no other node's has."""
        held = sets.select("node", F.explode(column).alias("h")).groupBy("h").agg(F.count(F.lit(1)).alias("n"), F.min("node").alias("node"))
        return held.where("n = 1").select("node", "h")

    searched = nodes.select("node", "fps", "size", "few")
    if not exact:
        single = alone(nodes.select("node", "sketch"), "sketch").groupBy(F.col("node").alias("single")).agg(F.count(F.lit(1)).alias("alone"))
        common = F.size("sketch") - F.coalesce("alone", F.lit(0)) >= SEEN * F.size("sketch")
        searched = cut(nodes.join(single, F.col("node") == F.col("single"), "left").where(common).select("node", "fps", "size", "few"))

    near = lambda x, y: F.bit_count(F.col(x).bitwiseXOR(F.col(y))) <= differing_bits(similarity, 64, 4.0)
    keyed = searched.mapInArrow(spread, "key long, node long, probe long")
    mates = Window.partitionBy("key")
    met = keyed.withColumn("n", F.count(F.lit(1)).over(mates)).withColumn("least", F.min(F.struct("node", "probe")).over(mates)).select("key", "node", "probe", "n", F.col("least.node").alias("u"), F.col("least.probe").alias("other"))
    # of two texts in a key the pair is all there is to know; keys of one text are done with; a text meets the same least one under many keys
    met = met.where(F.when(F.col("n") > 2, True).otherwise((F.col("node") != F.col("u")) & near("probe", "other")))
    met = cut(met.groupBy("node", "u").agg(F.max(near("probe", "other")).alias("close"), F.max(F.col("n") > 2).alias("crowded")))

    def shingles(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            sets = [np.unique(shingle_hashes(t, words, seed)).view(np.int64) for t in part.column(1).to_pylist()]
            yield pa.record_batch([part.column(0), pa.array(sets, pa.list_(pa.int64()))], names=["node", "set"])

    # the average plus four deviations: one pair in 10^4 at the very threshold is beyond; few shingles need more
    within = lambda x, y, n: apart(x, y) <= F.when(F.col(n) <= SHORT, differing_bits(similarity, 64 * tables, 8.0)).otherwise(differing_bits(similarity, 64 * tables, 4.0))

    def sets_of(wanted: DataFrame) -> DataFrame:
        """Rows (node, set) of some nodes."""
        known = wanted.join(nodes.select("node", "mark"), "node")
        texts = marked.select("mark", "text").join(known, "mark").groupBy("node").agg(F.min("text").alias("text"))
        return cut(texts.mapInArrow(shingles, "node long, set array<long>"))

    def alike(pairs: DataFrame, sets: DataFrame) -> DataFrame:
        """The pairs (u, v) whose sets are alike."""
        a, b = (sets.select(F.col("node").alias(n), F.col("set").alias(m)) for n, m in (("u", "su"), ("v", "sv")))
        both = F.size(F.array_intersect("su", "sv"))
        return pairs.join(a, "u").join(b, "v").where(both >= similarity * (F.size("su") + F.size("sv") - both) - 1e-9).select("u", "v")

    def linked(pairs: DataFrame) -> DataFrame:
        """The pairs (u, v) that are alike; bits drop most others before sets are made."""
        a, b = (nodes.select(F.col("node").alias(n), F.col("fps").alias(f), F.col("size").alias(m)) for n, f, m in (("u", "fu", "nu"), ("v", "fv", "nv")))
        like_size = F.least("nu", "nv") >= similarity * F.greatest("nu", "nv") - 1e-9
        close = cut(pairs.join(a, "u").join(b, "v").withColumn("n", F.least("nu", "nv")).where(like_size & within("fu", "fv", "n")).select("u", "v"))
        return alike(close, sets_of(close.select(F.col("u").alias("node")).union(close.select("v")).distinct()))

    def enough(one: str, behind: str, other: str, beyond: str) -> Column:
        """Whether two sets of these sizes, with so many shared hashes behind the one they meet under, can be alike."""
        return (F.least(behind, beyond) + 1) * (1 + similarity) >= similarity * (F.col(one) + F.col(other)) - 1e-9

    def grouped(spelled: DataFrame, rooted: DataFrame) -> DataFrame:
        """The hashes of texts with their groups; those that one group has alone are done with."""
        placed = spelled.join(rooted, "node", "left").select("h", "node", F.coalesce("root", "node").alias("root"), "size", "behind")
        mixed = placed.groupBy("h").agg(F.min("root").alias("r"), F.max("root").alias("s")).where("r != s").select("h")
        return cut(placed.join(mixed, "h"))

    def stars(spelled: DataFrame) -> DataFrame:
        """Pairs (u, v) under each hash: of each group the text with most hashes behind, with the one of all that has most."""
        best = spelled.groupBy("h", "root").agg(F.max(F.struct("behind", "node", "size")).alias("x"))
        first = best.groupBy("h").agg(F.max(F.struct("x", "root")).alias("y"))
        met = best.select("h", "root", "x.*").join(first.select("h", F.col("y.root").alias("hub"), *(F.col(f"y.x.{c}").alias(f"{c}0") for c in ("behind", "node", "size"))), "h")
        return met.where((F.col("root") != F.col("hub")) & enough("size", "behind", "size0", "behind0")).select(F.least("node", "node0").alias("u"), F.greatest("node", "node0").alias("v")).distinct()

    def spell(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            sets, own = ([x.values.to_numpy() for x in part.column(i)] for i in (1, 2))
            found = [leading(hashes, mine, ranks, similarity) for hashes, mine in zip(sets, own, strict=True)]
            times = [len(hashes) for _, hashes in found]
            row = np.repeat(np.arange(part.num_rows), times)
            shared, size = np.array([n for n, _ in found], dtype=np.int64), np.array([len(hashes) for hashes in sets], dtype=np.int64)
            behind = [n - np.arange(1, k + 1) for (n, _), k in zip(found, times, strict=True)]
            columns = [np.concatenate([h for _, h in found]), part.column(0).to_numpy()[row], size[row], np.concatenate(behind)]
            yield pa.record_batch([pa.array(c.astype(np.int64)) for c in columns], names=["h", "node", "size", "behind"])

    # crowded texts meet below, so here only those of keys with two
    rooted = components(linked(met.where("node != u and close and not crowded").select("u", F.col("node").alias("v"))))
    crowded = cut(met.where("crowded").select("node").distinct())
    if not crowded.isEmpty():
        joined = lambda new: components(rooted.select(F.col("node").alias("u"), F.col("root").alias("v")).unionByName(new))
        sets = sets_of(crowded)
        ranks = rarity(sets)
        own = alone(sets, "set").groupBy("node").agg(F.collect_list("h").alias("own"))
        spelled = sets.join(own, "node", "left").select("node", "set", F.coalesce("own", F.array().cast("array<long>")))
        spelled = grouped(cut(spelled.mapInArrow(spell, "h long, node long, size long, behind long")), rooted)
        rooted = joined(alike(cut(stars(spelled)), sets))
        spelled = grouped(spelled.drop("root"), rooted)
        one, two = (spelled.select(F.col("h").alias(f"h{i}"), F.col("node").alias(i), F.col("root").alias(f"r{i}"), F.col("size").alias(f"n{i}"), F.col("behind").alias(f"b{i}")) for i in "xy")
        across = (F.col("hx") == F.col("hy")) & (F.col("x") < F.col("y")) & (F.col("rx") != F.col("ry"))
        more = one.join(two, across & enough("nx", "bx", "ny", "by")).select(F.col("x").alias("u"), F.col("y").alias("v")).distinct()
        rooted = joined(alike(cut(more), sets))
    classes = cut(nodes.join(rooted.withColumnRenamed("node", "member"), F.col("node") == F.col("member"), "left").select("node", "low", F.coalesce("root", "node").alias("root")))
    named = cut(classes.join(_least(classes), "root").select("node", "component_id"))
    return rows.join(named, "node").select(F.col("id").alias(id_col), "component_id")
