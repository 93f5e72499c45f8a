import random

import numpy as np
import xxhash

from binstrata.llm import simhash
from binstrata.llm.components import components
from binstrata.llm.queries import op7_simhash

SF = "/root/testdata/sf0.001"


def plain_fingerprint(text, words=3):
    low = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    found = [w for w in "".join(" " if c in " \t\n\x0b\x0c\r" else c for c in low).split(" ") if w]
    if not found:
        return 0
    shingles = [" ".join(found[i : i + words]) for i in range(max(1, len(found) - words + 1))]
    hashes = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def plain_components(prints, ids):
    root = list(range(len(prints)))

    def find(x):
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for i in range(len(prints)):
        for j in range(i):
            if bin(prints[i] ^ prints[j]).count("1") <= 3:
                root[find(i)] = find(j)
    least = {}
    for i in range(len(prints)):
        least[find(i)] = min(least.get(find(i), ids[i]), ids[i])
    return [least[find(i)] for i in range(len(prints))]


def test_all_pairs_within_three_bits_share_a_key():
    patterns = simhash.error_patterns()
    draw = random.Random(3)
    for errors in (1, 2, 3):
        one = [draw.getrandbits(64) for _ in range(500)]
        other = [x ^ sum(1 << b for b in draw.sample(range(64), errors)) for x in one]
        row, key, left = simhash.keys(np.array(one, dtype=np.uint64), patterns)
        first = {(r, k) for r, k, side in zip(row.tolist(), key.tolist(), left.tolist(), strict=True) if side}
        row, key, left = simhash.keys(np.array(other, dtype=np.uint64), patterns)
        second = {(r, k) for r, k, side in zip(row.tolist(), key.tolist(), left.tolist(), strict=True) if not side}
        assert {r for r, _ in first & second} == set(range(500))


def test_components(spark):
    chain = [(i, i + 1) for i in range(40)] + [(100, 101), (101, 100), (5, 5), (200, 201), (200, 202), (203, 202)]
    got = {r.node: r.root for r in components(spark.createDataFrame(chain, "u long, v long")).collect()}
    assert got == {i: 0 for i in range(1, 41)} | {101: 100, 201: 200, 202: 200, 203: 200}
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_edge_cases(spark):
    base = [f"w{i}" for i in range(400)]
    texts = [None, "", " \t\n", "one", "ONE", "one two", " ".join(base), " ".join(base), " ".join([*base[:-1], "other"]), "É é " * 30_000]
    df = spark.createDataFrame([(i, t, "f") for i, t in enumerate(texts)], "doc_id long, text string, fp string")
    rows = sorted(tuple(r) for r in simhash.near_duplicates(df).collect())
    prints = [plain_fingerprint(t) for t in texts]
    assert [r[1] for r in rows] == [f"{p:016x}" for p in prints]
    assert [r[2] for r in rows] == plain_components(prints, list(range(len(texts))))
    assert simhash.near_duplicates(df.limit(0)).count() == 0


def test_query_against_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").orderBy("doc_id").collect()
    prints = [plain_fingerprint(r.text) for r in docs]
    want = set(zip([r.doc_id for r in docs], [f"{p:016x}" for p in prints], plain_components(prints, [r.doc_id for r in docs]), strict=True))
    assert {tuple(r) for r in op7_simhash(spark, SF).collect()} == want
