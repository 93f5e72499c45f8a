"""The near-duplicate stage against the similarity of the shingle sets themselves."""

import numpy as np

from binstrata.llm import simhash


def sets_of(texts):
    return [set(simhash.shingle_hashes(t, 5, 42).tolist()) for t in texts]


def classes(texts, similarity=0.8):
    sets, least = sets_of(texts), list(range(len(texts)))
    links = [(i, j) for i in range(len(sets)) for j in range(i) if len(sets[i] & sets[j]) >= similarity * len(sets[i] | sets[j]) - 1e-9]
    for _ in texts:
        for i, j in links:
            least[i] = least[j] = min(least[i], least[j])
    return least


def found(spark, texts, **options):
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    return [r.component_id for r in simhash.similar_documents(df, **options).orderBy("doc_id").collect()]


def test_recall_of_pairs_by_similarity(spark):
    """Isolated pairs from the threshold on: nine in ten or more are found, and all of them by the exact search."""
    texts = []
    for i in range(240):
        n, changed = 120 + 5 * i, (i % 4) * (120 + 5 * i) // 45  # similarities from 0.9 down to 0.8 and below
        body = [f"a{i}x{k}" for k in range(n)]
        texts += [" ".join(body), " ".join([*body[: n - changed], *(f"b{i}x{k}" for k in range(changed + n // 10))])]
    want = classes(texts)
    linked = [i for i in range(1, len(texts), 2) if want[i] != i]
    assert len(linked) > 200
    got = found(spark, texts)
    assert all(a in (b, i) for i, (a, b) in enumerate(zip(got, want, strict=True)))  # no link that is none
    assert sum(got[i] == want[i] for i in linked) >= 0.95 * len(linked)
    assert found(spark, texts, exact=True) == want


def test_pairs_inside_a_crowd_are_compared(spark):
    """Texts that share a long passage meet under many keys; their near copies are still found."""
    passage, texts = [f"p{i}" for i in range(260)], []
    for i in range(300):
        own = [f"o{i}x{k}" for k in range(90)]
        texts.append(" ".join([*passage, *own]))
        texts.append(" ".join([*passage, *own[:60], *(f"n{i}x{k}" for k in range(30))]))
    got = found(spark, texts)
    assert sum(a != b for a, b in zip(got[::2], got[1::2], strict=True)) <= 30  # 79 when only the least text of a key is compared


def test_links_are_of_similar_sets(spark):
    """Pairs on either side of the threshold, where fingerprints alone err both ways."""
    texts = []
    for i in range(150):
        for changed in (0, 46, 60):  # similarities of about 0.76 and 0.70
            texts.append(" ".join([*(f"a{i}x{k}" for k in range(350 - changed)), *(f"b{i}x{changed}x{k}" for k in range(changed))]))
    assert found(spark, texts) == classes(texts) == list(range(450))


def test_pairs_of_unlike_size_and_short_texts_are_found(spark):
    texts = []
    for n in (*range(8, 120, 4), *range(120, 1500, 20)):
        words = [f"w{n}x{k}" for k in range(n)]
        more = (n - 4) // 4
        texts.append(" ".join(words))
        texts.append(" ".join([*words, *(f"m{n}x{k}" for k in range(more))]))
    want, got = classes(texts), found(spark, texts)
    assert want == [i // 2 * 2 for i in range(len(texts))]  # a quarter more text: similarity 0.8 or just above
    short = sum(len(t.split()) <= 68 for t in texts[::2])
    assert got[: 2 * short] == want[: 2 * short]
    assert sum(a != b for a, b in zip(got, want, strict=True)) <= 8


def test_crowds_are_searched_without_loss(spark):
    """Texts that share a passage, changed here and there by each: all pairs across groups are found."""
    rng = np.random.default_rng(7)
    passage, texts = [f"p{i}" for i in range(200)], []
    for i in range(240):
        body = list(passage)
        for at in rng.choice(200, size=int(rng.integers(1, 8)), replace=False):
            body[at] = f"c{i}x{at}"
        texts.append(" ".join(body))
    assert 1 < len(set(classes(texts))) < 200
    assert found(spark, texts) == classes(texts)


def test_alike_sets_share_a_leading_hash():
    rng = np.random.default_rng(8)
    ranks = rng.permutation(simhash.BUCKETS).astype(np.uint32)
    for _ in range(300):
        both = rng.integers(-(1 << 62), 1 << 62, size=int(rng.integers(1, 90)))
        mine, yours = (rng.integers(-(1 << 62), 1 << 62, size=int(rng.integers(0, len(both) // 6 + 1))) for _ in range(2))
        x, y = np.unique(np.concatenate([both, mine])), np.unique(np.concatenate([both, yours]))
        if len(np.intersect1d(x, y)) < 0.8 * len(np.union1d(x, y)):
            continue
        (_, a), (_, b) = simhash.leading(x, mine, ranks, 0.8), simhash.leading(y, yours[:0], ranks, 0.8)
        assert set(a.tolist()) & set(b.tolist())


def test_a_group_of_near_copies_is_found_by_few_pairs(spark, monkeypatch):
    """Each text met the least one of every key that it has: 20 pairs and more a text."""
    rng = np.random.default_rng(9)
    passage, texts = [f"p{i}" for i in range(200)], []
    for i in range(400):
        body = list(passage)
        for at in rng.choice(200, size=int(rng.integers(1, 3)), replace=False):
            body[at] = f"c{i}x{at}"
        texts.append(" ".join(body))
    pairs, cut = [], simhash.cut

    def counted(df):
        out = cut(df)
        if out.columns == ["u", "v"]:
            pairs.append(out.count())
        return out

    monkeypatch.setattr(simhash, "cut", counted)
    got = found(spark, texts)
    assert got == classes(texts)
    assert sum(pairs) <= 4 * len(texts), pairs
