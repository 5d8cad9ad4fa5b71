import random

import numpy as np
import pytest

from gridjoin.llm import near_copies, simhash


def edited(rng, words, n):
    words = list(words)
    for at in rng.sample(range(len(words)), n):
        words[at] = f"new{rng.randrange(10**6)}"
    return words


def grams(text):
    words = text.lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))}


def least(docs):
    """doc_id -> least id that links of Jaccard 0.8 reach, by comparing all pairs."""
    sets, group = {i: grams(t) for i, t in docs}, {i: i for i, _ in docs}
    for a in sets:
        for b in sets:
            both = len(sets[a] & sets[b])
            if a < b and both >= 0.8 * (len(sets[a]) + len(sets[b]) - both) and group[a] != group[b]:
                low, high = sorted((group[a], group[b]))
                group = {i: low if g == high else g for i, g in group.items()}
    return group


@pytest.mark.parametrize("block", [4096, 20])
def test_edited_copies_are_linked(spark, block, monkeypatch):
    """As brute force: edits far beyond two bits of a fingerprint, chains, a crowded group, and texts that share much but too little."""
    monkeypatch.setattr(near_copies, "BLOCK_TEXTS", block)
    rng = random.Random(3)
    vocabulary = [f"w{k}" for k in range(3000)]
    texts = []
    for _ in range(12):
        base = [rng.choice(vocabulary) for _ in range(300)]
        texts += [base, edited(rng, base, 4), edited(rng, base, 5), edited(rng, base, 30)]
        chain = base
        for _ in range(3):
            chain = edited(rng, chain, 5)
            texts.append(chain)
    crowd = [rng.choice(vocabulary) for _ in range(200)]
    texts += [edited(rng, crowd, 3) for _ in range(150)] + [crowd[:100] + [rng.choice(vocabulary) for _ in range(100)] for _ in range(40)]
    rng.shuffle(texts)
    docs = [(i, " ".join(t)) for i, t in enumerate(texts)]
    want = least(docs)
    df = spark.createDataFrame(docs, "doc_id bigint, text string")
    kept = {r.doc_id for r in near_copies.keep_one(df).collect()}
    assert kept == set(want.values()) and len(kept) < len(docs) - 150
    assert simhash.keep_one(df).count() > len(kept)


def test_ids_and_empty_texts(spark):
    long = " ".join(f"w{k}" for k in range(60))
    docs = [(5, "a b c d e f"), (5, "u v w x y z"), (3, "a b c d e f"), (None, "a b c d e f"), (7, ""), (8, None), (9, " \n"), (4, long), (4, long), (6, long.upper())]
    df = spark.createDataFrame(docs, "doc_id bigint, text string")
    kept = near_copies.keep_one(df)
    assert kept.columns == df.columns
    assert sorted(((r.doc_id or 0), (r.text or "").strip()) for r in kept.collect()) == [(0, "a b c d e f"), (3, "a b c d e f"), (4, long), (5, "u v w x y z"), (7, "")]
    assert near_copies.keep_one(df.limit(0)).count() == 0


def test_pigeonring_passes_all_within_the_radius():
    """Of random segments and of ones that sum to the radius exactly; the longest chain refuses all beyond it."""
    rng = np.random.default_rng(1)
    apart = rng.integers(0, 110, (5000, 4))
    apart[:2000, 3] = np.maximum(0, 208 - apart[:2000, :3].sum(axis=1))
    assert (simhash.ring_near(apart, 208) == (apart.sum(axis=1) <= 208)).all()


def test_pairs_at_the_similarity_lie_within_the_radius():
    rng = np.random.default_rng(2)
    for n in (20, 100, 400):
        for _ in range(200):
            grams = rng.integers(1, 1 << 63, n).astype(np.uint64)
            a, b = np.unique(grams[n // 10 :]), np.unique(grams[: n - n // 10])
            assert near_copies.similarity(a, b) >= 0.8
            apart = np.bitwise_count(near_copies.prints(a).view(np.uint64) ^ near_copies.prints(b).view(np.uint64))
            assert apart.sum() <= near_copies.RADIUS
