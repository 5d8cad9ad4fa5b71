import random
from collections import Counter

from gridjoin.llm import suffix_dedup


def words_left(texts, n=51):
    """Words of each text that no repeated run of n words covers."""
    split = [t.split() for t in texts]
    seen = Counter(tuple(w[i : i + n]) for w in split for i in range(len(w) - n + 1))
    gone = [{k for i in range(len(w) - n + 1) if seen[tuple(w[i : i + n])] > 1 for k in range(i, i + n)} for w in split]
    return [[x for k, x in enumerate(w) if k not in g] for w, g in zip(split, gone)]


def test_short_passages_go(spark):
    """Passages of 51 words under 400 bytes, down to 101, go from all texts that have them; 50 words stay; as brute force."""
    rng = random.Random(6)
    vocabulary = [f"{chr(97 + k % 26)}{k // 26}" for k in range(2000)]
    text = lambda n: [rng.choice(vocabulary) for _ in range(n)]
    tiny, short, under, late = [rng.choice("abcdefghij") for _ in range(51)], text(51), text(50), text(70)
    texts = [text(60) + p + text(60) for p in (tiny, short, under, late) for _ in range(3)]
    texts += [text(20) + late[10:65] + text(30), text(9) + late[15:], late[:60] + text(5), ["z"] * 60, text(40) + short[1:] + text(5), []]
    docs = [" ".join(t) for t in texts]
    docs[1] = docs[1].replace(" ", "\n")
    assert len(" ".join(tiny)) == 101 and len(" ".join(late)) < 400
    df = spark.createDataFrame(list(enumerate(docs)), "doc_id bigint, text string")
    got = dict(suffix_dedup.remove_repeats(df, words=51).collect())
    assert [got[i].split() for i in range(len(docs))] == words_left(docs)
    assert dict(suffix_dedup.remove_repeats(df).collect())[0] == docs[0]


def test_bytes_go_as_before(spark):
    """Strings of 400 bytes with few words are still taken out."""
    blob = "x" + "0123456789" * 60
    df = spark.createDataFrame([(0, f"a {blob} b"), (1, f"c {blob} d"), (2, None)], "doc_id bigint, text string")
    assert sorted(suffix_dedup.remove_repeats(df, words=51).collect()) == sorted(suffix_dedup.remove_repeats(df).collect())
