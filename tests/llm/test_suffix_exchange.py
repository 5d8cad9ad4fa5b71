import random
from collections import Counter

import pytest

from gridjoin.llm import suffix_exchange


@pytest.mark.parametrize("n", [40, 41, 42, 300])
def test_order_equals_sorting(spark, n, monkeypatch):
    """Suffixes of strings of few letters, over several levels of names and all remainders by three."""
    monkeypatch.setattr(suffix_exchange, "WHOLE", 20)
    monkeypatch.setattr(suffix_exchange, "BLOCK", 16)
    rng = random.Random(n)
    s = [rng.randint(1, 2) for _ in range(n // 2)]
    s = (s + s + [1])[:n]
    got = {r.i: r.rank for r in suffix_exchange.suffix_ranks(spark.createDataFrame(list(enumerate(s)), "i bigint, c bigint"), n).collect()}
    assert [got[i] for i in range(n)] == sorted(range(n), key=sorted(range(n), key=lambda i: s[i:]).__getitem__)


def test_windows_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(suffix_exchange, "WHOLE", 100)
    rng = random.Random(4)
    shared = "".join(rng.choice("abé") for _ in range(30))
    docs = [(1, "x" + shared + "y"), (2, shared), (2, shared[5:25]), (None, "zz" + shared[:20]), (4, None), (5, ""), (6, "ab" * 20), (7, shared[-9:])]
    want, seen = [], Counter()
    for key, text in docs:
        raw = (text or "").encode()
        seen.update(raw[a : a + 12] for a in range(len(raw) - 11))
    for key, text in docs:
        raw = (text or "").encode()
        want += [(key or 0, a) for a in range(len(raw) - 11) if seen[raw[a : a + 12]] > 1]
    df = spark.createDataFrame(docs, "doc_id bigint, text string")
    got = [(r.doc_id or 0, r.start) for r in suffix_exchange.repeated_windows(df, 12).collect()]
    assert sorted(got) == sorted(want) and want
    assert suffix_exchange.repeated_windows(df.limit(0), 12).count() == 0
