import re
from collections import Counter

from gridjoin import _tokenizer_assets as P
from brute import frequent, normal, repeats, verdict, without_frequent
from test_near_copies import least
from tokenizers import Tokenizer

SMALL = "/root/testdata/sf0.001"


def passages(texts, n=51):
    """Byte runs of each text that runs of n words, repeated anywhere, cover."""
    split = [[m.span() for m in re.finditer(rb"[^\x20\x09-\x0D]+", t.encode())] for t in texts]
    words = [[t.encode()[a:b] for a, b in s] for t, s in zip(texts, split)]
    seen = Counter(tuple(w[i : i + n]) for w in words for i in range(len(w) - n + 1))
    return [[(s[i][0], s[i + n - 1][1]) for i in range(len(w) - n + 1) if seen[tuple(w[i : i + n])] > 1] for w, s in zip(words, split)]


def test_pipeline_equals_brute_force_of_its_stages(spark):
    """Near copies count once for line frequency, are linked by five-word Jaccard 0.8, and passages of over 50 words go."""
    import corpus_pipeline

    docs = [(r.doc_id, r.text, r.source) for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()]
    group = least([(i, t) for i, t, _ in docs])
    hosts, lines = {}, {}
    for i, t, h in docs:
        hosts.setdefault(h, set()).add(group[i])
        for x in {normal(x) for x in t.split("\n")} - {""}:
            lines.setdefault((h, x), set()).add(group[i])
    bad = {k for k, g in lines.items() if len(g) > 10 and len(g) > 0.01 * len(hosts[k[0]])}
    assert bad <= frequent([(h, t) for _, t, h in docs])
    docs = [(i, without_frequent(h, t, bad)) for i, t, h in docs if verdict(h, t, bad)]
    group = least(docs)
    docs = [(i, t) for i, t in docs if group[i] == i]
    texts = [t for _, t in docs]
    left = {}
    for (i, t), a, b in zip(docs, repeats(texts), passages(texts)):
        raw = bytearray(t.encode())
        gone = {k for x, y in a + b for k in range(x, y)}
        left[i] = bytes(c for k, c in enumerate(raw) if k not in gone).decode("utf-8", "ignore")
    tok = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    got = Counter()
    for r in corpus_pipeline.run(spark, SMALL).collect():
        got[r.doc_id] += r.length
    assert got == {i: len(tok.encode(t, add_special_tokens=False).ids) + 1 for i, t in left.items()}
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality_rules", "simhash_near_dedup", "suffix_array_dedup", "best_fit_packing"]
    df = spark.read.parquet(f"{SMALL}/documents.parquet")
    assert all(stage(spark, df, SMALL).columns == df.columns for _, stage in corpus_pipeline.STAGES[:-1])


def test_stages_take_odd_and_empty_tables(spark):
    """Nulls in any column, empty and long texts, ties, repeated rows and clashing names: every stage gives a result, all but the last in the columns of its input."""
    import corpus_pipeline

    words = [f"w{k}" for k in range(400)]
    prose = "\n".join(" ".join(words[k : k + 20]) for k in range(0, 400, 20))
    rows = [(1, prose, "en", "a", 1, 5, "x"), (1, prose, "en", "a", 1, 5, "x"), (2, prose.replace("w7 ", "z "), None, None, None, None, None), (None, prose, "en", "a", 2, 1, "y"), (3, None, "en", "a", 0, 1, "y"), (4, "", "en", None, 0, 1, ""), (5, " \n\t", "en", "b", 0, 1, ""), (6, " ".join(f"long{k}" for k in range(30_000)), "en", "b", 0, 1, ""), (7, "one two", "en", "b", 0, 1, "")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint, spans int, key string")
    kept = {}
    for name, stage in corpus_pipeline.STAGES:
        for table in (df, df.limit(0)):
            out = stage(spark, table, SMALL)
            found = out.collect()
            if name != "best_fit_packing":
                assert out.columns == df.columns
            assert found or table is not df
            if table is df:
                kept[name] = found
            else:
                assert not found
    assert sorted(r.doc_id or 0 for r in kept["quality_rules"]) == [0, 1, 1, 2, 6]
    assert sorted(r.doc_id or 0 for r in kept["simhash_near_dedup"]) == [0, 1, 3, 6, 7]
    assert len(kept["suffix_array_dedup"]) == len(rows) and {r.text for r in kept["suffix_array_dedup"] if r.doc_id == 3} == {None}
    assert len({(r.doc_id, r.piece, r.sequence_id, r.offset) for r in kept["best_fit_packing"]}) == len(kept["best_fit_packing"])
