import hashlib
import math
import random
import zlib

import numpy as np
from gridjoin import _tokenizer_assets as P
import pytest
import tiktoken
from brute import PHRASES, components, frequent, licenses, quality, passage_runs, repeats, simhash, verdict, without_frequent
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from gridjoin.llm import bpe, html, packing, queries, sharding, spotsigs, suffix_dedup, suffixes, token_files
from gridjoin.llm import licenses as license_rules
from gridjoin.llm import quality as quality_rules
from gridjoin.llm import simhash as sim

SMALL = "/root/testdata/sf0.001"
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, k string, row int, spans string, fp string"


@pytest.fixture(scope="module")
def small(spark):
    return [(r.doc_id, r.text, r.source) for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()]


@pytest.fixture(scope="module")
def odd(spark, small, tmp_path_factory):
    """A folder whose documents have nulls, empty and long texts, ties, repeated rows and columns with clashing names."""
    rng = random.Random(4)
    words = [w for _, t, _ in small[:20] for w in t.split()]
    long = " ".join(rng.choice(words) for _ in range(30_000))
    passage = " ".join(words[100:220])
    texts = [None, "", " \n\t ", "one", "one two", "Released under the GNU General Public License, version 3.", "MIT License\nCC-BY 4.0 and cc by; Apache\tLicense 2.0", long, long[:60_000], "a" * 3000, "ab" * 900, long, "x\x01y\xa0 z  \n\n<|endoftext|> end", "🙂" * 500 + "é" * 700, "KK İ license"]
    texts += [" ".join(rng.choice(words) for _ in range(80)) + " " + passage + " " + " ".join(rng.choice(words) for _ in range(80)) for _ in range(12)]
    texts += [small[0][1]] * 4 + [small[0][1].replace("e", "E"), small[0][1][:-9]]
    line = "Subscribe to our newsletter for more stories like this one"
    texts += [f"{line}\n{' '.join(rng.choice(words) for _ in range(60))}\n{line}" for _ in range(30)] + [f"{line}\n" * 20 + " ".join(rng.choice(words) for _ in range(52))]
    rows = [(None if i == 3 else 7 if i in (8, 9) else 1000 - 3 * i, t, "en", None if i % 9 == 1 else "h", 0, "k", i, "s", "f") for i, t in enumerate(texts)]
    rows += [rows[14], rows[14]]
    where = tmp_path_factory.mktemp("odd")
    spark.createDataFrame(rows, SCHEMA).repartition(3).write.parquet(f"file://{where}/documents.parquet")
    spark.createDataFrame([], SCHEMA).write.parquet(f"file://{where}/none/documents.parquet")
    pages = [(1, "u", None), (2, None, ""), (None, "v", "<p>a  b<br>c</p>"), (1, "u", "<div><p>x"), (5, "w", "no tags &amp; such")]
    spark.createDataFrame(pages, "page_id bigint, url string, html string").write.parquet(f"file://{where}/pages.parquet")
    spark.createDataFrame([], "page_id bigint, url string, html string").write.parquet(f"file://{where}/none/pages.parquet")
    return str(where), [(r[0], r[1], r[3]) for r in rows]


@pytest.mark.parametrize("name", list(queries.queries()))
def test_empty_tables_give_empty_results(spark, odd, name):
    assert queries.queries()[name](spark, f"{odd[0]}/none").count() == 0


def both(spark, odd, small, name):
    run = queries.queries()[name]
    yield run(spark, SMALL).collect(), small
    yield run(spark, odd[0]).collect(), odd[1]


def key(x):
    return tuple((v is None, v if v is not None else 0) for v in x)


def test_simhash_groups(spark, odd, small):
    for rows, docs in both(spark, odd, small, "op1_simhash_pigeonring"):
        prints = [(i, simhash(t)) for i, t, _ in docs]
        assert sorted((key((r.doc_id, r.fingerprint)) for r in rows)) == sorted(key((i, f"{f:016x}")) for i, f in prints)
        group = components([(2**62 if i is None else i, f) for i, f in prints])
        assert {(r.doc_id, r.component_id) for r in rows} == {(i, None if group[f] == 2**62 else group[f]) for i, f in prints}
        assert len({r.component_id for r in rows if r.fingerprint == "0" * 16}) <= 1


def test_null_ids_link_like_others(spark):
    """A text whose only rows have null ids links two groups and takes their least id."""
    base = 0x0123456789ABCDEF
    prints = [(5, base), (None, base ^ 3), (9, base ^ 15), (None, ~base & (2**64 - 1))]
    texts = {f: f"t{k}" for k, (_, f) in enumerate(prints)}
    frame = spark.createDataFrame([(i, texts[f]) for i, f in prints], "doc_id bigint, text string")
    given = {t: f - (1 << 64) * (f >> 63) for f, t in texts.items()}

    def fixed(df, *_):
        return df.select("doc_id", F.coalesce(*[F.when(F.col("text") == t, f) for t, f in given.items()]).alias("fp"))

    with pytest.MonkeyPatch.context() as patch:
        patch.setattr(sim, "simhash", fixed)
        rows = {(r.doc_id, r.fingerprint): r.component_id for r in sim.near_groups(frame).collect()}
    assert rows == {(5, f"{base:016x}"): 5, (None, f"{base ^ 3:016x}"): 5, (9, f"{base ^ 15:016x}"): 5, (None, f"{~base & (2**64 - 1):016x}"): None}


def test_pigeonring_loses_no_link(spark, monkeypatch):
    rng = random.Random(1)
    prints = [(i, rng.getrandbits(64)) for i in range(300)]
    hub = rng.getrandbits(64)
    prints += [(1000 + i, f ^ (1 << rng.randrange(64)) ^ (1 << rng.randrange(64))) for i, (_, f) in enumerate(prints[:150])]
    prints += [(2000 + i, hub ^ (1 << rng.randrange(64)) ^ (1 << rng.randrange(64)) ^ (1 << rng.randrange(64))) for i in range(400)]
    prints = list({f: (i, f) for i, f in prints}.values())
    truth = components(prints)
    frame = spark.createDataFrame([(f - (1 << 64) * (f >> 63), i) for i, f in prints], "fp bigint, id bigint")
    for crowd in (4096, 20):
        monkeypatch.setattr(sim, "BUCKET", crowd)
        from gridjoin.mining.components import connect

        found = {r.id: r.component for r in connect(sim.near_edges(frame)).collect()}
        assert all(found.get(i, i) == truth[f] for i, f in prints)


def test_keep_one(spark, odd):
    df = spark.read.parquet(f"{odd[0]}/documents.parquet")
    kept, groups = sim.keep_one(df).collect(), {r.component_id for r in sim.near_groups(df).where("doc_id is not null").collect()}
    assert sorted(r.doc_id for r in kept if r.doc_id is not None) == sorted(groups)
    assert sim.keep_one(df).columns == df.columns


def test_byte_bpe_equals_library_and_round_trips(spark, odd, small):
    ranks = bpe.read_ranks(P.path("byte_bpe_50k.tiktoken"))
    enc = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    for rows, docs in both(spark, odd, small, "op2_byte_bpe_segment_tree"):
        want = []
        for i, t, _ in docs:
            ids = enc.encode_ordinary(t or "")
            want.append(key((i, len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest())))
        assert sorted(map(key, rows)) == sorted(want)
    path = P.path("byte_bpe_50k.tiktoken")
    df = spark.createDataFrame([(i, t) for i, t, _ in odd[1] if i is not None], "doc_id bigint, text string")
    back = bpe.decode(bpe.encode(df, path, P.PATTERN), path, P.PATTERN)
    assert sorted((r.doc_id, bytes(r.bytes)) for r in back.collect()) == sorted((i, (t or "").encode()) for i, t, _ in odd[1] if i is not None)


def test_other_patterns_cut_nowhere(spark):
    """A pattern in which marks take the line feed behind them: as tiktoken, though texts are not cut into pieces then."""
    pattern = r"(?i:'s|'t|'re|'ve|'m|'ll|'d)|[^\r\n\p{L}\p{N}]?\p{L}+|\p{N}{1,3}| ?[^\s\p{L}\p{N}]+[\r\n]*|\s*[\r\n]+|\s+(?!\S)|\s+"
    path = P.path("byte_bpe_50k.tiktoken")
    enc = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=bpe.read_ranks(path), special_tokens={})
    texts = ["hi!\nyo", "a b\n\nc  d", "12345 6\t7", "x.\n", ""]
    assert bpe.CUTTABLE == P.PATTERN
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id int, text string")
    assert {r.doc_id: r.ids for r in bpe.encode(df, path, pattern).collect()} == {i: enc.encode_ordinary(t) for i, t in enumerate(texts)}


def test_token_files(spark, odd, small):
    tok = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    for rows, docs in both(spark, odd, small, "op3_token_id_files"):
        at, want = 0, []
        for i, t, _ in sorted(docs, key=lambda d: (d[0] is not None, d[0] or 0, d[1] or "")):
            ids = tok.encode(t or "", add_special_tokens=False).ids + [2]
            want.append(key((i, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))))
            at += len(ids)
        got = sorted(map(key, rows))
        assert [x for x in got if x[0][1] != 7] == [x for x in sorted(want) if x[0][1] != 7]
        assert len(got) == len(want) and sum(x[2][1] for x in got) == at


def test_token_files_give_ids_back(spark, small, tmp_path):
    df = spark.createDataFrame([(i, t) for i, t, _ in small[:30]], "doc_id bigint, text string")
    manifest = token_files.write_token_files(df, f"file://{tmp_path}/x", P.path("byte_bpe_50k.json"), end_id=None)
    tok = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    rows = token_files.read_token_files(spark, f"file://{tmp_path}/x").collect()
    assert {r.doc_id: list(r.ids) for r in rows} == {i: tok.encode(t, add_special_tokens=False).ids for i, t, _ in small[:30]}
    assert manifest["dtype"] == "<u2" and manifest["docs"] == 30


def test_shards(spark, odd, small):
    for rows, docs in both(spark, odd, small, "op4_two_pass_shuffle"):
        want = sorted(key((i, len((t or "").encode()) + 16, zlib.crc32((t or "").encode()))) for i, t, _ in docs)
        assert sorted(key((r.doc_id, r.size, r.text_crc32)) for r in rows) == want
        count = [sorted(r.slot for r in rows if r.shard == s) for s in range(40)]
        assert all(x == list(range(len(x))) for x in count)
        assert max(map(len, count)) - min(map(len, count)) <= 1
    df = spark.range(20_000).select(F.col("id").alias("doc_id"), F.lit("x" * 100).alias("text"))
    done = sharding.shuffle_into_shards(df, 7, seed=3, bucket_bytes=100_000).select("doc_id", "_rank").orderBy("_rank").collect()
    order = np.array([r.doc_id for r in done])
    assert sorted(order) == list(range(20_000)) and abs(np.corrcoef(order, np.arange(20_000))[0, 1]) < 0.03
    again = sharding.shuffle_into_shards(df, 7, seed=4, bucket_bytes=100_000).select("doc_id", "_rank").orderBy("_rank").collect()
    assert (order == np.array([r.doc_id for r in again])).mean() < 0.01


def test_shard_files(spark, odd, tmp_path):
    """The files hold every row once, each under its shard and in the order of slots."""
    import pyarrow.parquet as pq

    df = spark.read.parquet(f"{odd[0]}/documents.parquet")
    back = sharding.write_shards(df, f"file://{tmp_path}/s", 5)
    assert back.columns == [*df.columns, "_rank", "_shard", "_slot"]
    assert sorted(map(str, back.select(df.columns).collect())) == sorted(map(str, df.collect()))
    slots = {}
    for path in sorted((tmp_path / "s").rglob("*.parquet")):
        part = pq.ParquetFile(path).read()["_slot"].to_pylist()
        assert part == sorted(part)
        slots.setdefault(path.parent.name, []).extend(part)
    assert len(slots) == 5 and all(sorted(x) == list(range(len(x))) for x in slots.values())
    assert max(map(len, slots.values())) - min(map(len, slots.values())) <= 1


def test_packing(spark, odd, small):
    tok = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    for rows, docs in both(spark, odd, small, "op5_sum_of_squares_packing"):
        want = []
        for i, t, _ in docs:
            ids = tok.encode(t or "", add_special_tokens=False).ids + [2]
            for piece, (a, n) in enumerate(packing.cut(len(ids), 1024)):
                want.append(key((i, piece, a, n, zlib.crc32(np.array(ids[a : a + n], "<u4").tobytes()))))
        assert sorted(key(tuple(r)[:5]) for r in rows) == sorted(want)
        bins = {}
        for r in rows:
            bins.setdefault(r.sequence_id, []).append((r.offset, r.length))
        for x in bins.values():
            at = 0
            for offset, n in sorted(x):
                assert offset == at
                at += n
            assert at <= 1024
        assert len(bins) <= 1.05 * math.ceil(sum(r.length for r in rows) / 1024) + 1


def test_sum_of_squares_is_near_the_bound():
    lengths = np.sort(np.random.default_rng(5).integers(1, 1025, 5000))[::-1]
    bins, offsets = packing.sum_of_squares(lengths, 1024)
    load = np.bincount(bins, lengths)
    assert load.max() <= 1024 and len(load) <= 1.02 * math.ceil(lengths.sum() / 1024)


def test_spotsigs_against_edits(spark, odd, small):
    for rows, docs in both(spark, odd, small, "op6_spotsigs"):
        assert len(rows) == len(docs)
        texts = spark.createDataFrame([(t or "",) for _, t, _ in docs], "text string")
        ties = {r.text: r.h for r in texts.select("text", F.xxhash64("text").alias("h")).collect()}
        order = sorted(((i is not None, i or 0, ties[t or ""], t or "") for i, t, _ in docs), reverse=True)
        want = []
        for (known, i, _, t), (*_, following) in zip(order, order[1:] + order[:1]):
            m = len(t) // 3
            edited = t[: len(t) - m] + following[:m]
            sets = [spotsigs.signatures(x) for x in (t, edited, following)]
            near = spotsigs.likeness(sets[0], sets[1]), spotsigs.likeness(sets[0], sets[2])
            want.append(key((i if known else None, len(t), hashlib.sha256(edited.encode()).hexdigest(), spotsigs.fingerprint(sets[0]), spotsigs.fingerprint(sets[1]), *near)))
        assert sorted(map(key, rows)) == sorted(want)
        if docs is small:
            got = {r.doc_id: r for r in rows}
    # however the table is cut into ranges
    df = spark.read.parquet(f"{SMALL}/documents.parquet")
    for parts in (1, 5, 300):
        assert sorted(spotsigs.against_edits(df, parts=parts).collect()) == sorted(got.values())


def test_pairs_at_the_threshold(spark):
    """Sizes 100 and 55, 0.55 apart exactly, and 0.07 of 100: products that binary fractions miss."""
    rows = [("a", list(range(100))), ("b", list(range(55))), ("c", list(range(1000, 1100))), ("d", list(range(1000, 1007)))]
    sets = spark.createDataFrame(rows, "fingerprint string, signatures array<bigint>")
    for threshold, want in ((0.55, {("a", "b")}), (0.5501, set()), (0.07, {("a", "b"), ("c", "d")}), (1.0, set())):
        assert {(r.fingerprint_a, r.fingerprint_b) for r in spotsigs.similar_sets(sets, threshold).collect()} == want
    for p, q in ((4, 5), (11, 20), (99, 100)):
        edges = np.array(spotsigs._band_edges(p, q))
        n = np.arange(1, 3000)
        band = np.searchsorted(edges, n, "right")
        least = -(-n * p // q)
        assert (band - band[least - 1] <= 1).all()


def test_spotsigs_pairs(spark, small):
    df = spark.read.parquet(f"{SMALL}/documents.parquet")
    sets = {r.fingerprint: set(r.signatures) for r in spotsigs.signature_sets(df).collect()}
    names = sorted(sets)
    want = {(a, b) for k, a in enumerate(names) for b in names[k + 1 :] if spotsigs.likeness(sets[a], sets[b]) >= 0.5}
    found = {(r.fingerprint_a, r.fingerprint_b) for r in spotsigs.similar_sets(spotsigs.signature_sets(df), 0.5).collect()}
    assert found == want
    assert spotsigs.near_groups(df).count() == len(small)


def test_licenses(spark, odd, small):
    for rows, docs in both(spark, odd, small, "op7_license_rules"):
        want = sorted(key((i, *licenses(t))) for i, t, _ in docs)
        assert sorted(key((r.doc_id, r.n_words, r.n_base, r.first_word, r.last_word, r.base_labels)) for r in rows) == want
        assert all(set(filter(None, r.base_labels.split(","))) <= set(r.labels.split(",")) and 0 <= r.score <= 1 for r in rows)
    texts = ["SPDX-License-Identifier: Apache License 2.0", "licensed under the terms of the GNU Lesser General Public License v2.1 or later", "Permission is hereby granted, free of charge, to any person obtaining a copy", "CC-BY-SA 4.0; see BSD 3-Clause License", "mit license " * 300, "nothing here"]
    found = [r.labels for r in license_rules.scan(spark.createDataFrame(list(enumerate(texts)), "doc_id int, text string")).orderBy("doc_id").collect()]
    assert found == ["apache,apache-2.0", "lgpl-2.1", "mit", "bsd-3-clause,cc-by,cc-by-sa-4.0", "mit", ""]
    assert len(license_rules.rules()) > 300 and set(PHRASES) == set(license_rules.BASE)


def test_quality_rules(spark, odd, small):
    for rows, docs in both(spark, odd, small, "op8_line_frequency_rules"):
        bad = frequent([(h or "", t) for _, t, h in docs])
        want = sorted(key((i, *quality(t), verdict(h or "", t, bad))) for i, t, h in docs)
        assert sorted(key((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed, r.kept)) for r in rows) == want
    df = spark.read.parquet(f"{odd[0]}/documents.parquet")
    assert bad
    cleaned = sorted((r.doc_id, r.text) for r in quality_rules.clean(df).collect())
    assert cleaned == sorted((i, without_frequent(h or "", t, bad)) for i, t, h in odd[1] if verdict(h or "", t, bad))


def test_suffix_array():
    rng = random.Random(2)
    for _ in range(500):
        s = [rng.randint(1, rng.choice([1, 2, 4, 250])) for _ in range(rng.randint(0, 40))]
        assert suffixes.suffix_array(np.array(s, np.int64)).tolist() == sorted(range(len(s)), key=lambda i: s[i:])


@pytest.mark.parametrize("crowd", [4096, 2])
def test_repeated_bytes(spark, odd, small, crowd, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "CROWD", crowd)
    for rows, docs in both(spark, odd, small, "op9_suffix_array_dedup"):
        want = []
        for (i, t, _), runs, passages in zip(docs, repeats([t for _, t, _ in docs]), passage_runs([t for _, t, _ in docs])):
            b, ends = (t or "").encode(), [0, *(y for _, y in runs)]
            kept = b"".join(b[x:y] for x, y in zip(ends, [*(x for x, _ in runs), len(b)]))
            want.append(key((i, len(b), len(b) - len(kept), len(runs), hashlib.sha256(kept).hexdigest(), *passages)))
        assert sorted(map(key, rows)) == sorted(want)
    df = spark.read.parquet(f"{odd[0]}/documents.parquet")
    assert suffix_dedup.remove_repeats(df).columns == df.columns and suffix_dedup.remove_repeats(df).count() == len(docs)


PAGE = """<!doctype html><html><head><title>T</title><style>p{}</style></head><body class="x"><header><h1>Site</h1></header>
<nav><ul><li><a href="/">Home</a><li>More</ul></nav><div class="cookie-notice">We use cookies</div><div id="sidebar"><p>Side %s</p></div>
<main><article><header><h1>The  title</h1></header><p>First &amp; <b>bold
text</b>.<p>Second one<br>goes on.<div class="ad">Buy this</div><ul><li>item</ul><form><p>Mail</p><input></form><script>var a="<p>no</p>";</script>
<blockquote>Said &eacute;</blockquote></article><section class="comments"><p>%s</p></section></main><footer>&copy; us</footer></body></html>"""


def test_html():
    want = "The title\n\nFirst & bold text.\n\nSecond one goes on.\n\nitem\n\nSaid é"
    assert html.main_text(PAGE % ("s" * 900, "long comment " * 50)) == want
    assert html.main_text("") == "" and html.main_text("<nav>a</nav>") == ""
    assert html.main_text("<body><div class=menu>a b</div><div><p>" + "word " * 40 + "</p><p>end</p></div><div class=footer>f</div>") == ("word " * 40).strip() + "\n\nend"


def test_ratios_choose_the_regions():
    """Tags weigh, but do not decide: the main text in a div wins over a teaser in an article, comments in an article go, short lines stay with their region."""
    prose = " ".join(["word"] * 120)
    paragraphs = "".join(f"<p>{prose} {k}</p>" for k in range(4))
    links = "".join(f"<li><a href=x>Item {k}</a></li>" for k in range(12))
    page = f"<body><ul>{links}</ul><article><h2><a href=y>Read this</a></h2><a href=z>more</a></article><ul>{links}</ul><div class=nav>n</div><div class=text><h1>Title</h1>{paragraphs}<p>End.</p></div></body>"
    want = ["Title", *(f"{prose} {k}" for k in range(4)), "End."]
    assert html.main_text(page) == "\n\n".join(want)
    comments = f"<body><main><h1>Title</h1>{paragraphs}<p>End.</p></main><article class=comment><p>{prose} and I agree</p></article></body>"
    assert html.main_text(comments) == "\n\n".join(want)
    listing = f"<body><article><p>{prose} a</p></article><div><a href=q>Next</a> <a href=r>page</a></div><article><p>{prose} b</p></article></body>"
    assert html.main_text(listing) == f"{prose} a\n\n{prose} b"
    flat = lambda ratios, sigma: np.ones(len(ratios))
    with pytest.MonkeyPatch.context() as patch:
        patch.setattr(html, "smooth", flat)
        assert "Read this" in html.main_text(page) and "Next page" in html.main_text(listing)


def test_broken_markup():
    """No page stops a job: marked sections, unclosed and crossed elements, stray ends, deep nesting, any mixture."""
    assert html.main_text("<p>a<![foo[x]]>b<![ [y]]>c") == "abc"
    assert html.main_text("<p>one<b><i><u><span>two<p>three") == "onetwo\n\nthree"
    assert html.main_text("<article><p>x</article></div></article><p>y") == "x\n\ny"
    assert html.main_text("<div>" * 50_000 + "deep") == "deep"
    rng = random.Random(1)
    parts = ["<![foo[x]]>", "<![ [x]]>", "<p>", "</p>", "<div class='ad'>", "</div>", "<!--", "-->", "<script>", "</script>", "<![CDATA[", "text", "&#0;", "&bogus;", "<a href='>", "</", "<", ">", "<article>", "</article>", "<!", "<?php", "<b", '"', "'", "<br/>", "<table><tr><td>", "</td>", "<textarea>", "<title>", "&amp", "\x00", "<!doctype", "<svg/>"]
    for _ in range(5000):
        assert isinstance(html.main_text("".join(rng.choice(parts) for _ in range(rng.randint(0, 14)))), str)


def test_pages(spark, odd):
    rows = {(r.page_id, r.url): (r.text, r.n_chars) for r in queries.op10_html_text_ratio(spark, odd[0]).collect()}
    assert rows == {(1, "u"): rows[1, "u"], (2, None): ("", 0), (None, "v"): ("a b c", 5), (5, "w"): ("no tags & such", 14)}
    import html as decode
    import re

    for r in spark.read.parquet(f"{SMALL}/pages.parquet").collect():
        inner = re.search("<article>(.*)</article>", r.html, re.S)[1]
        parts = (" ".join(decode.unescape(re.sub("<[^>]*>", "", p.replace("<br>", " "))).split()) for p in re.split("</?(?:p|h1)>", inner))
        assert html.main_text(r.html) == "\n\n".join(filter(None, parts))
