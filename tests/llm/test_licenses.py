import random
import re
from re import _constants as C
from re import _parser

from brute import lower

from gridjoin.llm import licenses
from gridjoin.llm.license_rules import RULES


def written(rng, pattern):
    """A random text that the pattern matches."""

    def one(tree):
        out = ""
        for op, value in tree:
            if op is C.LITERAL:
                out += chr(value)
            elif op is C.IN:
                op, value = rng.choice(value)
                out += chr(value if op is C.LITERAL else rng.randint(*value))
            elif op is C.MAX_REPEAT:
                low, high, inner = value
                out += "".join(one(inner) for _ in range(rng.randint(low, min(high, 2))))
            elif op is C.SUBPATTERN:
                out += one(value[3])
            elif op is C.BRANCH:
                out += one(rng.choice(value[1]))
            else:
                raise ValueError(op)
        return out

    return one(_parser.parse(pattern))


def plain(text, rules):
    """(labels, score) by trying every rule on every text, without keywords; places are characters."""
    words = " " + " ".join(re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(text or ""))) + " "
    hits = sorted((m.start(), -m.end(), i, label, confidence) for i, _, pattern, label, confidence in rules for m in pattern.finditer(words))
    end, labels, score = 0, set(), 0.0
    for _, last, _, label, confidence in hits:
        if -last > end:
            end, labels, score = -last, labels | {label}, max(score, confidence)
    base = {label for phrase, label in licenses.BASE.items() if f" {phrase} " in words}
    return ",".join(sorted(labels | base)), max(score, 0.6 if base else 0.0)


def test_keywords_are_in_every_match():
    rng = random.Random(1)
    for _, keyword, pattern, _, _ in licenses.rules():
        assert pattern.startswith("(?<= )(?:") and pattern.endswith(")(?= )")
        for _ in range(30):
            text = written(rng, pattern[6:-5])
            assert re.fullmatch(pattern[6:-5], text)
            assert any(w.startswith(keyword) for w in text.split()), (keyword, text)


def test_rules_equal_plain_search(spark):
    """What every rule matches is found with its label or inside a longer hit, as by trying all rules everywhere."""
    rng, rules = random.Random(2), licenses.rules()
    compiled = [(i, k, re.compile(p), x, c) for i, k, p, x, c in rules]
    assert len(RULES) > 150 and len({p for *_, p in RULES}) == len(RULES)
    texts = [f"see {written(rng, pattern[6:-5])} there".title() for _, _, pattern, _, _ in rules]
    texts += [" ".join(written(rng, rng.choice(rules)[2][6:-5]) for _ in range(rng.randint(2, 6))) for _ in range(200)]
    texts += ["Released under BSD-3-Clause terms", "3-clause BSD", "the license of the MIT", "gpl " * 50 + "mit license " * 50, None, "", " - "]
    found = {r.doc_id: (r.labels, r.score) for r in licenses.scan(spark.createDataFrame(list(enumerate(texts)), "doc_id int, text string")).collect()}
    for i, t in enumerate(texts):
        assert found[i] == plain(t, compiled), t
    assert [found[len(texts) - 7][0], found[len(texts) - 6][0], found[len(texts) - 5][0]] == ["bsd-3-clause", "bsd-3-clause", ""]


def test_many_hits_take_linear_time(spark):
    import time

    spent = []
    for n in (20_000, 80_000):
        df = spark.createDataFrame([(0, "gpl x " * n)], "doc_id int, text string")
        began = time.time()
        assert licenses.scan(df).first().labels == "gpl"
        spent.append(time.time() - began)
    assert spent[1] < 10 * spent[0] + 5
