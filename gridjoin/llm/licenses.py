"""License detection by ordered signature rules, as one DataFrame expression."""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridjoin.llm.license_rules import RULES

#: Fixed values of the base scan: phrase and label.
BASE = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}
#: Between words stand ASCII characters that are neither letters nor digits.
SEPARATORS = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"

#: Families: label, names as words, versions as words. Rules are built from them and FORMS.
FAMILIES = (
    ("agpl", ("gnu affero general public license", "affero general public license", "gnu agpl", "agpl"), ("1 0", "3 0")),
    ("lgpl", ("gnu lesser general public license", "gnu library general public license", "lesser general public license", "gnu lgpl", "lgpl"), ("2 0", "2 1", "3 0")),
    ("gpl", ("gnu general public license", "general public license", "gnu gpl", "gpl"), ("1 0", "2 0", "3 0")),
    ("gfdl", ("gnu free documentation license", "gfdl"), ("1 1", "1 2", "1 3")),
    ("apache", ("apache software license", "apache license", "apache public license"), ("1 0", "1 1", "2 0")),
    ("mpl", ("mozilla public license", "mpl"), ("1 0", "1 1", "2 0")),
    ("epl", ("eclipse public license", "epl"), ("1 0", "2 0")),
    ("cpl", ("common public license",), ("1 0",)),
    ("cddl", ("common development and distribution license", "cddl"), ("1 0", "1 1")),
    ("eupl", ("european union public licence", "european union public license", "eupl"), ("1 0", "1 1", "1 2")),
    ("osl", ("open software license",), ("1 0", "2 0", "2 1", "3 0")),
    ("afl", ("academic free license",), ("1 2", "2 0", "2 1", "3 0")),
    ("artistic", ("artistic license",), ("1 0", "2 0")),
    ("ofl", ("sil open font license", "open font license"), ("1 0", "1 1")),
    ("boost", ("boost software license",), ("1 0",)),
    ("wtfpl", ("do what the fuck you want to public license", "wtfpl"), ("1 0", "2 0")),
    ("odbl", ("open database license", "odbl"), ("1 0",)),
    ("php", ("php license",), ("3 0", "3 01")),
    ("python", ("python software foundation license", "psf license"), ("2 0",)),
    ("zpl", ("zope public license",), ("1 1", "2 0", "2 1")),
    ("ms-pl", ("microsoft public license",), ()),
    ("bsd", ("bsd license", "bsd licence"), ("0 clause", "2 clause", "3 clause", "4 clause")),
    ("mit", ("mit license", "mit licence", "expat license"), ()),
    ("x11", ("x11 license",), ()),
    ("isc", ("isc license",), ()),
    ("zlib", ("zlib license", "zlib libpng license"), ()),
    ("unlicense", ("unlicense",), ()),
    ("cc0", ("cc0", "cc zero"), ("1 0",)),
    *((f"cc-{k.replace(' ', '-')}", (f"cc {k}", f"creative commons {long}"), ("1 0", "2 0", "2 5", "3 0", "4 0")) for k, long in (("by nc sa", "attribution noncommercial sharealike"), ("by nc nd", "attribution noncommercial noderivatives"), ("by nc", "attribution noncommercial"), ("by nd", "attribution noderivatives"), ("by sa", "attribution sharealike"), ("by", "attribution"))),
)
#: Forms of a rule in order of priority: what stands before the name, whether a version follows, and the confidence.
FORMS = (
    ("spdx license identifier ", True, 1.0),
    ("(?:licensed|released|distributed|available|published|provided|covered) under (?:the )?(?:terms of )?(?:the )?", True, 0.95),
    ("", True, 0.9),
    ("spdx license identifier ", False, 0.85),
    ("(?:licensed|released|distributed|available|published|provided|covered) under (?:the )?(?:terms of )?(?:the )?", False, 0.8),
    ("", False, 0.6),
)
#: Words that too many names share to tell one from another.
_SHARED = frozenset("license licence public software open free general the of and to you want".split())


def _keyword(name: str) -> str:
    """A word of the name, the longest that few other names have."""
    return max(name.split(), key=lambda w: (w not in _SHARED, len(w)))


def rules() -> list[tuple[int, str, str, str, float]]:
    """(priority, keyword, pattern, label, confidence) of all rules: those written by hand, then names with versions, then names alone. Patterns apply to words
    with one blank before and behind each; a version may be written with or without its last zero, or with a v. Each match has a
    word that starts with the keyword."""
    out = [(keyword, pattern, label, confidence) for label, confidence, keyword, pattern in RULES]
    for before, versioned, confidence in FORMS:
        for label, names, versions in FAMILIES:
            for name in names:
                keyword = "spdx" if before.startswith("spdx") else _keyword(name)
                if not versioned:
                    out.append((keyword, f"{before}{name}", label, confidence))
                    continue
                for version in versions:
                    first, last = version.split()
                    if last == "clause":
                        out.append(("spdx" if keyword == "spdx" else "bsd", f"{before}(?:bsd {version}(?: licen[cs]e)?|{version} bsd(?: licen[cs]e)?)", f"{label}-{first}-clause", confidence))
                    else:
                        out.append((keyword, f"{before}{name}(?: version)? v?{first}{'(?: 0)?' if last == '0' else ' ' + last}(?: (?:or|and) (?:any )?later(?: version)?)?", f"{label}-{first}.{last}", confidence))
    # A pattern of several alternatives needs brackets between the blanks around it.
    return [(i, keyword, f"(?<= )(?:{pattern})(?= )", label, confidence) for i, (keyword, pattern, label, confidence) in enumerate(dict.fromkeys(out))]


def _hits(words: Column, table: Column) -> Column:
    """array<struct<first, last, rule, label, confidence>>: the words where the rules of the table match, last (excluded) as a negative number so
    that sorting puts longer ones first.

    A rule's matches get a mark before and behind them, and the marks' words are their places: one pass over the words, however many matches."""
    opened, closed = F.lit("\x01"), F.lit("\x02")

    def marked(parts: Column, mark: Column, test, shift: int) -> Column:
        return F.filter(F.transform(parts, lambda w, i: F.when(test(w, mark), i + shift).otherwise(-1)), lambda i: i >= 0)

    def matches(rule: Column) -> Column:
        parts = F.split(F.trim(F.regexp_replace(words, rule.pattern, F.lit("\x01$0\x02"))), " ")
        spans = F.arrays_zip(marked(parts, opened, F.startswith, 0).alias("a"), marked(parts, closed, F.endswith, 1).alias("z"))
        return F.transform(spans, lambda x: F.struct(x["a"].alias("first"), (-x["z"]).alias("last"), rule.rule.alias("rule"), rule.label.alias("label"), rule.confidence.alias("confidence")))

    near = F.flatten(F.transform(F.filter(table, lambda k: F.contains(words, k.keyword)), lambda k: k.rules))
    return F.flatten(F.transform(F.filter(near, lambda r: F.rlike(words, r.pattern)), matches))


def scan(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score) of every whole text.

    Words are lower-cased in A-Z. Base: all places where the words of a BASE phrase stand one after the other. Texts with a keyword go
    through the rules; of their hits, one inside another (or at the same place, of lower priority) is
    suppressed. labels are those of the base and of the remaining hits, score is the highest confidence among them (0.6
    for a base phrase), 0 without any. A null or empty text has no words; ids that are null or repeated are kept, other columns left out; all is
    narrow, nothing is exchanged, and an empty table gives an empty result.
    """
    ruled = rules()
    keywords = sorted({k for _, k, *_ in ruled})
    told = [{"keyword": f" {w}", "rules": [{"rule": i, "pattern": p, "label": x, "confidence": c} for i, k, p, x, c in ruled if k == w]} for w in keywords]
    table = F.from_json(F.lit(json.dumps(told)), "array<struct<keyword string, rules array<struct<rule int, pattern string, label string, confidence double>>>>")
    docs = df.select(F.col(id_col).alias("doc_id"), F.trim(F.regexp_replace(F.coalesce(F.col(text_col), F.lit("")), SEPARATORS, " ")).alias("plain"))
    n_words = F.when(F.col("plain") == "", 0).otherwise(F.length("plain") - F.length(F.replace("plain", F.lit(" "), F.lit(""))) + 1).cast("bigint")
    gate = F.col("plain").rlike(r"(?i)(?<![^ ])(?:" + "|".join(sorted({*keywords, *(p.split()[0] for p in BASE)})) + ")")
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
    docs = docs.select("doc_id", n_words.alias("n_words"), F.when(gate, F.concat(F.lit(" "), F.translate("plain", upper, lower), F.lit(" "))).alias("words"))
    base = "(?<= )(?:" + "|".join(BASE) + ")(?= )"
    blanks = lambda x: F.length(x) - F.length(F.replace(x, F.lit(" "), F.lit("")))
    words = F.col("words")
    some = words.isNotNull() & words.rlike(base)
    first = blanks(F.element_at(F.split(words, base, 2), 1)) - 1
    last = blanks(F.regexp_extract(words, "(?s)^(.*)" + base, 1)) - 1
    base_labels = F.array_compact(F.array(*[F.when(F.contains(words, F.lit(f" {p} ")), F.lit(x)) for p, x in BASE.items()]))
    start = F.struct(F.lit(0).cast("int").alias("end"), F.lit([]).cast("array<string>").alias("labels"), F.lit(0.0).alias("score"))

    def keep(acc: Column, hit: Column) -> Column:
        inside = -hit.last <= acc.end
        return F.struct(F.greatest(acc.end, -hit.last).alias("end"), F.when(inside, acc.labels).otherwise(F.array_union(acc.labels, F.array(hit.label))).alias("labels"), F.when(inside, acc.score).otherwise(F.greatest(acc.score, hit.confidence)).alias("score"))

    kept = F.when(words.isNotNull(), F.aggregate(F.sort_array(_hits(words, table)), start, keep))
    out = docs.select("doc_id", "n_words", F.when(some, F.regexp_count(words, F.lit(base))).otherwise(0).cast("bigint").alias("n_base"), F.when(some, first).cast("bigint").alias("first_word"), F.when(some, last).cast("bigint").alias("last_word"), F.when(some, base_labels).otherwise(F.lit([]).cast("array<string>")).alias("base"), kept.alias("kept"))
    labels = F.array_sort(F.array_union("base", F.coalesce("kept.labels", F.lit([]).cast("array<string>"))))
    score = F.greatest(F.coalesce("kept.score", F.lit(0.0)), F.when(F.size("base") > 0, 0.6).otherwise(0.0))
    return out.select("doc_id", "n_words", "n_base", "first_word", "last_word", F.array_join(F.array_sort("base"), ",").alias("base_labels"), F.array_join(labels, ",").alias("labels"), score.alias("score"))
