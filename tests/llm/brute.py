"""Plain versions of the operators' contracts, for small tables."""

import hashlib
import re
from collections import Counter, defaultdict

import xxhash

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def lower(text):
    return re.sub("[A-Z]", lambda m: m[0].lower(), text)


def simhash(text):
    words = WORD.findall(lower(text or ""))
    if not words:
        return 0
    grams = [" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))]
    hashes = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def components(prints):
    """prints: (id, fingerprint) -> least id that each reaches."""
    least = {}
    for i, f in prints:
        least[f] = min(i, least.get(f, i))
    todo, out = set(least), {}
    while todo:
        group, front = set(), [todo.pop()]
        while front:
            f = front.pop()
            group.add(f)
            near = [g for g in todo if (f ^ g).bit_count() <= 2]
            todo.difference_update(near)
            front += near
        low = min(least[f] for f in group)
        out.update(dict.fromkeys(group, low))
    return out


def quality(text):
    text = text or ""
    words, lines = WORD.findall(text), [x for x in text.split("\n") if WORD.search(x)]
    windows = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
    again = {k for i in range(len(words) - 2) if windows[tuple(words[i : i + 3])] > 1 for k in (i, i + 1, i + 2)}
    n = len(words)
    return n, sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(again), n < 50 or 100 * len(again) > 50 * n


def frequent(rows, docs=10, share=0.01):
    """(host, text) -> lines that too many documents of the host have."""
    hosts, lines = Counter(), Counter()
    for host, text in rows:
        hosts[host] += 1
        for x in {normal(x) for x in (text or "").split("\n")} - {""}:
            lines[host, x] += 1
    return {k for k, n in lines.items() if n > docs and n > share * hosts[k[0]]}


def normal(line):
    return " ".join(WORD.findall(re.sub("[0-9]", "0", lower(line))))


def verdict(host, text, bad):
    failed = quality(text)[5]
    lost = sum(len(WORD.findall(x)) for x in (text or "").split("\n") if (host, normal(x)) in bad)
    n = quality(text)[0]
    return not failed and n - lost >= 50 and n - lost >= 0.5 * n


def without_frequent(host, text, bad):
    return "\n".join(x for x in text.split("\n") if (host, normal(x)) not in bad)


def repeats(texts, length=400):
    """Byte runs of each text that strings repeated anywhere cover."""
    seen = defaultdict(list)
    raw = [(t or "").encode() for t in texts]
    for k, b in enumerate(raw):
        for i in range(len(b) - length + 1):
            seen[hashlib.blake2b(b[i : i + length], digest_size=12).digest()].append((k, i))
    covered = [bytearray(len(b)) for b in raw]
    for places in seen.values():
        if len(places) > 1:
            for k, i in places:
                covered[k][i : i + length] = b"\1" * length
    return [[m.span() for m in re.finditer(rb"\x01+", bytes(c))] for c in covered]


PHRASES = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}


def licenses(text):
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(text or ""))
    found = [(i, label) for p, label in PHRASES.items() for q in [p.split()] for i in range(len(words) - len(q) + 1) if words[i : i + len(q)] == q]
    places = [i for i, _ in found]
    return len(words), len(found), min(places, default=None), max(places, default=None), ",".join(sorted({x for _, x in found}))


def passage_runs(texts, n=51):
    """(number, words) of the maximal runs of words in each text that runs of n words standing anywhere else cover."""
    split = [WORD.findall(t or "") for t in texts]
    seen = Counter(tuple(w[i : i + n]) for w in split for i in range(len(w) - n + 1))
    out = []
    for w in split:
        starts = [i for i in range(len(w) - n + 1) if seen[tuple(w[i : i + n])] > 1]
        out.append((sum(i == 0 or a > starts[i - 1] + n for i, a in enumerate(starts)), len({k for a in starts for k in range(a, a + n)})))
    return out
