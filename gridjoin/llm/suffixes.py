"""Suffix arrays by the difference-cover method, on arrays, for the parts that a distributed sort deals out."""

from __future__ import annotations

import numpy as np


def _keys(columns: list[np.ndarray], tops: list[int]) -> np.ndarray:
    """One integer a row that orders rows as the columns do; tops: what no value exceeds."""
    key, top = columns[0].astype(np.int64), tops[0]
    for column, t in zip(columns[1:], tops[1:]):
        if (top + 1) * (t + 1) >= 1 << 62:
            _, key = np.unique(key, return_inverse=True)
            top = int(key.max(initial=0))
        key, top = key * (t + 1) + column, (top + 1) * (t + 1) - 1
    return key


def suffix_array(symbols: np.ndarray) -> np.ndarray:
    """Start positions of all suffixes in lexicographic order; symbols: integers from 1 on.

    Positions not divisible by 3 are the sample. Its triples are sorted and named; where names repeat, the order of the
    sampled suffixes is that of the suffixes of the string of names. The other suffixes are sorted by their
    first symbol and the rank of the sampled suffix behind it, and are merged by counting for each how many sampled
    ones come before it: those at 1 mod 3 differ after one symbol, those at 2 mod 3 after two.
    """
    n = len(symbols)
    if n < 2:
        return np.arange(n)
    top = int(symbols.max())
    s = np.zeros(n + 4, np.int64)
    s[:n] = symbols
    ones, twos = np.arange(1, n + (n % 3 == 1), 3), np.arange(2, n, 3)
    sample = np.concatenate([ones, twos])
    key = _keys([s[sample], s[sample + 1], s[sample + 2]], [top] * 3)
    order = np.argsort(key, kind="stable")
    new = np.ones(len(sample), bool)
    new[1:] = key[order[1:]] != key[order[:-1]]
    names = np.empty(len(sample), np.int64)
    names[order] = np.cumsum(new)
    if not new.all():
        order = suffix_array(names)
    rank = np.zeros(n + 4, np.int64)
    rank[sample[order]] = np.arange(1, len(sample) + 1)
    sampled = sample[order]
    sampled = sampled[sampled < n]
    rest = np.arange(0, n, 3)
    most = len(sample) + 1
    rest_key = _keys([s[rest], rank[rest + 1]], [top, most])
    by = np.argsort(rest_key, kind="stable")
    rest, rest_key = rest[by], rest_key[by]
    first = sampled[sampled % 3 == 1]
    second = sampled[sampled % 3 == 2]
    before = np.searchsorted(_keys([s[first], rank[first + 1]], [top, most]), rest_key)
    at = np.concatenate([second, rest])
    both = _keys([s[at], s[at + 1], rank[at + 2]], [top, top, most])
    before += np.searchsorted(both[: len(second)], both[len(second) :])
    out = np.empty(n, np.int64)
    place = np.arange(len(rest)) + before
    taken = np.zeros(n, bool)
    taken[place] = True
    out[place] = rest
    out[~taken] = sampled
    return out


def repeated_starts(text: np.ndarray, starts: np.ndarray, length: int) -> np.ndarray:
    """Of the marked starts (a boolean for each byte), those whose next `length` bytes also stand at another marked start.

    Suffixes with an equal prefix of that length are neighbours in the suffix array, so each marked suffix is compared with the marked ones next to it.
    """
    ordered = suffix_array(text.astype(np.int64) + 1)
    ordered = ordered[starts[ordered]]
    a, b, live = ordered[:-1], ordered[1:], np.arange(max(0, len(ordered) - 1))
    padded = np.concatenate([text, np.zeros(8, np.uint8)])
    words = np.ndarray((len(text) + 1,), "<u8", padded, strides=(1,))
    for at in [*range(0, length - 7, 8), *([length - 8] if length % 8 else [])]:
        live = live[words[a[live] + at] == words[b[live] + at]]
    out = np.zeros(len(text), bool)
    out[a[live]] = True
    out[b[live]] = True
    return out
