"""Ids of a tokenizers file for whole texts, with the ids of short pieces kept by each Python worker."""

from __future__ import annotations

import os

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")

import json
import sys
from array import array

import numpy as np
from tokenizers import Tokenizer

from gridjoin.llm.bpe import CACHE, pieces


class PieceEncoder:
    """encode(texts): ids as little-endian unsigned integers of `dtype`, the narrowest that holds the vocabulary.

    For byte-level files, whose words start at a blank, a text is cut where no word can cross (bpe.pieces) and the library
    encodes each new piece once; other texts, other kinds of file, and texts with the string of a special
    token, go to the library whole. Either way the ids are those of the library for the whole text.
    """

    def __init__(self, path: str):
        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_padding()
        self.tokenizer.no_truncation()
        with open(path) as f:
            spec = json.load(f)
        pre = spec.get("pre_tokenizer") or {}
        self.cuttable = pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex", True) and not spec.get("normalizer")
        self.special = [t["content"] for t in spec.get("added_tokens", [])]
        self.dtype = np.dtype("<u2" if max([*self.tokenizer.get_vocab(True).values(), 0]) < 1 << 16 else "<u4")
        feed = self.tokenizer.encode("\n", add_special_tokens=False).ids
        self.feed, self.cuttable = feed[0] if feed else -1, self.cuttable and len(feed) == 1 and sys.byteorder == "little"
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]  # fixed values: bytes that a byte-level file writes as themselves
        hidden = [b for b in range(256) if b not in shown]
        self.chars = {b: 256 + k for k, b in enumerate(hidden)}
        self.cache = self._start()

    def _start(self) -> dict[str, bytes]:
        return {"": b"", "\n": self._ask(["\n"])[0]}

    def _ask(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, self.dtype).tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _ask_pieces(self, new: list[str]) -> list[bytes]:
        """New pieces as the lines of one text: a line feed between two of them is a match, and an id, of its own."""
        out: list[bytes] = []
        for at in range(0, len(new), 20_000):
            some = new[at : at + 20_000]
            ids = np.array(self.tokenizer.encode_batch_fast(["\n".join(some)], add_special_tokens=False)[0].ids, self.dtype)
            ends = np.flatnonzero(ids == self.feed)
            if len(ends) != len(some) - 1:
                out += self._ask(some)
                continue
            raw, w = ids.tobytes(), self.dtype.itemsize
            starts = [0, *((ends + 1) * w).tolist()]
            out += [raw[a:b] for a, b in zip(starts, [*(ends * w).tolist(), len(raw)])]
        return out

    def _ask_words(self, words: list[str]) -> list[bytes]:
        """Words of letters with at most one blank before them are one match each: the library's model takes their bytes directly."""
        model, kind, chars = self.tokenizer.model.tokenize, self.dtype.char, self.chars
        blank = chr(chars[32])
        shown = [w.replace(" ", blank) if w.isascii() else w.encode().decode("latin-1").translate(chars) for w in words]
        return [array(kind, [t.id for t in model(w)]).tobytes() for w in shown]

    def _cut(self, text: str) -> list[str] | None:
        return pieces(text) if self.cuttable and not any(s in text for s in self.special) else None

    def encode(self, texts: list[str]) -> list[bytes]:
        cache, out = self.cache, []
        for at in range(0, len(texts), 500):
            some = texts[at : at + 500]
            cuts = [self._cut(t) for t in some]
            new = list(set().union(*(c for c in cuts if c)).difference(cache))
            tails = [p for p in new if p[-1] in ".," and len(p) > 1 and p[1:-1].isalpha() and (p[0] == " " or p[0].isalpha())]
            heads = set(new).difference(tails).union(p[:-1] for p in tails).difference(cache).union(".,").difference(cache)
            words = [p for p in heads if (p[1:] if p[0] == " " else p).isalpha()]
            cache.update(zip(words, self._ask_words(words)))
            heads = list(heads.difference(words))
            cache.update(zip(heads, self._ask_pieces(heads)))
            for p in tails:
                cache[p] = cache[p[:-1]] + cache[p[-1]]
            out += [self._ask([t])[0] if c is None else b"".join(map(cache.__getitem__, c)) for t, c in zip(some, cuts)]
            if len(cache) > CACHE:
                cache = self.cache = self._start()
        return out


_OPEN: dict[str, PieceEncoder] = {}


def open_tokenizer(path: str) -> PieceEncoder:
    """One for each path and Python worker."""
    if path not in _OPEN:
        _OPEN[path] = PieceEncoder(path)
    return _OPEN[path]
