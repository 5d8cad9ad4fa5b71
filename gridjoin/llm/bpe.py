"""Byte-level BPE encoding and decoding with a segment tree over the pairs of a word."""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from itertools import chain

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from gridjoin.llm.common import batches, keyed_texts

_NONE = 1 << 62
#: Words and pieces of text whose ids a Python worker keeps; the cache starts anew beyond.
CACHE = 1_200_000
#: White space other than blank and line feed: texts with it, or with white space in a row, are split by the pattern alone.
_ODD_ASCII = "\t\r\x0b\x0c\x1c\x1d\x1e\x1f\x01"
_ODD = _ODD_ASCII + "\x85\xa0                　"
_RUNS = ("  ", " \n", "\n ", "\n\n")


# Fixed value: the pattern of byte-level files, for which `pieces` cuts where no match can cross.
CUTTABLE = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def pieces(text: str) -> list[str] | None:
    """The text cut before each blank and around each line feed, where no match of a byte-level pattern
    (words with one blank before them, or runs of white space) can cross a cut; None where one might."""
    if any(r in text for r in _RUNS) or any(c in text for c in (_ODD_ASCII if text.isascii() else _ODD)):
        return None
    return text.replace(" ", "\x01 ").replace("\n", "\x01\n\x01").split("\x01")


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


class SegmentTreeBPE:
    """Encodes and decodes by ranks; a rank is also the id of the merged bytes.

    The leaves of the tree are byte positions; each holds the rank of the pair that starts there,
    joined with the position, so that an inner node's minimum is its leftmost pair of least rank. A merge
    takes the root, joins two neighbours of the list of live positions, and updates three leaves,
    each in logarithmic time: n log n for a word of n bytes, however long.
    """

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.ranks, self.pattern, self.cuttable = ranks, regex.compile(pattern), pattern == CUTTABLE
        self.vocabulary = {i: b for b, i in ranks.items()}
        self.words: dict[str, tuple[int, ...]] = {}
        self.cut: dict[str, tuple[int, ...]] = {}

    def merge(self, word: bytes) -> tuple[int, ...]:
        ranks, n = self.ranks, len(word)
        if (whole := ranks.get(word)) is not None:
            return (whole,)
        if n < 2:
            return tuple(ranks[word[i : i + 1]] for i in range(n))
        size = 1 << (n - 2).bit_length() if n > 2 else 1
        shift = n.bit_length()
        parts = [word[i : i + 1] for i in range(n)]
        tree = [_NONE] * (2 * size)
        for i in range(n - 1):
            if (r := ranks.get(word[i : i + 2])) is not None:
                tree[size + i] = (r << shift) | i
        for k in range(size - 1, 0, -1):
            x, y = tree[2 * k], tree[2 * k + 1]
            tree[k] = x if x < y else y
        following, before, mask = list(range(1, n + 1)), list(range(-1, n - 1)), (1 << shift) - 1

        def put(i: int, value: int) -> None:
            k = size + i
            tree[k] = value
            k >>= 1
            while k:
                x, y = tree[2 * k], tree[2 * k + 1]
                low = x if x < y else y
                if tree[k] == low:
                    break
                tree[k] = low
                k >>= 1

        def pair(i: int) -> int:
            j = following[i]
            r = ranks.get(parts[i] + parts[j]) if j < n else None
            return _NONE if r is None else (r << shift) | i

        while (best := tree[1]) != _NONE:
            i = best & mask
            j = following[i]
            parts[i] += parts[j]
            following[i] = k = following[j]
            if k < n:
                before[k] = i
            if j < n - 1:
                put(j, _NONE)
            put(i, pair(i))
            if (h := before[i]) >= 0:
                put(h, pair(h))
        out, i = [], 0
        while i < n:
            out.append(ranks[parts[i]])
            i = following[i]
        return tuple(out)

    def _word(self, word: str) -> tuple[int, ...]:
        ids = self.words.get(word)
        if ids is None:
            ids = self.merge(word.encode())
            if len(word) < 64:
                if len(self.words) >= CACHE:
                    self.words.clear()
                self.words[word] = ids
        return ids

    def _split(self, text: str) -> tuple[int, ...]:
        found = self.pattern.findall(text)
        return self._word(found[0]) if len(found) == 1 else tuple(chain.from_iterable(map(self._word, found)))

    def encode(self, text: str) -> list[int]:
        cuts = pieces(text) if self.cuttable else None
        if cuts is None:
            return list(chain.from_iterable(map(self._word, self.pattern.findall(text))))
        cut = self.cut
        for p in set(cuts).difference(cut):
            cut[p] = self._split(p) if p else ()
        ids = list(chain.from_iterable(map(cut.__getitem__, cuts)))
        if len(cut) > CACHE:
            cut.clear()
        return ids

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.vocabulary.__getitem__, ids))


_OPEN: dict[tuple[str, str], SegmentTreeBPE] = {}


def open_ranks(path: str, pattern: str) -> SegmentTreeBPE:
    """One for each path, pattern and Python worker."""
    if (path, pattern) not in _OPEN:
        _OPEN[path, pattern] = SegmentTreeBPE(read_ranks(path), pattern)
    return _OPEN[path, pattern]


def encode(df: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, ids array<int>): ids of every whole text; a null or empty text has none."""

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = open_ranks(path, pattern)
        for batch in it:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(map(bpe.encode, batch.column(1).to_pylist()), pa.list_(pa.int32()))], ["doc_id", "ids"])

    docs = keyed_texts(df, id_col, text_col)
    return docs.mapInArrow(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, ids array<int>")


def decode(df: DataFrame, path: str, pattern: str) -> DataFrame:
    """(doc_id, bytes binary) of (doc_id, ids): the bytes that the ids stand for; null ids count as none."""

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = open_ranks(path, pattern)
        for batch in it:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([bpe.decode(x or ()) for x in batch.column(1).to_pylist()], pa.binary())], ["doc_id", "bytes"])

    return df.select("doc_id", "ids").mapInArrow(work, f"doc_id {df.schema['doc_id'].dataType.simpleString()}, bytes binary")


def round_trip(df: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256): each text encoded, and its ids decoded, in one pass
    without an exchange, so that no ids leave the worker. A null text is an empty one; rows with equal ids each give a row."""

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe, schema = open_ranks(path, pattern), pa.schema([("doc_id", kind), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])
        digits = {i: b"%d" % i for i in bpe.vocabulary}

        def rows():
            for batch in it:
                for key, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                    ids = bpe.encode(text)
                    yield key, len(ids), hashlib.sha256(b" ".join(map(digits.__getitem__, ids))).hexdigest(), hashlib.sha256(bpe.decode(ids)).hexdigest()

        return batches(rows(), schema)

    docs = keyed_texts(df, id_col, text_col)
    from pyspark.sql.pandas.types import to_arrow_type

    kind = to_arrow_type(docs.schema["doc_id"].dataType)
    return docs.mapInArrow(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_tokens bigint, ids_sha256 string, decoded_sha256 string")
