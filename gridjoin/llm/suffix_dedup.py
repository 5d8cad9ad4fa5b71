"""Removal of long repeated byte strings, by suffix sorting of what can repeat.

A text's windows are its strings of `length` bytes. Each window names one of its GRAM-byte strings, the one
of least hash (the last of several), as its owner. Equal windows have equal owners, so:

1. count the owners of all texts (one short row for about 170 bytes); windows whose owner is seen once are unique;
2. for the rest, windows with the same owner and place are a stretch; stretches of an owner that are all equal repeat as a whole;
3. other distinct stretches meet by owner, at most CROWD of them, are sorted by a difference-cover suffix array, and neighbours
   in it are compared byte by byte;
4. of an owner with more, the windows are counted one by one by their hashes, with partial sums before the exchange, so no task
   holds an unbounded group and nothing is left out.

Passages of so many words are found along with the bytes where asked for: a text's words are hashed, windows and owners are runs of
words, and all that is not alike in step 2 goes through step 4.

Step 2 takes stretches as equal if two independent hashes of 64 bits are: the polynomial one of the owner and XXH3 of the whole
stretch; step 4 if owner and window have equal polynomial hashes. Nothing else rests on hashes.
suffix_exchange.py has the same sort over a whole table, with an exchange for each step, and its cost.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import AtomicType

from gridjoin.llm.common import fresh, slices
from gridjoin.llm.suffixes import repeated_starts
from gridjoin.runtime import settle

LENGTH, GRAM = 400, 64
#: Owners of runs of words have so many of them.
WORD_GRAM = 8
_WORD = re.compile(rb"[^\x20\x09-\x0D]+")
#: Windows that one block of a text has at most, while owners are looked for; a chunk is some texts of about so many bytes.
BLOCK = 1 << 20
#: Bytes that are suffix-sorted together, and stretches of one owner beyond which its windows are counted one by one.
SORTED_BYTES, CROWD = 1 << 20, 2048
_MASK = np.uint64((1 << 22) - 1)


class _Hashes:
    """Hashes of any substring of a chunk, from prefix sums of a polynomial modulo 2 ** 64."""

    BASE = 0x9E3779B97F4A7C15
    ready = None

    def __init__(self, chunk: np.ndarray):
        if _Hashes.ready is None or len(_Hashes.ready[1]) <= len(chunk):
            n = max(len(chunk) + 1, 3 * BLOCK)
            inverse = pow(self.BASE, -1, 1 << 64)
            up, down = np.full(n, self.BASE, np.uint64), np.full(n, inverse, np.uint64)
            up[0] = down[0] = 1
            _Hashes.ready = np.random.default_rng(11).integers(1, 1 << 63, 256, np.uint64) * np.uint64(2) + np.uint64(1), np.cumprod(up), np.cumprod(down)
        table, up, self.down = _Hashes.ready
        self.sums = np.zeros(len(chunk) + 1, np.uint64)
        np.cumsum((chunk if chunk.dtype == np.uint64 else table[chunk]) * up[: len(chunk)], out=self.sums[1:])

    def of(self, start, end):
        h = (self.sums[end] - self.sums[start]) * self.down[start]
        h ^= h >> np.uint64(32)
        h *= np.uint64(0xD6E8FEB86659FD93)
        return h ^ (h >> np.uint64(29))

    def grams(self, size: int) -> np.ndarray:
        n = len(self.sums) - size
        return self.of(slice(0, n), slice(size, n + size))


def _sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    span = 1
    low = x
    while span * 2 <= width:
        low = np.minimum(low[:-span], low[span:])
        span *= 2
    return np.minimum(low[: len(x) - width + 1], low[width - span :]) if span < width else low


def stretches(data: np.ndarray, parts: list[tuple[int, int]], length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """Of windows that start in parts of a chunk (start, number of windows): part, first window, number of windows, hash of the owner, hash of the stretch."""
    hashes = _Hashes(data)
    keys = hashes.grams(gram)
    keys &= ~_MASK
    keys |= _MASK - np.arange(len(keys), dtype=np.uint64)
    low = _sliding_min(keys, length - gram + 1)
    starts = np.concatenate([np.arange(a, a + m) for a, m in parts])
    part = np.repeat(np.arange(len(parts)), [m for _, m in parts])
    owner = (_MASK - (low[starts] & _MASK)).astype(np.int64)
    first = np.flatnonzero(np.r_[True, (owner[1:] != owner[:-1]) | (part[1:] != part[:-1])])
    windows = np.diff(np.r_[first, len(starts)])
    begin, own = starts[first], owner[first]
    raw, unit = memoryview(np.ascontiguousarray(data)).cast("B"), data.itemsize
    ends = (begin + windows + length - 1) * unit
    whole = np.fromiter((xxhash.xxh3_64_intdigest(raw[a:b]) for a, b in zip((begin * unit).tolist(), ends.tolist())), np.uint64, len(begin))
    return part[first], begin, windows, hashes.of(own, own + gram), whole


def _chunks(sizes: np.ndarray, length: int = LENGTH) -> Iterator[list[tuple[int, int, int]]]:
    """(text, first byte, windows) of blocks, in lists of about two million bytes."""
    held, total = [], 0
    for k in np.flatnonzero(sizes >= length).tolist():
        windows = int(sizes[k]) - length + 1
        for a in range(0, windows, BLOCK):
            m = min(BLOCK, windows - a)
            held.append((k, a, m))
            total += m + length - 1
            if total >= BLOCK:
                yield held
                held, total = [], 0
    if held:
        yield held


def _binary(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    column = column.cast(pa.large_binary())
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    return np.frombuffer(column.buffers()[2] or b"", np.uint8), offsets


def _word_hashes(text: bytes) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh3_64_intdigest, text.split()), np.uint64)


def _owned(data: np.ndarray, offsets: np.ndarray, who: list[np.ndarray], length: int, gram: int) -> Iterator[list[np.ndarray]]:
    for blocks in _chunks(np.diff(offsets), length):
        lengths = [m + length - 1 for _, _, m in blocks]
        chunk = np.concatenate([data[offsets[k] + a : offsets[k] + a + n] for (k, a, _), n in zip(blocks, lengths)])
        at = np.concatenate([[0], np.cumsum(lengths)[:-1]])
        part, begin, windows, owner, stretch = stretches(chunk, [(int(s), m) for s, (_, _, m) in zip(at, blocks)], length, gram)
        text = np.array([k for k, _, _ in blocks])[part]
        start = begin - at[part] + np.array([a for _, a, _ in blocks])[part]
        yield [owner.view(np.int64), stretch.view(np.int64), *(w[text] for w in who), start.astype(np.int32), windows.astype(np.int32)]


_OWNED = "owner bigint, stretch bigint, d bigint, k bigint, nb int, start int, windows int"


def _owners(words: int | None, length: int):
    """Texts -> _OWNED rows of bytes, and behind them `worded`: with words, rows of runs of words too."""
    names = [x.split()[0] for x in _OWNED.split(", ")] + ["worded"]

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            data, offsets = _binary(batch.column("text"))
            who = [batch.column(c).to_numpy() for c in ("d", "k", "nb")]
            for columns in _owned(data, offsets, who, length, min(GRAM, length)):
                yield pa.RecordBatch.from_arrays([*map(pa.array, columns), pa.array(np.zeros(len(columns[0]), bool))], names)
            if words:
                hashed = [_word_hashes(data[a:b].tobytes()) for a, b in zip(offsets, offsets[1:])]
                ends = np.concatenate([[0], np.cumsum([len(x) for x in hashed])]).astype(np.int64)
                for columns in _owned(np.concatenate(hashed) if hashed else np.empty(0, np.uint64), ends, who, words, min(WORD_GRAM, words)):
                    yield pa.RecordBatch.from_arrays([*map(pa.array, columns), pa.array(np.ones(len(columns[0]), bool))], names)

    return work


_PIECE = "owner bigint, stretch bigint, many boolean, windows int, bytes binary, grams array<bigint>"
_FOUND = "owner bigint, stretch bigint, first int, last int"


def _cut_requests(words: int | None, length: int):
    """Texts with what is asked of them -> _PIECE rows: bytes of a stretch or, for runs of words and crowds, the hashes of its windows."""
    names = [x.split()[0] for x in _PIECE.split(", ")]
    kinds = [pa.int64(), pa.int64(), pa.bool_(), pa.int32(), pa.binary(), pa.list_(pa.int64())]

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(it):
            data, offsets = _binary(batch.column("text"))
            rows: list[list] = [[] for _ in names]
            for k, asked in enumerate(batch.column("asked").to_pylist()):
                text = data[offsets[k] : offsets[k + 1]]
                worded = _word_hashes(text.tobytes()) if words and any(x["worded"] for x in asked) else None
                for x in asked:
                    a, n = x["start"], x["windows"]
                    if x["worded"]:
                        piece = None, _Hashes(worded[a : a + n + words - 1]).grams(words).view(np.int64)
                    elif x["crowd"]:
                        piece = None, _Hashes(text[a : a + n + length - 1]).grams(length).view(np.int64)
                    else:
                        piece = text[a : a + n + length - 1].tobytes(), None
                    for column, value in zip(rows, (x["owner"], x["stretch"], x["n"] > 1, n, *piece)):
                        column.append(value)
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, kinds)], names)

    return work


def _counted(pieces: DataFrame) -> DataFrame:
    """_FOUND rows of pieces that are hashes of windows: those that are there more than once under their owner, neighbours among them as one."""
    every = pieces.select("owner", "stretch", "many", F.posexplode("grams").alias("first", "gram"))
    again = settle(every.groupBy("owner", "gram").agg(F.count("*").alias("n"), F.bool_or("many").alias("m")).where("n > 1 or m").select("owner", "gram"), "grams")
    turn = F.row_number().over(Window.partitionBy("owner", "stretch").orderBy("first"))
    hits = every.join(again, ["owner", "gram"]).select("owner", "stretch", "first", (F.col("first") - turn).alias("run"))
    return hits.groupBy("owner", "stretch", "run").agg(F.min("first").alias("first"), (F.max("first") + 1).alias("last")).select("owner", "stretch", "first", "last")


def _promising(pieces: list[tuple], length: int) -> list[tuple]:
    """_PIECE rows, cut down to the windows that may repeat, with the first of them behind: from the first to the last whose hash is there
    again under their owner, or all where the stretch is. Windows that repeat have equal hashes, so none is lost."""
    sizes = np.array([len(x[4]) for x in pieces])
    windows = np.array([x[3] for x in pieces])
    at = np.cumsum(sizes) - sizes
    hashes = _Hashes(np.frombuffer(b"".join(x[4] for x in pieces), np.uint8)).grams(length)
    base = np.cumsum(windows) - windows
    own = np.repeat(np.arange(len(pieces)), windows)
    here = hashes[np.repeat(at - base, windows) + np.arange(windows.sum())]
    owner = np.array([x[0] for x in pieces]).view(np.uint64)
    here = (here ^ owner[own]) * np.uint64(0xD6E8FEB86659FD93)
    order = np.argsort(here)
    equal = here[order[1:]] == here[order[:-1]]
    again = np.zeros(len(here), bool)
    again[order[1:][equal]] = True
    again[order[:-1][equal]] = True
    hits = np.flatnonzero(again)
    first, last = np.full(len(pieces), -1), np.zeros(len(pieces), int)
    first[own[hits[::-1]]] = (hits - base[own[hits]])[::-1]
    last[own[hits]] = hits - base[own[hits]]
    out = []
    for x, a, b in zip(pieces, first.tolist(), last.tolist()):
        if x[2]:
            a, b = 0, x[3] - 1
        if a >= 0:
            out.append((*x[:3], b - a + 1, x[4][a : b + length], a))
    return out


def _compare(length: int):
    """Rows of _PIECE sorted by owner -> _FOUND rows, by suffix sorting the stretches of some owners at a time."""
    names, kinds = [x.split()[0] for x in _FOUND.split(", ")], [pa.int64(), pa.int64(), pa.int32(), pa.int32()]

    def sort(sorting: list[tuple]) -> pa.RecordBatch:
        sorting = _promising(sorting, length)
        if not sorting:
            return pa.RecordBatch.from_arrays([pa.array([], t) for t in kinds], names)
        text = np.frombuffer(b"".join(x[4] for x in sorting), np.uint8)
        at = np.concatenate([[0], np.cumsum([len(x[4]) for x in sorting])[:-1]])
        windows = np.array([x[3] for x in sorting])
        starts = np.zeros(len(text), bool)
        starts[np.repeat(at - np.concatenate([[0], np.cumsum(windows)[:-1]]), windows) + np.arange(windows.sum())] = True
        again = repeated_starts(text, starts, length)
        rows = []
        for x, a in zip(sorting, at):
            edges = np.flatnonzero(np.diff(np.r_[False, again[a : a + x[3]] | x[2], False].astype(np.int8))).tolist()
            rows.extend((x[0], x[1], x[5] + f, x[5] + t) for f, t in zip(edges[::2], edges[1::2]))
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [()] * 4, kinds)], names)

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sorting: list[tuple] = []
        held = 0
        for batch in it:
            for x in zip(*(c.to_pylist() for c in batch.columns)):
                if held > SORTED_BYTES and x[0] != sorting[-1][0]:
                    yield sort(sorting)
                    sorting, held = [], 0
                sorting.append(x)
                held += len(x[4])
        if sorting:
            yield sort(sorting)

    return work


def _keyed(df: DataFrame, text_col: str) -> DataFrame:
    """d: a hash of the row's plain columns, so that of rows with equal texts one, or a few equal ones, are asked for the text."""
    plain = [F.col(f"`{f.name}`") for f in df.schema if f.name != text_col and isinstance(f.dataType, AtomicType)]
    text = F.coalesce(F.col(text_col), F.lit(""))
    return df.select(F.xxhash64(F.lit(0), *plain).alias("d"), F.xxhash64(text).alias("k"), F.octet_length(text).alias("nb"), text.alias("text"))


def repeated_spans(df: DataFrame, text_col: str = "text", words: int | None = None, length: int = LENGTH) -> DataFrame:
    """(k, nb, spans): for each text with a repeated string, by hash and byte length, the ranges that are covered.

    spans is an array of (first, last, worded) with last excluded; ranges may overlap. They count bytes, or words where `worded`: with
    words, runs of so many words that stand anywhere else are found too, whatever their bytes and the white space between.
    Equal texts share one row, so a group of copies is one row here however large it is. An empty table gives an empty result.
    """
    if length < 2 or words is not None and words < 2:
        raise ValueError("strings of two bytes or words at least")
    long = _keyed(df, text_col).where(F.col("nb") >= (min(length, 2 * words - 1) if words else length))
    owners = settle(long.mapInArrow(_owners(words, length), _OWNED + ", worded boolean"), "owned")
    seen = owners.groupBy("owner").agg(F.count("*").alias("n"), F.min("stretch").alias("a"), F.max("stretch").alias("b")).where("n > 1")
    seen = settle(seen.select("owner", F.expr("a = b").alias("alike"), (F.col("n") > CROWD).alias("crowd")), "seen")
    again = settle(owners.join(seen, "owner"), "owners")
    whole = again.where("alike").select("k", "nb", "worded", F.col("start").alias("first"), F.expr("start + windows").alias("last"))

    apart = again.where("not alike")
    distinct = apart.groupBy("owner", "stretch").agg(F.count("*").alias("n"), F.min(F.struct("d", "k", "nb", "start")).alias("r"), F.min("windows").alias("windows"), F.bool_or("worded").alias("worded"), F.bool_or("crowd").alias("crowd"))
    asked = distinct.groupBy("r.d", "r.k", "r.nb").agg(F.collect_list(F.struct("owner", "stretch", "n", "r.start", "windows", "worded", "crowd")).alias("asked"))
    pieces = settle(long.join(asked, ["d", "k", "nb"]).select("text", "asked").mapInArrow(_cut_requests(words, length), _PIECE), "pieces")
    sorted_ = pieces.where("bytes is not null").repartition("owner").sortWithinPartitions("owner").mapInArrow(_compare(length), _FOUND)
    found = settle(sorted_.unionAll(_counted(pieces.where("grams is not null"))), "found")
    some = apart.join(found, ["owner", "stretch"]).select("k", "nb", "worded", (F.col("start") + F.col("first")).alias("first"), (F.col("start") + F.col("last")).alias("last"))
    spans = whole.unionAll(some).distinct()
    reach = F.when(F.col("worded"), (words or 1) - 1).otherwise(length - 1)
    return spans.groupBy("k", "nb").agg(F.collect_list(F.struct("first", (F.col("last") + reach).alias("last"), "worded")).alias("spans"))


def in_bytes(text: bytes, spans: list[dict] | None) -> list[dict] | None:
    """The spans with those that count words as ranges of bytes."""
    if not any(x["worded"] for x in spans or ()):
        return spans
    ends = [m.span() for m in _WORD.finditer(text)]
    return [{"first": ends[x["first"]][0], "last": ends[x["last"] - 1][1]} if x["worded"] else x for x in spans]


def merge_spans(spans: list[dict] | None) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted((x["first"], x["last"]) for x in spans or ()):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def _with_spans(df: DataFrame, text_col: str, columns: list, words: int | None, length: int) -> DataFrame:
    """The columns, and the array of spans of each row's text behind them."""
    spans = settle(repeated_spans(df, text_col, words, length), "spans")
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = df.select(F.struct(*columns).alias("row"), F.xxhash64(text).alias("k"), F.octet_length(text).alias("nb"))
    return rows.join(spans, ["k", "nb"], "left").select("row.*", F.col("spans").alias(fresh(df, "spans")[0]))


def removal_report(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int | None = None, length: int = LENGTH) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) of each row of df; with words also n_passages, passage_words.

    Removed is each byte covered by a string of `length` bytes that also starts anywhere else in the table; rows with equal ids or equal
    texts are different places. n_passages and passage_words report, beside what is removed, the maximal runs of words, and the words
    in them, that are covered by runs of `words` words standing anywhere else. Null texts are empty, shorter texts lose nothing, null ids are kept; an empty table gives an
    empty result.
    """
    joined = _with_spans(df, text_col, [F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")], words, length)
    counts = ["n_bytes", "n_removed", "n_spans", *(["n_passages", "passage_words"] if words else [])]
    out = [*counts[:3], "kept_sha256", *counts[3:]]

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(it):
            columns: dict[str, list] = {c: [] for c in out}
            for text, spans in zip(batch.column("text").cast(pa.binary()).to_pylist(), batch.column(batch.num_columns - 1).to_pylist()):
                runs, worded = (merge_spans([x for x in spans or () if x["worded"] == kind]) for kind in (False, True))
                values = len(text), sum(b - a for a, b in runs), len(runs), len(worded), sum(b - a for a, b in worded)
                for c, x in (*zip(counts, values), ("kept_sha256", hashlib.sha256(_without(text, runs)).hexdigest())):
                    columns[c].append(x)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(columns[c], pa.string() if c == "kept_sha256" else pa.int64()) for c in out)], ["doc_id", *out])

    kinds = ", ".join(f"{c} {'string' if c == 'kept_sha256' else 'bigint'}" for c in out)
    return joined.mapInArrow(work, f"doc_id {joined.schema['doc_id'].dataType.simpleString()}, {kinds}")


def _without(text: bytes, runs: list[tuple[int, int]]) -> bytes:
    ends = [0, *(b for _, b in runs)]
    return b"".join(text[a:b] for a, b in zip(ends, [*(a for a, _ in runs), len(text)]))


def remove_repeats(df: DataFrame, text_col: str = "text", words: int | None = None, length: int = LENGTH) -> DataFrame:
    """df with the repeated strings of `length` bytes, and of so many words where given, taken out of its texts; a character of which a byte
    goes is left out as a whole. All places go, the first one too. Null texts stay null, texts that lose all stay as empty ones, other columns are
    kept whatever their names, rows with equal texts lose all of them; an empty table stays empty."""
    names = df.columns
    joined = _with_spans(df, text_col, [F.col(f"`{c}`") for c in names], words, length)
    at = names.index(text_col)

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(it):
            columns = batch.columns[: len(names)]
            spans = batch.column(batch.num_columns - 1).to_pylist()
            if any(spans):
                texts = columns[at].cast(pa.binary()).to_pylist()
                for k, x in enumerate(spans):
                    if x and texts[k] is not None:
                        texts[k] = _without(texts[k], merge_spans(in_bytes(texts[k], x))).decode("utf-8", "ignore").encode()
                columns[at] = pa.array(texts, pa.binary()).cast(pa.string())
            yield pa.RecordBatch.from_arrays(columns, names)

    return joined.mapInArrow(work, df.schema)
