"""Quality rules: word statistics of each document, and lines that many documents of a host share."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridjoin.llm.common import fresh, slices, text_bytes
from gridjoin.llm.near_copies import hash_of, text_groups
from gridjoin.runtime import settle

#: A line is too frequent on a host if more documents than both of these have it: a number, and a share of the host's documents.
LINE_DOCS, LINE_SHARE = 10, 0.01
#: A document is depleted if fewer of its words, or a smaller share of them, are left without such lines.
LEFT_WORDS, LEFT_SHARE = 50, 0.5
_DIGITS = bytes.maketrans(b"0123456789", b"0000000000")
_SYMBOLS = b"#*$%&|<>"
_CONTINUED = bytes(range(0x80, 0xC0))


def normal_line(line: bytes) -> bytes:
    """Words of a line, ASCII letters in lower case and digits as 0, with one blank between them."""
    return b" ".join(line.lower().translate(_DIGITS).split())


def _line_hash(line: bytes) -> int:
    return xxhash.xxh3_64_intdigest(line) - (1 << 63)


def word_statistics(text: bytes) -> tuple[int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of one UTF-8 text; words stand between ASCII white space."""
    words = text.split()
    chars = len((b"".join(words)).translate(None, _CONTINUED))
    symbols = len(text) - len(text.translate(None, _SYMBOLS))
    lines = [x for x in text.split(b"\n") if x and not x.isspace()]
    again = len(lines) - len(set(lines))
    n, repeated = len(words), 0
    if n > 3:
        windows = list(zip(words, words[1:], words[2:]))
        if len(set(windows)) < len(windows):
            times, end = Counter(windows), 0
            for i, w in enumerate(windows):
                if times[w] > 1:
                    repeated += i + 3 - max(i, end)
                    end = i + 3
    return n, chars, symbols, again, repeated


def _key(id_col: str, text_col: str, host_col: str) -> Column:
    """With the id, what tells rows apart: rows that share both are equal in all that is rated."""
    return F.xxhash64(id_col, F.coalesce(F.col(host_col).cast("string"), F.lit("")), F.coalesce(F.col(text_col), F.lit("")))


def _measured(df: DataFrame, id_col: str, text_col: str, host_col: str) -> DataFrame:
    """One row a document with its statistics, the hashes of its distinct normalised lines, and the words that each line accounts for."""
    schema = "row_id bigint, key bigint, h bigint, doc_id {}, host string, n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint, lines array<bigint>, line_words array<int>"

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(it):
            stats, lines, words = [], [], []
            for text in text_bytes(batch):
                stats.append(word_statistics(text))
                found: Counter = Counter()
                for x in text.split(b"\n"):
                    if line := normal_line(x):
                        found[_line_hash(line)] += line.count(b" ") + 1
                lines.append(list(found))
                words.append(list(found.values()))
            columns = np.array(stats, np.int64).reshape(-1, 5).T
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("row_id", "key", "h", "doc_id", "host")), *map(pa.array, columns), pa.array(lines, pa.list_(pa.int64())), pa.array(words, pa.list_(pa.int32()))], ["row_id", "key", "h", "doc_id", "host", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "lines", "line_words"])

    docs = df.select(F.monotonically_increasing_id().alias("row_id"), _key(id_col, text_col, host_col).alias("key"), hash_of(text_col).alias("h"), F.col(id_col).alias("doc_id"), F.coalesce(F.col(host_col).cast("string"), F.lit("")).alias("host"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    return docs.mapInArrow(work, schema.format(docs.schema["doc_id"].dataType.simpleString()))


def frequent_lines(measured: DataFrame, line_docs: int = LINE_DOCS, line_share: float = LINE_SHARE, copies: DataFrame | None = None) -> DataFrame:
    """(host, line, n_docs) of the lines above both limits. Sums are partial before their exchange, so a line in a third of all documents is one row a task.

    With copies, (h, near) by the hash of a text, rows of one `near` are one document of a host, both for its lines and for its total.
    """
    if copies is None:
        hosts = measured.groupBy("host").agg(F.count("*").alias("host_docs"))
    else:
        measured = measured.join(copies, "h")
        hosts = measured.select("host", "near").distinct().groupBy("host").agg(F.count("*").alias("host_docs"))
    exploded = measured.select("host", *(["near"] if copies is not None else []), F.explode("lines").alias("line"))
    lines = exploded.groupBy("host", "line").agg(F.count("*").alias("n_docs")).where(F.col("n_docs") > line_docs)
    if copies is not None:
        many = settle(lines.select("host", "line"), "many")
        apart = exploded.join(many, ["host", "line"]).distinct()
        lines = apart.groupBy("host", "line").agg(F.count("*").alias("n_docs")).where(F.col("n_docs") > line_docs)
    return lines.join(hosts, "host").where(F.col("n_docs") > line_share * F.col("host_docs")).select("host", "line", "n_docs")


def rate(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", line_docs: int = LINE_DOCS, line_share: float = LINE_SHARE) -> DataFrame:
    """For each row: doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, words_left.

    base_failed: fewer than 50 words, or more than half of the words in three-word windows that the text repeats.
    Else a document is kept unless it is depleted: without the lines that are too frequent on its host, fewer
    than LEFT_WORDS words or less than LEFT_SHARE of its words are left. A null text has no words and fails; a null
    host is a host of its own; rows with equal ids are rated each for itself; an empty table gives an empty result.
    """
    return _rated(df, id_col, text_col, host_col, line_docs, line_share).drop("row_id", "key", "host", "cut")


def _rated(df, id_col, text_col, host_col, line_docs, line_share, copies=None) -> DataFrame:
    """rate() with the row's key, its host, and `cut`, the frequent lines that it has."""
    measured = settle(_measured(df, id_col, text_col, host_col), "quality")
    frequent = frequent_lines(measured, line_docs, line_share, copies)
    own = measured.select("row_id", "host", F.explode(F.arrays_zip("lines", "line_words")).alias("x")).select("row_id", "host", F.col("x.lines").alias("line"), F.col("x.line_words").alias("w"))
    lost = own.join(settle(frequent, "lines"), ["host", "line"]).groupBy("row_id").agg(F.sum("w").alias("lost"), F.collect_set("line").alias("cut"))
    left = F.col("n_words") - F.coalesce("lost", F.lit(0))
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    rated = measured.drop("lines", "line_words").join(lost, "row_id", "left")
    return rated.select("row_id", "key", "doc_id", "host", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), (~failed & (left >= LEFT_WORDS) & (left >= LEFT_SHARE * F.col("n_words"))).alias("kept"), left.alias("words_left"), "cut")


def clean(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", line_docs: int = LINE_DOCS, line_share: float = LINE_SHARE, copies_once: bool = False) -> DataFrame:
    """The rows of df that rate() keeps, without the lines that are too frequent on their host; other texts stay as they are.

    With copies_once equal and near copies of a text count as one document of their host, so that a large group of them is not
    taken for a frequent line and a later stage can keep one. Rows meet their verdict by id and a hash of id, host and text, so rows that share an id are judged each for itself.
    """
    copies = settle(text_groups(df, text_col), "copies") if copies_once else None
    rated = _rated(df, id_col, text_col, host_col, line_docs, line_share, copies)
    stay = rated.where("kept").select("doc_id", "key", "cut").dropDuplicates(["doc_id", "key"])
    rows = df.select(F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("row"), F.col(id_col).alias("own_id"), _key(id_col, text_col, host_col).alias("key"))
    rows = rows.join(settle(stay, "kept"), "key").where(F.col("own_id").eqNullSafe(F.col("doc_id")))
    names, at = df.columns, df.columns.index(text_col)

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(it):
            columns = list(batch.columns)
            cuts = columns.pop().to_pylist()
            if any(cuts):
                texts = [x or b"" for x in columns[at].cast(pa.binary()).to_pylist()]
                for k, cut in enumerate(cuts):
                    if cut:
                        gone = set(cut)
                        texts[k] = b"\n".join(x for x in texts[k].split(b"\n") if not (line := normal_line(x)) or _line_hash(line) not in gone)
                columns[at] = pa.array(texts, pa.binary()).cast(pa.string())
            yield pa.RecordBatch.from_arrays(columns, names)

    return rows.select("row.*", F.col("cut").alias(fresh(df, "cut")[0])).mapInArrow(work, df.schema)
