"""Sum-of-squares bin packing of tokenised documents into sequences."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.llm.common import keyed_texts
from gridjoin.llm.tokens import open_tokenizer
from gridjoin.runtime import settle

#: Pieces that one packer places; each packer of a larger table leaves a few open sequences of its own.
GROUP = 1 << 17


def sum_of_squares(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset) of each item, none longer than the capacity, in the order given.

    open[g] holds the bins with a gap of g. An item of length s moves a bin from gap g to g - s, or opens a bin of
    gap capacity - s. It goes where the sum over g of len(open[g]) squared becomes least, a full bin counting
    for nothing, and into the smallest such gap on a tie; a bin is opened only if no open one has room, since all items
    are known beforehand and fewest bins are wanted (on given lengths, longest first: 0.1 % over the
    sum of lengths, against 1.8 % if opening a bin competes). An item of length 0 goes to the first bin.
    """
    bins, offsets = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    open_at: list[list[int]] = [[] for _ in range(capacity + 1)]
    twice = np.zeros(capacity + 1, np.int64)  # 2 * len(open[g])
    gain = np.full(capacity + 1, 1 << 40, np.int64)  # what the sum changes by when a bin leaves gap g
    used = 0
    for k, s in enumerate(lengths.tolist()):
        if s == 0:
            used = max(used, 1)
            continue
        g = -1
        if s < capacity:
            cost = gain[s:capacity] + twice[: capacity - s]
            cost[0] = gain[s]
            cost[1:] += 1
            at = int(cost.argmin())
            if cost[at] < 1 << 39:
                g = at + s
        if g < 0:
            b, left, used = used, capacity - s, used + 1
        else:
            b, left = open_at[g].pop(), g - s
            twice[g] -= 2
            gain[g] = 1 - twice[g] if twice[g] else 1 << 40
            offsets[k] = capacity - g
        bins[k] = b
        if left:
            open_at[left].append(b)
            twice[left] += 2
            gain[left] = 1 - twice[left]
    return bins, offsets


def cut(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of n tokens: whole sequences from the end on, the first piece takes the rest."""
    if n <= capacity:
        return [(0, n)]
    first = n % capacity
    return [(0, first)] * bool(first) + [(at, capacity) for at in range(first, n, capacity)]


def token_pieces(df: DataFrame, tokenizer: str, end_id: int, capacity: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, piece, start, length, ids binary of 32-bit little-endian ids) of every document, its end id included."""
    return _pieces(df, tokenizer, end_id, capacity, id_col, text_col, True)


def _pieces(df, tokenizer, end_id, capacity, id_col, text_col, with_ids):
    docs = keyed_texts(df, id_col, text_col)

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = open_tokenizer(tokenizer)
        end = np.array([end_id], "<u4").tobytes()
        for batch in it:
            rows: list[list] = [[], [], [], [], []]
            for k, raw in enumerate(encoder.encode(batch.column(1).to_pylist())):
                ids = np.frombuffer(raw, encoder.dtype).astype("<u4").tobytes() + end
                for piece, (start, length) in enumerate(cut(len(ids) // 4, capacity)):
                    part = ids[4 * start : 4 * (start + length)]
                    for column, x in zip(rows, (k, piece, start, length, part if with_ids else zlib.crc32(part))):
                        column.append(x)
            key = batch.column(0).take(pa.array(rows[0], pa.int64()))
            yield pa.RecordBatch.from_arrays([key, pa.array(rows[1], pa.int32()), pa.array(rows[2], pa.int64()), pa.array(rows[3], pa.int64()), pa.array(rows[4], pa.binary() if with_ids else pa.int64())], ["doc_id", "piece", "start", "length", "ids" if with_ids else "ids_crc32"])

    return docs.mapInArrow(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, piece int, start bigint, length bigint, {'ids binary' if with_ids else 'ids_crc32 bigint'}")


def place(pieces: DataFrame, capacity: int, length_col: str = "length", keys: tuple[str, ...] = ("doc_id", "piece")) -> DataFrame:
    """pieces with sequence_id and offset, by sum-of-squares packing in groups of about GROUP pieces.

    Only the columns of `pieces` move, once. Groups follow a hash of the keys, each is packed longest first by one
    task in bounded memory, and the number of groups grows with the table, so each task's work stays the same.
    """
    groups = max(1, -(-pieces.where(F.col(length_col) < capacity).count() // GROUP))
    dealt = pieces.withColumn("_group", F.pmod(F.xxhash64(*keys), F.lit(groups)).cast("long"))
    dealt = dealt.repartition(groups, "_group").sortWithinPartitions("_group", F.desc(length_col), *keys)
    names = pieces.columns

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []

        def pack() -> Iterator[pa.RecordBatch]:
            for part in pa.Table.from_batches(held).combine_chunks().to_batches() if held else ():
                bins, offsets = sum_of_squares(part.column(length_col).to_numpy(), capacity)
                number = bins + (int(part.column("_group")[0].as_py()) << 32)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.array(number), pa.array(offsets)], [*names, "sequence_id", "offset"])
            held.clear()

        for batch in it:
            group = batch.column("_group").to_numpy()
            ends = np.flatnonzero(np.r_[group[1:] != group[:-1], True]) + 1 if len(group) else []
            start = 0
            for end in ends:
                if held and held[-1].column("_group")[-1].as_py() != group[start]:
                    yield from pack()
                held.append(batch.slice(start, end - start))
                start = end
        yield from pack()

    from pyspark.sql.types import LongType, StructType

    schema = StructType([*pieces.schema.fields]).add("sequence_id", LongType()).add("offset", LongType())
    return dealt.mapInArrow(work, schema)


def pack_documents(df: DataFrame, tokenizer: str, end_id: int = 2, capacity: int = 1024, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset) for every piece of every document.

    Texts are tokenised where they are read, and only lengths travel to the packers. A null or empty text is its
    end id alone; an empty table gives an empty result; rows with equal ids give pieces of their own.
    """
    return place(settle(_pieces(df, tokenizer, end_id, capacity, id_col, text_col, False), "pieces"), capacity)
