"""SimHash fingerprints, and near-duplicate groups by pigeonring candidate filtering.

The 64 bits of a fingerprint are cut into SEGMENTS = 5 segments on a ring. If two fingerprints
differ in at most RADIUS = 2 bits, then from some segment on every chain of l consecutive segments
differs in at most l * 2 / 5 bits: none in the first two, at most one in the first three and
four. The first two segments (25 or 26 bits) are the key of an exchange; the longer chains prune
what meets there before all 64 bits are compared.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridjoin.llm.common import keyed_texts, text_bytes
from gridjoin.mining.components import connect
from gridjoin.runtime import settle

RADIUS = 2
WIDTHS = (13, 13, 13, 13, 12)
OFFSETS = (0, 13, 26, 39, 52)
#: Fingerprints under one key that are compared with each other; beyond, all of that key go by way of shared one-bit neighbours, which is as exact.
BUCKET = 4096
_LANES = np.array([sum(((b >> i) & 1) << (8 * i) for i in range(8)) for b in range(256)], np.uint64)


def fingerprint(text: bytes, shingle: int = 3, seed: int = 42) -> int:
    """Unsigned 64-bit SimHash of a UTF-8 text: A-Z lower-cased, words between ASCII white space,
    shingles of so many words with repeats, XXH64 of each; a bit is 1 if more than half the hashes have it.
    With fewer words the whole sequence is one shingle; without words it is 0."""
    words = text.lower().split()
    if not words:
        return 0
    if len(words) <= shingle:
        return xxhash.xxh64_intdigest(b" ".join(words), seed)
    n = len(words) - shingle + 1
    grams = map(b" ".join, zip(*(words[i:] for i in range(shingle))))
    return int(majority(np.fromiter(map(xxhash.xxh64_intdigest, grams, repeat(seed)), np.uint64, n).reshape(n, 1))[0])


def majority(hashes: np.ndarray) -> np.ndarray:
    """Of n rows of k hashes the k words whose bits are set in over half of the rows."""
    n, k = hashes.shape
    lanes = _LANES[np.ascontiguousarray(hashes).view(np.uint8).reshape(n, 8 * k)]
    sums = np.add.reduceat(lanes, np.arange(0, n, 255), axis=0)
    counts = sums.view(np.uint8).reshape(len(sums), 64 * k).sum(axis=0, dtype=np.int64)
    return np.packbits(counts * 2 > n, bitorder="little").view(np.uint64)


def ring_holds(apart: list[Column], radius: int) -> Column:
    """Pigeonring test of two fingerprints by the bits in which their segments differ: from some segment on, each chain of l of m segments differs in
    at most l * radius / m bits; the longest chain is the whole fingerprint. Whatever lies within the radius passes."""
    m, starts = len(apart), F.lit(False)
    for i in range(m):
        chains, total = F.lit(True), F.lit(0)
        for length in range(1, m + 1):
            total = total + apart[(i + length - 1) % m]
            chains = chains & (total * m <= length * radius)
        starts = starts | chains
    return starts


def ring_near(apart: np.ndarray, radius: int) -> np.ndarray:
    """The same for rows of an array: longer chains are looked at only where a shorter one has stayed within its budget."""
    n, m = apart.shape
    out, rows = np.zeros(n, bool), np.arange(n)
    total, alive = apart.copy(), np.ones((n, m), bool)
    for length in range(1, m + 1):
        alive &= total * m <= length * radius
        some = alive.any(axis=1)
        rows, total, alive, apart = rows[some], total[some], alive[some], apart[some]
        total += np.roll(apart, -length, axis=1)
    out[rows] = True
    return out


def simhash(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3, seed: int = 42) -> DataFrame:
    """(doc_id, fp): the fingerprint of every whole text as a signed long; null texts count as empty."""

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            fps = np.fromiter((fingerprint(t, shingle, seed) for t in text_bytes(batch)), np.uint64, batch.num_rows)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(fps.view(np.int64))], ["doc_id", "fp"])

    docs = keyed_texts(df, id_col, text_col)
    return docs.mapInArrow(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, fp bigint")


def _chains_hold(x: np.ndarray, start: np.ndarray) -> np.ndarray:
    """Of differences under one key: do the chains from `start` on stay within budget, and all bits within the radius?"""
    offsets, widths = np.array(OFFSETS, np.uint64), np.array(WIDTHS, np.uint64)
    off, one = offsets[start], np.uint64(1)
    ring = (x >> off) | np.where(off > 0, x << ((np.uint64(64) - off) & np.uint64(63)), np.uint64(0))
    held = widths[start] + widths[(start + 1) % 5]
    third = held + widths[(start + 2) % 5]
    fourth = third + widths[(start + 3) % 5]
    ok = np.bitwise_count(ring & ((one << third) - one)) <= 3 * RADIUS // 5
    at = np.flatnonzero(ok)
    at = at[np.bitwise_count(ring[at] & ((one << fourth[at]) - one)) <= 4 * RADIUS // 5]
    out = np.zeros(len(x), bool)
    out[at[np.bitwise_count(x[at]) <= RADIUS]] = True
    return out


def _span(key: int, fp: np.ndarray, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges of a spanning forest of the links within one bucket."""
    start, rest, edges = key >> 32, np.arange(len(fp)), ([], [])
    while len(rest) > 1:
        front, rest = [rest[0]], rest[1:]
        while front and len(rest):
            v = front.pop()
            near = _chains_hold(fp[rest] ^ fp[v], np.full(len(rest), start))
            if near.any():
                found = rest[near]
                edges[0].append(np.full(len(found), ids[v]))
                edges[1].append(ids[found])
                front.extend(found)
                rest = rest[~near]
    return (np.concatenate(edges[0]), np.concatenate(edges[1])) if edges[0] else (ids[:0], ids[:0])


def _link(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by key -> edges (id_a, id_b, null), and (id, null, fp) for each row of a bucket that is too full."""
    held, full = [np.empty(0, np.int64), np.empty(0, np.uint64), np.empty(0, np.int64)], None

    def out(a, b, fp=None):
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.nulls(len(a), pa.int64()) if b is None else pa.array(b, pa.int64()), pa.nulls(len(a), pa.int64()) if fp is None else pa.array(fp.view(np.int64))], ["id_a", "id_b", "fp"])

    def groups(key, fp, ids):
        starts = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
        sizes = np.diff(np.r_[starts, len(key)])
        small = np.repeat(sizes <= 16, sizes)
        k, f, i = key[small], fp[small], ids[small]
        for lag in range(1, 16):
            at = np.flatnonzero(k[lag:] == k[:-lag])
            if not len(at):
                break
            at = at[_chains_hold(f[at] ^ f[at + lag], k[at] >> 32)]
            if len(at):
                yield out(i[at], i[at + lag])
        for s, n in zip(starts[sizes > 16], sizes[sizes > 16]):
            a, b = _span(int(key[s]), fp[s : s + n], ids[s : s + n])
            if len(a):
                yield out(a, b)

    for batch in it:
        key, fp, ids = (np.concatenate([h, batch.column(c).to_numpy(zero_copy_only=False).astype(h.dtype) if h.dtype != np.uint64 else batch.column(c).to_numpy(zero_copy_only=False).view(np.uint64)]) for h, c in zip(held, ("key", "fp", "id")))
        if full is not None:
            n = int(np.searchsorted(key, full, "right"))
            if n:
                yield out(ids[:n], None, fp[:n])
            key, fp, ids = key[n:], fp[n:], ids[n:]
        if not len(key):
            held = [key, fp, ids]
            continue
        last = int(np.searchsorted(key, key[-1], "left"))
        if last:
            yield from groups(key[:last], fp[:last], ids[:last])
        held = [key[last:], fp[last:], ids[last:]]
        if len(held[0]) > BUCKET:
            full = key[-1]
            yield out(held[2], None, held[1])
            held = [x[:0] for x in held]
    if len(held[0]):
        yield from groups(*held)


def near_edges(prints: DataFrame) -> DataFrame:
    """(id_a, id_b): enough links to connect whatever lies within RADIUS bits. prints: (fp, id), one row for each fingerprint."""
    keys = []
    for i, off in enumerate(OFFSETS):
        width = WIDTHS[i] + WIDTHS[(i + 1) % 5]
        ring = F.shiftrightunsigned("fp", off)
        if off:
            ring = ring.bitwiseOR(F.shiftleft("fp", 64 - off))
        keys.append(ring.bitwiseAND(F.lit((1 << width) - 1)) + F.lit(i << 32))
    keyed = prints.select(F.explode(F.array(*keys)).alias("key"), "fp", "id")
    found = settle(keyed.repartition("key").sortWithinPartitions("key").mapInArrow(_link, "id_a bigint, id_b bigint, fp bigint"), "links")
    masks = F.array(F.lit(0).cast("bigint"), *[F.lit((1 << i) - (1 << 64) * (i == 63)).cast("bigint") for i in range(64)])
    crowded = found.where("fp is not null").select(F.col("id_a").alias("id"), "fp").distinct()
    mids = crowded.select("id", F.explode(F.transform(masks, lambda m: F.col("fp").bitwiseXOR(m))).alias("mid"))
    hubs = mids.groupBy("mid").agg(F.min("id").alias("hub"), F.count("*").alias("n")).where("n > 1")
    over = mids.join(hubs, "mid").where("id <> hub").select(F.col("hub").alias("id_a"), F.col("id").alias("id_b"))
    return found.where("fp is null").select("id_a", "id_b").unionAll(over)


def near_groups(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3) -> DataFrame:
    """(doc_id, fingerprint, component_id) for every row of df.

    Fingerprints at RADIUS or fewer differing bits are linked, component_id is the least doc_id that can be
    reached. Equal fingerprints are one vertex, so groups of copies never meet pairwise. Null texts and
    texts without words have fingerprint zero and are linked like any other; rows with equal ids are one
    document, and share its component; a null id keeps its row, and its group takes the least
    id that is not null (null where there is none). An empty table gives an empty result.
    """
    hashed = settle(simhash(df, id_col, text_col, shingle), "simhash")
    prints = settle(hashed.groupBy("fp").agg(F.min("doc_id").alias("id")), "prints")
    joined = connect(near_edges(prints.select("fp", F.col("fp").alias("id")))).select(F.col("id").alias("fp"), "component")
    rooted = settle(prints.join(joined, "fp", "left").select("fp", "id", F.coalesce("component", "fp").alias("root")), "rooted")
    groups = rooted.join(rooted.groupBy("root").agg(F.min("id").alias("component_id")), "root").select("fp", "component_id")
    return hashed.join(groups, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_one(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of df without near copies: of each group the row of least id stays, one of them where rows share
    that id. Rows with a null id belong to no group and stay."""
    groups = near_groups(df, id_col, text_col).where("doc_id = component_id")
    stay = settle(groups.groupBy(F.col("doc_id").alias(id_col)).agg(F.count("*").alias("n")), "stay")
    kept = df.join(stay.select(id_col), id_col, "left_semi")
    if not stay.where("n > 1").isEmpty():
        kept = kept.dropDuplicates([id_col])
    return kept.unionByName(df.where(F.col(id_col).isNull())).select(df.columns)
