"""Near copies: documents whose sets of five-word shingles have a Jaccard similarity of 0.8 or more.

Pairs at that similarity differ in about 10 of 64 SimHash bits: too many for segments of a fingerprint to be selective keys of
an exchange. So the keys come from MinHash: BANDS keys of ROWS minima each; two sets of similarity s miss each other in all of them
with probability (1 - s ** ROWS) ** BANDS, 6e-5 at 0.8 and 3e-7 at 0.85. What hangs together by shared keys is a block. In a block, pairs go
through the pigeonring test of simhash.py on fingerprints of WORDS words, within RADIUS bits (4.6 standard deviations above the mean at
0.8), and what passes is compared by its whole sets, so no link is a guess.

A block of bounded size is one task's work: from one member on, whatever is linked joins the group and is compared with the rest in its turn, so
a group of n close copies costs about n comparisons, and no pair becomes a row. In larger blocks, some hubs of each key a round are compared with
all others of the key, those with most company first, HUBS times as many in the next, until what is left of the key is one group.
"""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import AtomicType

from gridjoin.llm.common import slices, text_bytes
from gridjoin.llm.simhash import majority, ring_holds, ring_near
from gridjoin.mining.components import connect
from gridjoin.runtime import settle

SHINGLE, SIMILARITY = 5, 0.8
BANDS, ROWS = 32, 6
SEGMENTS, WORDS, RADIUS = 4, 16, 208
HUBS = 16
#: Texts, and shingles of them all, that a block may have to be one task's work.
BLOCK_TEXTS, BLOCK_SHINGLES = 4096, 1 << 22
#: Shingles whose hashes are permuted at a time, which bounds the memory for long texts.
_SLICE = 256
_random = np.random.default_rng(5)
_odd = lambda n: _random.integers(1, 1 << 63, n, np.uint64) * np.uint64(2) + np.uint64(1)
_TIMES, _FLIP, _MIX = _odd(BANDS * ROWS).astype(np.uint32), _odd(BANDS * ROWS).astype(np.uint32), _odd(BANDS * ROWS)
_WORD, _SPREAD = _odd(SHINGLE), _odd(WORDS)


def shingles(text: bytes) -> np.ndarray:
    """Sorted distinct hashes of the runs of SHINGLE words, A-Z in lower case; of a shorter text the hash of all its words, none without words."""
    words = text.lower().split()
    if not words:
        return np.empty(0, np.uint64)
    if len(words) < SHINGLE:
        return np.array([xxhash.xxh3_64_intdigest(b" ".join(words))], np.uint64)
    one = np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))
    n = len(words) - SHINGLE + 1
    grams = one[:n] * _WORD[0]
    for i in range(1, SHINGLE):
        grams += one[i : i + n] * _WORD[i]
    return np.unique(_mixed(grams))


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    x = (x ^ (x >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def similarity(a: np.ndarray, b: np.ndarray) -> float:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return both / max(1, len(a) + len(b) - both)


def bands(grams: np.ndarray) -> np.ndarray:
    """The keys of a set, none for an empty one."""
    if not len(grams):
        return np.empty(0, np.int64)
    short = (grams >> np.uint64(32)).astype(np.uint32)
    low = np.full(BANDS * ROWS, np.uint32((1 << 32) - 1))
    for a in range(0, len(grams), _SLICE):
        values = short[None, a : a + _SLICE] ^ _FLIP[:, None]
        values *= _TIMES[:, None]
        np.minimum(low, values.min(axis=1), out=low)
    low ^= low >> np.uint32(15)
    keys = (low.astype(np.uint64) * _MIX).reshape(BANDS, ROWS).sum(axis=1, dtype=np.uint64)
    return (keys ^ (keys >> np.uint64(29))).view(np.int64)


def prints(grams: np.ndarray) -> np.ndarray:
    """SimHash of WORDS words of a set, each word from another mix of the hashes."""
    if not len(grams):
        return np.zeros(WORDS, np.int64)
    parts = [majority(_mixed(grams[:, None] * _SPREAD[k : k + 4])) for k in range(0, WORDS, 4)]
    return np.concatenate(parts).view(np.int64)


def _digest(grams: np.ndarray) -> int:
    return xxhash.xxh3_64_intdigest(grams.tobytes()) - (1 << 63)


def _sketches(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(it):
        sets = [shingles(t) for t in text_bytes(batch)]
        yield pa.RecordBatch.from_arrays([batch.column("h"), batch.column("d"), pa.array(map(_digest, sets), pa.int64()), pa.array([bands(s) for s in sets], pa.list_(pa.int64()))], ["h", "d", "s", "bands"])


def _sets(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(it):
        sets = [shingles(t) for t in text_bytes(batch)]
        kinds = [pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.binary()]
        columns = map(_digest, sets), map(len, sets), [prints(s) for s in sets], [s.tobytes() for s in sets]
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds)], ["s", "n", "fp", "grams"])


def block_links(sets: list[np.ndarray], fps: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges of a spanning forest of the links among some sets, by their places; fps: their fingerprints, one row each."""
    share = Fraction(str(SIMILARITY))
    p, q = share.numerator, share.denominator
    sizes = np.array([len(x) for x in sets])
    _, tokens = np.unique(np.concatenate(sets), return_inverse=True)
    ends = np.cumsum(sizes)
    begin, flag = ends - sizes, np.zeros(int(tokens.max(initial=-1)) + 1, np.int64)
    rest, edges = np.arange(len(sets)), ([], [])
    while len(rest) > 1:
        front, rest = [rest[0]], rest[1:]
        while front and len(rest):
            v = front.pop()
            few, many = np.minimum(sizes[rest], sizes[v]), np.maximum(sizes[rest], sizes[v])
            near = few * q >= many * p
            at = np.flatnonzero(near)
            apart = np.bitwise_count(fps[rest[at]] ^ fps[v]).reshape(len(at), SEGMENTS, WORDS // SEGMENTS).sum(axis=2, dtype=np.int64)
            at = at[ring_near(apart, RADIUS)]
            if not len(at):
                continue
            some = rest[at]
            flag[tokens[begin[v] : ends[v]]] = 1
            starts = np.cumsum(sizes[some]) - sizes[some]
            where = np.repeat(begin[some] - starts, sizes[some]) + np.arange(sizes[some].sum())
            both = np.add.reduceat(flag[tokens[where]], starts)
            flag[tokens[begin[v] : ends[v]]] = 0
            at = at[both * (p + q) >= (sizes[some] + sizes[v]) * p]
            if len(at):
                edges[0].append(np.full(len(at), v))
                edges[1].append(rest[at])
                front.extend(rest[at].tolist())
                rest = np.delete(rest, at)
    return (np.concatenate(edges[0]), np.concatenate(edges[1])) if edges[0] else (rest[:0], rest[:0])


def _in_blocks(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (block, s, fp, grams) sorted by block -> links (a, b) that connect what is linked."""
    block, s, fps, sets = None, [], [], []

    def out():
        a, b = block_links(sets, np.array(fps).view(np.uint64))
        ids = np.array(s)
        return pa.RecordBatch.from_arrays([pa.array(ids[a]), pa.array(ids[b])], ["a", "b"])

    for batch in slices(it):
        for key, one, fp, grams in zip(*(batch.column(c).to_pylist() for c in ("block", "s", "fp", "grams"))):
            if key != block:
                if len(s) > 1:
                    yield out()
                block, s, fps, sets = key, [], [], []
            s.append(one)
            fps.append(fp)
            sets.append(np.frombuffer(grams, np.uint64))
    if len(s) > 1:
        yield out()


def _linked(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(it):
        x, y = ([np.frombuffer(g, np.uint64) for g in batch.column(c).to_pylist()] for c in ("x", "y"))
        near = pa.array([similarity(p, q) >= SIMILARITY for p, q in zip(x, y)], pa.bool_())
        yield pa.RecordBatch.from_arrays([batch.column("a"), batch.column("b")], ["a", "b"]).filter(near)


def hash_of(text_col: str):
    return F.xxhash64(F.coalesce(F.col(text_col), F.lit("")))


def text_groups(df: DataFrame, text_col: str = "text") -> DataFrame:
    """(h, near): for each text of df, by its hash, a number that it shares with the texts it reaches by links of similarity SIMILARITY. Equal
    texts are one; null texts and texts without words are empty and equal; an empty table gives an empty result."""
    # d: a hash of the row's other plain columns, so that one row, or a few equal ones, of a group of copies is asked for its text, and the others spread out.
    plain = [F.col(f"`{f.name}`") for f in df.schema if f.name != text_col and isinstance(f.dataType, AtomicType)]
    texts = df.select(hash_of(text_col).alias("h"), F.xxhash64(F.lit(0), *plain).alias("d"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    sketches = settle(texts.mapInArrow(_sketches, "h bigint, d bigint, s bigint, bands array<bigint>"), "sketches")
    once = sketches.dropDuplicates(["s"])
    members = once.select("h", "d", "s", F.explode("bands").alias("key"))
    shared = members.groupBy("key").agg(F.count("*").alias("n"), F.min("s").alias("t")).where("n > 1")
    left = settle(members.join(shared, "key").select("h", "d", "s", "key", "t", "n"), "shared")
    blocks = connect(left.select("s", "t"), "s", "t").select(F.col("id").alias("s"), F.col("component").alias("block"))
    own = left.select("h", "d").distinct()
    sets = settle(texts.join(own, ["h", "d"], "left_semi").mapInArrow(_sets, "s bigint, n bigint, fp array<bigint>, grams binary").dropDuplicates(["s"]).join(blocks, "s"), "sets")
    sizes = sets.groupBy("block").agg(((F.count("*") <= BLOCK_TEXTS) & (F.sum("n") <= BLOCK_SHINGLES)).alias("small"))
    sizes = settle(sizes, "blocks")
    small = sets.join(sizes.where("small").select("block"), "block").select("block", "s", "fp", "grams")
    joined = settle(small.repartition("block").sortWithinPartitions("block").mapInArrow(_in_blocks, "a bigint, b bigint"), "links")
    large = sets.join(sizes.where("not small").select("block"), "block").select("s", "fp", "grams")
    joined = settle(connect(joined.unionAll(_by_hubs(left, settle(large, "large"))), "a", "b"), "joined")
    texts = sketches.select("h", "s").distinct()
    return texts.join(joined.select(F.col("id").alias("s"), "component"), "s", "left").select("h", F.coalesce("component", "s").alias("near"))


def _by_hubs(left: DataFrame, sets: DataFrame) -> DataFrame:
    """Links (a, b) that connect what is linked among the sets of large blocks, which share the keys in left (s, key, n texts with the key)."""
    none = sets.sparkSession.createDataFrame([], "a bigint, b bigint")
    if sets.isEmpty():
        return none
    left = left.join(sets.select("s"), "s").select("key", "s", F.col("s").alias("c"), "n")
    company = left.groupBy("s").agg(F.sum("n").alias("company"))
    left = settle(left.join(company, "s").select("key", "s", "c", "company"), "crowds")
    fps, grams = sets.select("s", "fp"), sets.select("s", "grams")
    joined = compared = None
    hubs = 1
    while not left.isEmpty():
        picked = left.groupBy("key", F.pmod(F.xxhash64("s"), F.lit(hubs)).alias("g")).agg(F.max(F.struct("company", "s", "c")).alias("hub")).select("key", "hub.s", "hub.c")
        picked = settle(picked, "hubs")
        ends = left.join(picked.select("key", F.col("s").alias("t"), F.col("c").alias("d")), "key").where("c <> d")
        pairs = ends.select(F.least("s", "t").alias("a"), F.greatest("s", "t").alias("b")).distinct()
        if compared is not None:
            pairs = pairs.join(compared, ["a", "b"], "left_anti")
        pairs = settle(pairs, "pairs")
        compared = pairs if compared is None else compared.unionAll(pairs)
        each = WORDS // SEGMENTS
        apart = [sum((F.bit_count(F.col("p")[w].bitwiseXOR(F.col("q")[w])) for w in range(i * each, (i + 1) * each)), F.lit(0)) for i in range(SEGMENTS)]
        close = pairs.join(fps.toDF("a", "p"), "a").join(fps.toDF("b", "q"), "b").where(ring_holds(apart, RADIUS)).select("a", "b")
        found = settle(close.join(grams.toDF("a", "x"), "a").join(grams.toDF("b", "y"), "b").mapInArrow(_linked, "a bigint, b bigint"), "links")
        rest = left.join(picked.select("key", "s"), ["key", "s"], "left_anti")
        if not found.isEmpty():
            links = found if joined is None else found.unionAll(joined)
            joined = settle(connect(links, "a", "b").where("id <> component").select(F.col("id").alias("a"), F.col("component").alias("b")), "joined")
            rest = rest.drop("c").join(joined.toDF("s", "c"), "s", "left").select("key", "s", F.coalesce("c", "s").alias("c"), "company")
        open_ = rest.groupBy("key").agg(F.min("c").alias("lo"), F.max("c").alias("hi")).where("lo <> hi").select("key")
        left = settle(rest.join(open_, "key").select("key", "s", "c", "company"), "crowds")
        hubs *= HUBS
    return none if joined is None else joined


def keep_one(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of df without near copies: of each group the row of least id stays, one where several have it. Rows with a null id belong
    to no group and stay; texts without words are one group; other columns are kept as they are, whatever their names; an empty table stays empty."""
    rows = df.where(F.col(id_col).isNotNull())
    own = rows.select(F.col(id_col).alias("id"), hash_of(text_col).alias("h"))
    least = own.join(text_groups(rows, text_col), "h").groupBy("near").agg(F.min(F.struct("id", "h")).alias("r"))
    stay = settle(least.select("r.id", "r.h"), "stay")
    kept = rows.join(stay.select(F.col("id").alias("_stay_id"), F.col("h").alias("_stay_h")), (F.col(id_col) == F.col("_stay_id")) & (hash_of(text_col) == F.col("_stay_h")), "left_semi")
    again = own.join(stay, ["id", "h"]).groupBy("id", "h").agg(F.count("*").alias("n")).where("n > 1")
    if not again.isEmpty():
        key = "_text_hash"
        while key in df.columns:
            key += "_"
        kept = kept.withColumn(key, hash_of(text_col)).dropDuplicates([id_col, key]).drop(key)
    return kept.unionByName(df.where(F.col(id_col).isNull())).select(df.columns)
