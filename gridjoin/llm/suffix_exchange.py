"""The suffix array of a whole table by the difference-cover method, with an exchange for each of its steps.

This is the dealt method in its plain form: sampled triples are sorted and named by a range exchange, the string of names is sorted the
same way until it fits one task, the other suffixes are merged with the sample by two more range sorts with running counts, and neighbours in
the order are compared. Every byte is a row that moves about a dozen times on each level (three levels' worth in all), so the operator of
suffix_dedup.py sorts only what can repeat; README has the cost of both.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridjoin.llm.common import text_bytes
from gridjoin.llm.suffixes import suffix_array
from gridjoin.runtime import settle

#: Symbols that one task sorts by itself, and consecutive positions that are looked at together for what stands behind each.
WHOLE, BLOCK = 1 << 20, 1 << 16


def _placed(df: DataFrame, keys: list[str], flag: str | None = None) -> DataFrame:
    """df with `before`, the number of rows that sort before each, and `marked`, how many of those have the flag: a range
    exchange, running counts in each partition, and prefix sums of one short row a partition."""
    schema = f"{', '.join(f'{n} {t}' for n, t in df.dtypes)}, part int, own bigint, own_marked bigint"

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, rows, marked = TaskContext.get().partitionId(), 0, 0
        for batch in it:
            n = batch.num_rows
            hits = batch.column(flag).to_numpy(zero_copy_only=False).astype(np.int64) if flag else np.zeros(n, np.int64)
            total = np.cumsum(hits)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(np.full(n, part, np.int32)), pa.array(np.arange(rows, rows + n)), pa.array(marked + total - hits)], [*batch.schema.names, "part", "own", "own_marked"])
            rows, marked = rows + n, marked + int(total[-1]) if n else marked

    local = settle(df.repartitionByRange(*keys).sortWithinPartitions(*keys).mapInArrow(work, schema), "placed")
    counts = local.groupBy("part").agg(F.count("*").alias("n"), F.sum(F.col(flag).cast("bigint") if flag else F.lit(0)).alias("m")).collect()
    bases, n, m = [], 0, 0
    for r in sorted(counts):
        bases.append((r.part, n, m))
        n, m = n + r.n, m + r.m
    base = df.sparkSession.createDataFrame(bases or [(0, 0, 0)], "part int, base bigint, base_marked bigint")
    return local.join(F.broadcast(base), "part").select(*df.columns, (F.col("own") + F.col("base")).alias("before"), (F.col("own_marked") + F.col("base_marked")).alias("marked"))


def _behind(s: DataFrame, value: str, steps: int, at: str = "i", zero=0) -> DataFrame:
    """s with the values of the next rows in the order of `at`, as value1, value2, ...: blocks of positions, each with the first rows of the block behind it."""
    block = F.expr(f"{at} div {BLOCK}")
    halo = s.where((F.col(at) % BLOCK < steps) & (F.col(at) >= BLOCK)).withColumn("block", block - 1)
    turn = Window.partitionBy("block").orderBy(at)
    both = s.withColumn("block", block).unionByName(halo)
    both = both.select("*", *[F.lead(value, k, zero).over(turn).alias(f"{value}{k}") for k in range(1, steps + 1)])
    return both.where(block == F.col("block")).drop("block")


def _in_one_task(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    table = pa.Table.from_batches(list(it), pa.schema([("i", pa.int64()), ("c", pa.int64())]))
    at, symbols = table["i"].to_numpy(), table["c"].to_numpy()
    order = suffix_array(symbols) if len(symbols) else np.empty(0, np.int64)
    yield pa.RecordBatch.from_arrays([pa.array(at[order]), pa.array(np.arange(len(order)))], ["i", "rank"])


def suffix_ranks(symbols: DataFrame, n: int) -> DataFrame:
    """(i, rank from 0) of the suffixes of a string given as rows (i from 0 to n - 1, c from 1 on)."""
    if n <= WHOLE:
        return symbols.select("i", "c").repartition(1).sortWithinPartitions("i").mapInArrow(_in_one_task, "i bigint, rank bigint")
    spark, ghost = symbols.sparkSession, int(n % 3 == 1)
    triples = settle(_behind(symbols.select("i", "c"), "c", 2), "triples")
    sample = triples.where("i % 3 <> 0")
    if ghost:
        sample = sample.unionByName(spark.createDataFrame([(n, 0, 0, 0)], "i bigint, c bigint, c1 bigint, c2 bigint"))
    names = _placed(sample.select("c", "c1", "c2").distinct(), ["c", "c1", "c2"]).select("c", "c1", "c2", (F.col("before") + 1).alias("name"))
    named = settle(sample.join(names, ["c", "c1", "c2"]).select("i", "name"), "named")
    state = named.agg(F.count("*").alias("m"), F.max("name").alias("top")).first()
    if state.top == state.m:
        ranks = named.select("i", "name")
    else:
        ones = len(range(1, n + ghost, 3))
        shorter = named.select(F.when(F.col("i") % 3 == 1, F.expr("i div 3")).otherwise(F.expr("i div 3") + ones).alias("i"), F.col("name").alias("c"))
        found = suffix_ranks(shorter, state.m)
        ranks = found.select(F.when(F.col("i") < ones, F.col("i") * 3 + 1).otherwise((F.col("i") - ones) * 3 + 2).alias("i"), (F.col("rank") + 1).alias("name"))
        ranks = settle(ranks, "ranks")
    kind = F.col("i") % 3
    step = lambda k: ranks.select((F.col("i") - k).alias("i"), F.col("name").alias(f"r{k}"))
    known = triples.join(step(0), "i", "left").join(step(1), "i", "left").join(step(2), "i", "left")
    known = settle(known.select("i", "c", "c1", (F.coalesce("r0", F.lit(1)) - 1 - ghost).alias("r0"), F.coalesce("r1", F.lit(0)).alias("r1"), F.coalesce("r2", F.lit(0)).alias("r2"), (kind == 0).alias("rest")), "known")
    first = _placed(known.where(kind < 2).select("i", "c", "r1", "r0", "rest"), ["c", "r1"], "rest")
    second = _placed(known.where(kind != 1).select("i", "c", "c1", "r2", "r0", "rest"), ["c", "c1", "r2"], "rest")
    rest = first.where("rest").join(second.where("rest").select("i", (F.col("before") - F.col("marked")).alias("more")), "i").select("i", (F.col("before") + F.col("more")).alias("rank"))
    sampled = first.where("not rest").unionByName(second.where("not rest"), allowMissingColumns=True).select("i", (F.col("r0") + F.col("marked")).alias("rank"))
    return settle(rest.unionByName(sampled), "suffixes")


def repeated_windows(df: DataFrame, length: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, start) of each string of `length` bytes in the texts that also starts anywhere else, by comparing neighbours of the suffix
    order of all texts, one after the other with a separator between them. Null texts are empty; an empty table gives an empty result."""
    kind = df.schema[id_col].dataType.simpleString()
    texts = settle(df.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"), F.monotonically_increasing_id().alias("place")), "texts")
    sized = _running(texts.select("place", (F.octet_length("text") + 1).cast("bigint").alias("n")))
    n = texts.agg(F.sum(F.octet_length("text") + 1)).first()[0] or 0

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            for k, (text, base) in enumerate(zip(text_bytes(batch), batch.column("base").to_pylist())):
                size = len(text) + 1
                symbols = np.r_[np.frombuffer(text, np.uint8).astype(np.int64) + 2, 1]
                digests = [xxhash.xxh3_128_digest(text[a : a + length]) if a + length <= len(text) else None for a in range(size)]
                key = batch.column("doc_id").take(pa.array(np.full(size, k)))
                yield pa.RecordBatch.from_arrays([key, pa.array(np.arange(size)), pa.array(np.arange(base, base + size)), pa.array(symbols), pa.array(digests, pa.binary())], ["doc_id", "start", "i", "c", "digest"])

    rows = settle(texts.join(sized, "place").select("doc_id", "text", "base").mapInArrow(work, f"doc_id {kind}, start bigint, i bigint, c bigint, digest binary"), "symbols")
    ordered = rows.where("digest is not null").join(suffix_ranks(rows, n), "i").select("doc_id", "start", "rank", "digest")
    # Places among the windows alone, so that neighbours are neighbours.
    placed = _placed(ordered, ["rank"]).drop("marked")
    twice = _behind(placed, "digest", 1, "before", None)
    pairs = twice.where("digest = digest1").select("before")
    again = pairs.union(pairs.select(F.col("before") + 1)).distinct()
    return placed.join(again, "before").select("doc_id", "start")


def _running(sizes: DataFrame) -> DataFrame:
    """(place, base): the sum of n of all rows at lower places, by prefix sums of the partitions' totals."""

    def work(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, total = TaskContext.get().partitionId(), 0
        for batch in it:
            n = batch.column("n").to_numpy()
            sums = np.cumsum(n)
            yield pa.RecordBatch.from_arrays([batch.column("place"), pa.array(np.full(len(n), part, np.int32)), pa.array(total + sums - n), pa.array(n)], ["place", "part", "own", "n"])
            total += int(sums[-1]) if len(n) else 0

    local = settle(sizes.repartitionByRange("place").sortWithinPartitions("place").mapInArrow(work, "place bigint, part int, own bigint, n bigint"), "sizes")
    bases, total = [], 0
    for r in sorted(local.groupBy("part").agg(F.sum("n").alias("n")).collect()):
        bases.append((r.part, total))
        total += r.n
    base = sizes.sparkSession.createDataFrame(bases or [(0, 0)], "part int, first bigint")
    return local.join(F.broadcast(base), "part").select("place", (F.col("own") + F.col("first")).alias("base"))
