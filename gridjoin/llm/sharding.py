"""Sharding by a two-pass external shuffle, with DataFrame functions alone."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Bytes of rows that a bucket holds on average: what one task sorts and shuffles in memory.
BUCKET_BYTES = 16 << 20


def shuffle_into_shards(df: DataFrame, shards: int = 40, seed: int = 1, id_col: str = "doc_id", text_col: str = "text", bucket_bytes: int = BUCKET_BYTES) -> DataFrame:
    """All columns of df with _shard, _slot, _rank and _bucket: a uniform random order of the rows, cut into shards.

    Pass 1 scatters whole rows by one exchange into buckets, whose number follows the bytes of the table. The bucket is a
    seeded hash of id, text and the row's place in the input, so that no id, source or group of copies fills one.
    Pass 2 puts the rows of a bucket into a fixed order and permutes them by Fisher-Yates (Spark's
    seeded shuffle of an array). A count of each bucket, one short row, is taken beforehand; its prefix sums give each row
    its place in the whole. With n rows the row at place r goes to shard r * shards div n: counts differ by at
    most one. Null ids and texts and repeated rows are rows like any other; an empty table gives an empty result;
    columns of df with one of the new names are replaced.
    """
    size = F.coalesce(F.octet_length(text_col), F.lit(0)) + 16
    total = df.agg(F.count("*").alias("n"), F.sum(size).alias("bytes")).first()
    n, buckets = total.n or 1, max(1, -(-(total.bytes or 0) // bucket_bytes))
    place = F.monotonically_increasing_id()
    df = df.drop("_shard", "_slot", "_rank", "_bucket")
    rows = df.select(F.struct(F.xxhash64(F.lit(seed), id_col, text_col).alias("hash"), place.alias("place"), F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("row")).alias("_item"))
    rows = rows.withColumn("_bucket", F.pmod(F.xxhash64("_item.hash", "_item.place"), F.lit(buckets)).cast("int"))
    counts, at, first = sorted(tuple(r) for r in rows.groupBy("_bucket").count().collect()), 0, []
    for bucket, count in counts:
        first.append((bucket, at))
        at += count
    bases = df.sparkSession.createDataFrame(first or [(0, 0)], "_bucket int, _first bigint")
    held = rows.repartitionById(buckets, "_bucket").groupBy("_bucket").agg(F.sort_array(F.collect_list("_item")).alias("_items"))
    mixed = held.join(F.broadcast(bases), "_bucket").select("_bucket", "_first", F.posexplode(F.shuffle("_items", F.lit(seed))).alias("_at", "_item"))
    ranked = mixed.select("_item.row.*", (F.col("_first") + F.col("_at")).alias("_rank"), "_bucket")
    ranked = ranked.withColumn("_shard", F.expr(f"int(_rank * {shards} div {n})"))
    return ranked.withColumn("_slot", F.expr(f"_rank - (_shard * {n}L + {shards - 1}) div {shards}"))


def write_shards(df: DataFrame, path: str, shards: int = 40, seed: int = 1, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Writes df, shuffled, as Parquet under path/_shard=k, and returns what is there. Each task writes its buckets where it shuffled them, in the order of
    _slot: a bucket is a run of slots of one shard, or of a few. Nulls, repeated rows and empty tables as in shuffle_into_shards."""
    done = shuffle_into_shards(df, shards, seed, id_col, text_col).drop("_bucket")
    done.sortWithinPartitions("_shard", "_slot").write.partitionBy("_shard").parquet(path)
    return df.sparkSession.read.schema(done.schema).parquet(path).select(done.columns)
