"""Joins of arriving points: against a fixed set, against each other, and step by step."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from gridjoin.operators.distance import distance, within
from gridjoin.operators.grid import with_cells
from gridjoin.operators.points import dims_of, sided
from gridjoin.plans.join import similarity_join, similarity_self_join


def join_stream_static(stream: DataFrame, points: DataFrame, eps: float, prefix: int = 2) -> DataFrame:
    """Arriving points with their partners in a fixed set: an equi join on cells in each micro-batch, without state."""
    return similarity_join(stream, points, eps, strategy="cell_probe", prefix=prefix)


def join_stream_stream(left: DataFrame, right: DataFrame, eps: float, seconds: int, time_col: str = "ts", delay: str = "0 seconds") -> DataFrame:
    """Pairs of two streams of points (id, x.., time) within eps whose times differ by at most so many seconds.

    Time is one more dimension with a threshold of its own: state is kept for that reach behind the watermarks, and dropped then.
    """
    d = dims_of(left)
    a = with_cells(left.withWatermark(time_col, delay), eps).drop("cell")
    steps = F.array(*[F.lit(s) for s in (-1, 0, 1)])
    a = a.withColumn("key", F.explode(F.transform(steps, lambda s: F.col("c0") + s)))
    b = with_cells(right.withWatermark(time_col, delay), eps).drop("cell")
    x, y = sided(a, "a"), sided(b, "b")
    span = F.expr(f"interval {int(seconds)} seconds")
    near = (F.col(f"a_{time_col}") >= F.col(f"b_{time_col}") - span) & (F.col(f"a_{time_col}") <= F.col(f"b_{time_col}") + span)
    met = x.join(y, (F.col("a_key") == F.col("b_c0")) & near & within(d, eps))
    return met.select(F.col("a_id").alias("id_a"), F.col("b_id").alias("id_b"), distance(d).alias("dist"))


def incremental_self_join(stream: DataFrame, store: str, out: str, eps: float, checkpoint: str, prefix: int = 2):
    """Starts a query that joins each batch with itself and with all before it, and appends the points to the store.

    Files carry the batch's number, so a batch that is repeated after a failure replaces its own. Late points are points like any other.
    """

    def step(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        batch = batch.persist()
        pairs = similarity_self_join(batch, eps, strategy="cell_probe", prefix=prefix)
        if number:
            old = spark.read.option("basePath", store).parquet(store).where(F.col("batch") < number).drop("batch")
            met = similarity_join(batch, old, eps, strategy="cell_probe", prefix=prefix)
            pairs = pairs.unionAll(met.select(F.least("id_a", "id_b").alias("id_a"), F.greatest("id_a", "id_b").alias("id_b"), "dist"))
        pairs.write.mode("overwrite").parquet(f"{out}/batch={number}")
        batch.write.mode("overwrite").parquet(f"{store}/batch={number}")
        batch.unpersist()

    return stream.writeStream.foreachBatch(step).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed_counts(stream: DataFrame, eps: float, length: str, slide: str | None = None, time_col: str = "ts", delay: str = "1 minute", session: bool = False) -> DataFrame:
    """Points for each cell and window (tumbling, sliding or session): a running picture of where points are dense. Rows later than the watermark are left out."""
    celled = with_cells(stream.withWatermark(time_col, delay), eps)
    span = F.session_window(time_col, length) if session else F.window(time_col, length, slide)
    return celled.groupBy(span.alias("span"), "cell").agg(F.count("*").alias("n"))


def remembered_neighbours(stream: DataFrame, eps: float, most: int = 1000) -> DataFrame:
    """(id_a, id_b, dist): each arriving point with those that came before it and lie within eps, out of the last `most` points of each pair of
    neighbouring stripes of dimension 0: a state that is bounded for each stripe, whatever arrives. `most` is the operator's window, counted in points.

    Points are sent to their own stripe and to the one above; a pair meets in the higher stripe of its two points, so it is found once.
    """
    d = dims_of(stream)
    xs = [f"x{i}" for i in range(d)]
    celled = with_cells(stream, eps).select("id", *xs, "c0")
    dealt = celled.withColumn("stripe", F.explode(F.array(F.col("c0"), F.col("c0") + 1)))
    schema = "id_a bigint, id_b bigint, dist double"

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        (stripe,) = key
        held = [tuple(r) for r in state.get[0]] if state.exists else []
        for frame in frames:
            found = []
            for row in frame[["id", "c0", *xs]].sort_values("id").itertuples(index=False, name=None):
                for other in held:
                    if max(row[1], other[1]) == stripe:
                        gap = sum((p - q) ** 2 for p, q in zip(row[2:], other[2:]))
                        if gap <= eps * eps:
                            found.append((int(min(row[0], other[0])), int(max(row[0], other[0])), gap**0.5))
                held = [*held, row][-most:]
            yield pd.DataFrame(found, columns=["id_a", "id_b", "dist"])
        state.update(([[int(r[0]), int(r[1]), *map(float, r[2:])] for r in held],))

    points = f"array<struct<id: bigint, c0: bigint, {', '.join(f'{x}: double' for x in xs)}>>"
    return dealt.groupBy("stripe").applyInPandasWithState(step, schema, f"held {points}", "append", GroupStateTimeout.NoTimeout)
