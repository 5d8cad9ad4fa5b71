"""Connected components of an edge table, by alternating star contractions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import IntegralType

from gridjoin.runtime import settle


#: Edges that a task contracts together before they are exchanged.
LOCAL_EDGES = 1 << 20


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each vertex of some edges that is not the least of its component, and that least one."""
    ids, ends = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = ends[: len(a)], ends[len(a) :]
    root = np.arange(len(ids))
    while True:
        low = np.minimum(root[x], root[y])
        new = root.copy()
        np.minimum.at(new, root[x], low)
        np.minimum.at(new, root[y], low)
        while (new[new] != new).any():
            new = new[new]
        if (new == root).all():
            break
        root = new
    rest = np.flatnonzero(root != np.arange(len(ids)))
    return ids[rest], ids[root[rest]]


def _contract(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: list[pa.RecordBatch] = []

    def out():
        table = pa.Table.from_batches(held)
        u, v = forest(table["u"].to_numpy(), table["v"].to_numpy())
        return pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], ["u", "v"])

    for batch in it:
        held.append(batch)
        if sum(b.num_rows for b in held) >= 2 * LOCAL_EDGES:
            yield out()
            held = []
    if held:
        yield out()


def connect(edges: DataFrame, a: str = "id_a", b: str = "id_b", max_rounds: int = 60) -> DataFrame:
    """(id, component) for every id that has an edge to another; component is the least id that it reaches.

    Tasks of at most LOCAL_EDGES edges make stars of what they have; where one task has all, that is the result. Else each round points every vertex
    at the least of its neighbours, first for larger, then for smaller ones, and contracts again; the number of rounds grows with the
    logarithm of the longest path. All sums are partial before their exchange and the joins back are plain equi joins, so
    that a hub with a third of all edges is split by AQE. Nothing but two numbers a round comes to the driver.
    Nulls and loops are ignored; an empty table gives an empty result. Raises if max_rounds rounds
    do not settle it, rather than return parts of components.
    """
    kind = edges.select(F.greatest(a, b).alias("u")).schema["u"].dataType
    star = settle(edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct(), "edges")
    seen = None
    for turn in range(max_rounds + 1):
        state = star.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        if (state.n, state.h) == seen or not state.n:
            break
        if turn == max_rounds:
            raise RuntimeError(f"components are not settled after {max_rounds} rounds")
        seen = (state.n, state.h)
        if isinstance(kind, IntegralType):
            tasks = -(-state.n // LOCAL_EDGES)
            star = star.coalesce(tasks).mapInArrow(_contract, f"u {kind.simpleString()}, v {kind.simpleString()}")
            if tasks == 1:
                star = settle(star, "star")
                break
        both = star.unionAll(star.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        moved = large.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        star = settle(moved.unionAll(least.select("u", F.col("m").alias("v"))).distinct(), "star")
    roots = star.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct()
    return star.select(F.col("u").alias("id"), F.col("v").alias("component")).unionAll(roots)
