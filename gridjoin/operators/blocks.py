"""All pairs of large sets, a chunk against a chunk in each task: where no grid prunes, and for studies over every pair."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridjoin.operators.points import dims_of

#: Points of a chunk, and pairs that a task looks at together.
CHUNK, PAIRS = 4096, 1 << 21


def chunks(n: int) -> int:
    return max(1, -(-n // CHUNK))


def chunk_of(parts: int) -> Column:
    return F.pmod(F.xxhash64("id"), F.lit(parts)).cast("int")


def dealt(left: DataFrame, right: DataFrame, m: int, n: int) -> tuple[DataFrame, DataFrame]:
    """Both sides with s and t, so that each row of left meets each of right at one (s, t): left has m chunks s, right n chunks t."""
    a = left.withColumn("s", chunk_of(m)).withColumn("t", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
    b = right.withColumn("t", chunk_of(n)).withColumn("s", F.explode(F.sequence(F.lit(0), F.lit(m - 1))))
    return a, b


def dealt_self(points: DataFrame, n: int) -> tuple[DataFrame, DataFrame]:
    """The same for a set with itself, s <= t: where they are equal both sides hold the same points."""
    a = points.withColumn("s", chunk_of(n)).withColumn("t", F.explode(F.sequence(F.col("s"), F.lit(n - 1))))
    b = points.withColumn("t", chunk_of(n)).withColumn("s", F.explode(F.sequence(F.lit(0), F.col("t"))))
    return a, b


def meet(a: DataFrame, b: DataFrame, work: Callable[[np.ndarray, np.ndarray, np.ndarray, np.ndarray, bool], pd.DataFrame], schema: str, same: bool) -> DataFrame:
    """work(ids of a, their coordinates, ids of b, theirs, the same chunk?) of each pair of chunks, both sides dealt by one exchange."""
    xs = [f"x{i}" for i in range(dims_of(a))]

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        ids, x, left = frame["id"].to_numpy(), frame[xs].to_numpy(np.float64), frame["side"].to_numpy() == 0
        one = bool(same and frame["s"].iloc[0] == frame["t"].iloc[0])
        order = np.argsort(ids, kind="stable")  # the same order on both sides of a chunk with itself
        p, q = order[left[order]], order[~left[order]]
        return work(ids[p], x[p], ids[q], x[q], one)

    both = [f.select("s", "t", F.lit(k).alias("side"), "id", *xs) for k, f in enumerate((a, b))]
    return both[0].unionAll(both[1]).groupBy("s", "t").applyInPandas(run, schema)


def near_pairs(x: np.ndarray, y: np.ndarray, eps: float, one: bool):
    """(rows, columns, distance) of the pairs within eps, in strips. A matrix product in single precision leaves out what is too far by more than its error bound;
    the rest is summed up in double precision, from dimension 0 on."""
    if not len(x) or not len(y):
        return
    limit, d = eps * eps, x.shape[1]
    nx, ny = (x * x).sum(axis=1), (y * y).sum(axis=1)
    most = float(nx.max() + ny.max())
    kind, unit = (np.float32, 2.0**-22) if most < 1e30 else (np.float64, 2.0**-50)
    bound = kind(limit + (d + 8) * unit * (most + limit) + 1e-30)
    u, v, nx, ny = x.astype(kind), (-2 * y.T).astype(kind), nx.astype(kind), ny.astype(kind)
    for at in range(0, len(x), rows := max(1, PAIRS // len(y))):
        close = u[at : at + rows] @ v
        close += nx[at : at + rows, None]
        close += ny
        r, c = np.nonzero(close <= bound)
        r += at
        if one:
            later = r < c
            r, c = r[later], c[later]
        total = np.zeros(len(r))
        for i in range(d):
            gap = x[r, i] - y[c, i]
            total += gap * gap
        hit = total <= limit
        yield r[hit], c[hit], np.sqrt(total[hit])


def all_pairs(left: DataFrame, right: DataFrame | None, eps: float) -> DataFrame:
    """(id_a, id_b, dist) within eps by l2, every pair looked at."""
    same = right is None
    m = chunks(left.count())
    a, b = dealt_self(left, m) if same else dealt(left, right, m, chunks(right.count()))

    def work(p, x, q, y, one):
        found = [(p[r], q[c], dist) for r, c, dist in near_pairs(x, y, eps, one)]
        u, v, dist = (np.concatenate(z) for z in zip(*found)) if found else (np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))
        return pd.DataFrame({"id_a": np.minimum(u, v) if same else u, "id_b": np.maximum(u, v) if same else v, "dist": dist})

    return meet(a, b, work, "id_a bigint, id_b bigint, dist double", same)


def staged_steps(x: np.ndarray, y: np.ndarray, eps: float, one: bool) -> tuple[int, int, int]:
    """(pairs in neighbouring cells, coordinates added until the sum exceeds eps squared, in natural order, and those of neighbouring cells first)."""
    d, limit = x.shape[1], eps * eps
    cx, cy = np.floor(x / eps), np.floor(y / eps)
    xs, ys, us, vs = (np.ascontiguousarray(m.T) for m in (x, y, cx, cy))
    pairs = natural = ranked = 0
    for at in range(0, len(x), rows := max(1, PAIRS // max(1, len(y)))):
        near = np.abs(us[0, at : at + rows, None] - vs[0]) <= 1
        for i in range(1, d):
            near &= np.abs(us[i, at : at + rows, None] - vs[i]) <= 1
        r, c = np.nonzero(near)
        r += at
        if one:
            later = r < c
            r, c = r[later], c[later]
        pairs += len(r)
        p, q, total = r, c, np.zeros(len(r))
        for i in range(d):
            natural += len(p)
            gap = xs[i][p] - ys[i][q]
            total = total + gap * gap
            live = total <= limit
            p, q, total = p[live], q[live], total[live]
        p, q, total = r, c, np.zeros(len(r))
        for aligned in (False, True):
            for i in range(d):
                mine = (us[i][p] == vs[i][q]) == aligned
                ranked += int(mine.sum())
                gap = xs[i][p] - ys[i][q]
                total = total + np.where(mine, gap * gap, 0.0)
                live = total <= limit
                p, q, total = p[live], q[live], total[live]
    return pairs, natural, ranked
