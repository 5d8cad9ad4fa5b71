"""Statistics of point sets and the choice of a strategy. Samples are bounded, and never used for answers."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.operators.points import dims_of

#: Bytes of the smaller side up to which all pairs are formed against a broadcast, where the grid cannot prune.
BROADCAST_BYTES = 64 << 20
SAMPLE = 2_000


@dataclass
class Profile:
    n: int
    dims: int
    lows: list[float]
    highs: list[float]
    cells: list[int]
    sampled_pairs: float

    @property
    def bytes(self) -> int:
        return self.n * (8 * self.dims + 8)


def profile(points: DataFrame, eps: float) -> Profile:
    """One aggregate job, and one over a bounded sample for the expected number of self-join pairs."""
    d = dims_of(points)
    aggs = [F.count("*").alias("n")]
    for i in range(d):
        aggs += [F.min(f"x{i}").alias(f"a{i}"), F.max(f"x{i}").alias(f"b{i}"), F.approx_count_distinct(F.floor(F.col(f"x{i}") / eps)).alias(f"k{i}")]
    r = points.agg(*aggs).first()
    n = r.n
    pairs = 0.0
    if n > 1:
        import numpy as np

        sample = points.sample(min(1.0, SAMPLE / n), seed=3).limit(2 * SAMPLE).toPandas()
        x = sample[[f"x{i}" for i in range(d)]].to_numpy()
        m = len(x)
        if m > 1:
            near = sum(int((((x[i + 1 :] - x[i]) ** 2).sum(axis=1) <= eps * eps).sum()) for i in range(m - 1))
            pairs = near * (n * (n - 1)) / (m * (m - 1))
    return Profile(n, d, [r[f"a{i}"] or 0.0 for i in range(d)], [r[f"b{i}"] or 0.0 for i in range(d)], [r[f"k{i}"] for i in range(d)], pairs)


def dimension_order(p: Profile, how: str = "given", points: DataFrame | None = None) -> list[int]:
    """given; spread: widest range first; selective: most distinct cells first."""
    if how == "given":
        return list(range(p.dims))
    score = {"spread": lambda i: p.highs[i] - p.lows[i], "selective": lambda i: p.cells[i]}[how]
    return sorted(range(p.dims), key=lambda i: (-score(i), i))


def prefix_length(p: Profile, rows_per_cell: int = 1000, most: int = 4) -> int:
    """The fewest dimensions whose cells hold about rows_per_cell points, at most 4: copies grow threefold with each."""
    cells, k = 1.0, 0
    for c in p.cells[:most]:
        cells *= max(1, c)
        k += 1
        if p.n / cells <= rows_per_cell and k >= 2:
            break
    return max(1, min(k, p.dims))


def estimate_cost(p: Profile, eps: float, strategy: str, unit_rows: int = 2048) -> float:
    """Points compared or moved, as a rough figure to rank strategies by."""
    n, m = p.n, max(2, p.cells[0] if p.cells else 2)
    k = prefix_length(p)
    share = 1.0
    for c in p.cells:
        share *= min(1.0, 3.0 / max(1, c))
    reach = min(1.0, 1.0 / (m - 1))
    if strategy == "nested_loop":
        return n * n / 2
    if strategy == "interval":
        return n * n * reach
    if strategy == "stripes":
        return n * n * min(1.0, 2.0 / m)
    if strategy == "cell_probe":
        within = 1.0
        for c in p.cells[:k]:
            within *= min(1.0, 3.0 / max(1, c))
        return n * (3**k + 1) / 2 * 4 + n * n / 2 * within
    if strategy == "ordered_units":
        units = max(1, n // unit_rows)
        return n * 8 + units * max(1.0, reach * units) * unit_rows + n * n / 2 * share * 3
    return n * n / 2 * min(1.0, 4 * share)


def choose_strategy(p: Profile, q: Profile | None, eps: float) -> str:
    small = min(p.bytes, q.bytes if q else p.bytes)
    blind = all(c <= 2 for c in p.cells)
    if blind or p.n * (q.n if q else p.n) <= 4_000_000:
        return "nested_loop" if small <= BROADCAST_BYTES or blind else "cell_probe"
    if p.dims == 1:
        return "interval"
    return min(("cell_probe", "ordered_units"), key=lambda s: estimate_cost(p, eps, s))
