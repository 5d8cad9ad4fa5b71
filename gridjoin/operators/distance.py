"""Distances of pairs with columns a_x0.., b_x0..: plain, and staged with an early stop."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

METRICS = ("l2", "l1", "linf")


def term(i: int, metric: str) -> Column:
    gap = F.col(f"a_x{i}") - F.col(f"b_x{i}")
    return gap * gap if metric == "l2" else F.abs(gap)


def total(dims: int, metric: str = "l2") -> Column:
    """Sum of squares (l2), sum (l1) or maximum (linf) of the gaps, from dimension 0 on."""
    if metric == "linf":
        return F.greatest(*[term(i, metric) for i in range(dims)]) if dims > 1 else term(0, metric)
    out = term(0, metric)
    for i in range(1, dims):
        out = out + term(i, metric)
    return out


def distance(dims: int, metric: str = "l2") -> Column:
    return F.sqrt(total(dims, metric)) if metric == "l2" else total(dims, metric)


def within(dims: int, eps: float, metric: str = "l2", order: list[int] | None = None) -> Column:
    """Is the distance at most eps? Growing partial sums, each tested before more is added: generated code stops at the first that is too large.
    The last test adds from dimension 0 on, so that the order never changes the outcome. Beyond 16 dimensions every eighth sum is tested."""
    limit = F.lit(float(eps) ** 2 if metric == "l2" else float(eps))
    order = list(order or range(dims))
    if metric == "linf":
        out = term(order[0], metric) <= limit
        for i in order[1:]:
            out = out & (term(i, metric) <= limit)
        return out
    slack = F.lit(1.0 + 1e-12)
    step = 1 if dims <= 16 else 8
    partial, out = term(order[0], metric), None
    for k, i in enumerate(order[1:], 1):
        if k % step == 0:
            test = partial <= limit * slack
            out = test if out is None else out & test
        partial = partial + term(i, metric)
    last = total(dims, metric) <= limit
    return last if out is None else out & last
