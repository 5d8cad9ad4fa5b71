"""Cells of a grid with edge eps, their lexicographic order, and the interval that can hold partners (sections 3.1 and 3.2)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridjoin.operators.points import dims_of


def edge(eps: float, slack: float = 0.0) -> float:
    """Cell edge; an edge above eps keeps every exclusion sound."""
    if not eps > 0:
        raise ValueError("eps must be positive; join equal points by equality")
    return float(eps) * (1.0 + slack)


def with_cells(points: DataFrame, eps: float, slack: float = 0.0) -> DataFrame:
    """points with c0.. (floor of the coordinate by the edge, also for negative ones) and `cell`, the array of them."""
    d, e = dims_of(points), edge(eps, slack)
    out = points.withColumns({f"c{i}": F.floor(F.col(f"x{i}") / F.lit(e)).cast("bigint") for i in range(d)})
    return out.withColumn("cell", F.array(*[F.col(f"c{i}") for i in range(d)]))


def cell_less(a: Column | str, b: Column | str) -> Column:
    """Strict lexicographic order of cells, dimension 0 first; arrays compare this way in Spark."""
    return (F.col(a) if isinstance(a, str) else a) < (F.col(b) if isinstance(b, str) else b)


def first_difference(a: Column, b: Column) -> Column:
    """The first dimension in which two cells differ; their number of dimensions if none."""
    at = F.array_position(F.zip_with(a, b, lambda x, y: x != y), True)
    return F.when(at == 0, F.size(a)).otherwise(at - 1).cast("int")


def shifted(cell: Column, by: int) -> Column:
    return F.transform(cell, lambda c: c + F.lit(by))


def reach_bounds(celled: DataFrame) -> DataFrame:
    """(id, lo_cell, hi_cell): all partners of a point lie in cells from lo to hi. Integers are shifted, never rounded again."""
    return celled.select("id", shifted(F.col("cell"), -1).alias("lo_cell"), shifted(F.col("cell"), 1).alias("hi_cell"))


def in_reach(a: Column, b: Column) -> Column:
    """Is cell b within the reach interval of cell a?"""
    return (b >= shifted(a, -1)) & (b <= shifted(a, 1))


def classify_dimensions(first: Column, last: Column) -> Column:
    """struct(spread, kinds) of a run from its first and last cell: dimensions before the first difference are fixed, that
    one is spread, those behind it are open; without a difference all are fixed."""
    spread = first_difference(first, last)
    kinds = F.transform(first, lambda _, i: F.when(i < spread, "fixed").when(i == spread, "spread").otherwise("open"))
    return F.struct(spread.alias("spread"), kinds.alias("kinds"))


def runs_excluded(first_a: Column, spread_a: Column, first_b: Column, spread_b: Column) -> Column:
    """Can no pair of two runs be within eps? So if they are two cells or more apart in a dimension that is fixed in both."""
    upto = F.least(spread_a, spread_b)
    gaps = F.zip_with(first_a, first_b, lambda x, y: F.abs(x - y))
    return F.exists(F.slice(gaps, 1, upto), lambda g: g >= 2)


def ranges_excluded(first_a: Column, last_a: Column, spread_a: Column, first_b: Column, last_b: Column, spread_b: Column) -> Column:
    """runs_excluded, and the same for the first dimension that is spread in one of the runs, whose lowest and highest cells are known."""
    at = F.least(spread_a, spread_b, F.size(first_a) - 1)
    get = lambda c: F.element_at(c, at + 1)
    # behind the spread dimension cells are open, at it (or while fixed) the first and last cell bound the run
    apart = (get(first_a) - get(last_b) >= 2) | (get(first_b) - get(last_a) >= 2)
    return runs_excluded(first_a, spread_a, first_b, spread_b) | apart


def separation_rank(first_a: Column, spread_a: Column, first_b: Column, spread_b: Column) -> Column:
    """Dimensions by how well they separate two runs: fixed neighbours, open, spread, fixed and aligned (section 4.2)."""

    def place(i: Column) -> Column:
        fixed = (i < spread_a) & (i < spread_b)
        near = F.abs(F.get(first_a, i) - F.get(first_b, i))
        return F.when(fixed, F.when(near == 0, 3).otherwise(0)).when((i == spread_a) | (i == spread_b), 2).otherwise(1)

    ranked = F.array_sort(F.transform(first_a, lambda _, i: F.struct(place(i).alias("k"), i.alias("i"))))
    return F.transform(ranked, lambda r: r.i)


def separation_text(d: int, first_a: Column, spread_a: Column, first_b: Column, spread_b: Column) -> Column:
    """separation_rank as text, dimensions joined by commas: each of the four places takes its dimensions in turn, without an array, so that it is generated code."""
    none, parts = F.lit(""), []
    kinds = []
    for i in range(d):
        fixed = (spread_a > i) & (spread_b > i)
        aligned = F.get(first_a, F.lit(i)) == F.get(first_b, F.lit(i))
        edge_ = (spread_a == i) | (spread_b == i)
        kinds.append((fixed & ~aligned, ~fixed & ~edge_, ~fixed & edge_, fixed & aligned))
    for place in range(4):
        parts += [F.when(kinds[i][place], F.lit(f"{i},")).otherwise(none) for i in range(d)]
    text = F.concat(*parts)
    return F.substring(text, F.lit(1), F.length(text) - 1)


def separation_estimate(kind: str) -> tuple[float, float]:
    """Bounds of the chance that a dimension alone excludes a pair, for uniform points."""
    return {"neighbouring": (0.5, 0.5), "aligned": (0.0, 0.0), "open": (0.0, 0.5), "spread": (0.0, 0.5)}[kind]
