"""The sorted file: points in cell order, cut into units, with a catalog of the units (sections 3.1 to 3.3)."""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from gridjoin.operators.grid import classify_dimensions, ranges_excluded, runs_excluded, shifted, with_cells
from gridjoin.operators.points import dims_of
from gridjoin.runtime import settle

#: Cells that are looked at to choose range cuts: a bounded sample, never used for answers.
SAMPLE = 20_000
#: Dimensions whose cells are keys of the join of unit boxes.
KEY_DIMS = 3


def range_cuts(celled: DataFrame, parts: int) -> list[list[int]]:
    """Up to parts - 1 distinct cells that cut the points into ranges of about equal size."""
    n = celled.count()
    if parts < 2 or n == 0:
        return []
    share = min(1.0, SAMPLE / n)
    cells = sorted(list(r.cell) for r in (celled if share == 1.0 else celled.sample(share, seed=7)).select("cell").collect())
    picks = [cells[len(cells) * k // parts] for k in range(1, parts)] if cells else []
    return [c for i, c in enumerate(picks) if i == 0 or c != picks[i - 1]]


def range_of(cell: Column, cuts: list[list[int]]) -> Column:
    if not cuts:
        return F.lit(0)
    return F.size(F.filter(F.lit(cuts).cast("array<array<bigint>>"), lambda c: c <= cell))


def point_cuts(celled: DataFrame, parts: int) -> list[tuple[list[int], int]]:
    """As range_cuts, but between points, by cell and id: a cell with a third of all points is cut into as many ranges as it fills."""
    n = celled.count()
    if parts < 2 or n == 0:
        return []
    share = min(1.0, SAMPLE / n)
    rows = sorted((list(r.cell), r.id) for r in (celled if share == 1.0 else celled.sample(share, seed=7)).select("cell", "id").collect())
    picks = [rows[len(rows) * k // parts] for k in range(1, parts)] if rows else []
    return [c for i, c in enumerate(picks) if i == 0 or c != picks[i - 1]]


def range_of_point(cuts: list[tuple[list[int], int]]) -> Column:
    if not cuts:
        return F.lit(0)
    told = F.from_json(F.lit(json.dumps([{"cell": c, "id": i} for c, i in cuts])), "array<struct<cell:array<bigint>,id:bigint>>")
    return F.size(F.filter(told, lambda c: c <= F.struct("cell", "id")))


def sort_by_cell(points: DataFrame, eps: float, partitions: int, cuts: list | None = None) -> DataFrame:
    """Celled points dealt by frozen range cuts, sorted by cell and id inside each range: one exchange, spilling sorts."""
    celled = with_cells(points, eps)
    cuts = point_cuts(celled, partitions) if cuts is None else cuts
    return celled.withColumn("range_no", range_of_point(cuts)).repartition(len(cuts) + 1, "range_no").sortWithinPartitions("range_no", "cell", "id")


def assign_units(points: DataFrame, eps: float, unit_rows: int, partitions: int = 8, cuts: list | None = None) -> DataFrame:
    """Sorted points with `rank` in the whole file and `unit_no`.

    Ranks are a row number inside each range plus the sizes of the ranges before it; only those sizes, one number a range, come to the
    driver. The result is written, so that every later job sees the same units.
    """
    ordered = sort_by_cell(points, eps, partitions, cuts)
    inside = ordered.withColumn("_n", F.row_number().over(Window.partitionBy("range_no").orderBy("cell", "id")))
    inside = settle(inside, "sorted")
    before, at = {}, 0
    for r in sorted(inside.groupBy("range_no").count().collect()):
        before[r.range_no], at = at, at + r["count"]
    bases = points.sparkSession.createDataFrame(sorted(before.items()) or [(0, 0)], "range_no int, _base bigint")
    ranked = inside.join(F.broadcast(bases), "range_no").withColumn("rank", F.col("_base") + F.col("_n") - 1)
    return ranked.withColumn("unit_no", F.expr(f"rank div {unit_rows}")).drop("_n", "_base", "range_no")


def unit_catalog(units: DataFrame) -> DataFrame:
    """(unit_no, n, first, last, spread, kinds, lo, hi): first and last cell of each unit, its dimensions' kinds, its box of cells."""
    d = dims_of(units)
    agg = units.groupBy("unit_no").agg(
        F.count("*").alias("n"), F.min("cell").alias("first"), F.max("cell").alias("last"),
        F.array(*[F.min(f"c{i}") for i in range(d)]).alias("lo"), F.array(*[F.max(f"c{i}") for i in range(d)]).alias("hi"),
    )
    return agg.select("unit_no", "n", "first", "last", classify_dimensions(F.col("first"), F.col("last")).alias("k"), "lo", "hi").select("unit_no", "n", "first", "last", "k.spread", "k.kinds", "lo", "hi")


def unit_pairs(catalog: DataFrame, exclusion: str = "none", other: DataFrame | None = None) -> DataFrame:
    """(u, v) of units that may hold partners: on and above the diagonal for one catalog, reach tested both ways for two.

    Partners of u start at most one cell above u's last in dimension 0, so the pairs are an equi join on that
    dimension with the exact array comparison behind it; no unit is compared with all others. exclusion:
    "none", "fixed", "fixed+spread" or "box" add tests on the units as runs. Units whose boxes of cells are near meet in
    each of the first KEY_DIMS dimensions, so for "box" the join is on the cells of all of those.
    """
    if exclusion == "box":
        return _near_boxes(catalog, other)
    c = lambda f, s: f.select(*[F.col(x).alias(f"{s}_{x}") for x in f.columns])
    a, b = c(catalog, "a"), c(catalog if other is None else other, "b")
    low = F.get("a_first", F.lit(0)) - (0 if other is None else 1)
    left = a.withColumn("key", F.explode(F.sequence(low, F.get("a_last", F.lit(0)) + 1)))
    if other is None:
        pairs = left.join(b.withColumn("key", F.get("b_first", F.lit(0))), "key").where((F.col("a_unit_no") <= F.col("b_unit_no")) & (F.col("b_first") <= shifted(F.col("a_last"), 1)))
    else:
        right = b.withColumn("key", F.explode(F.sequence(F.get("b_first", F.lit(0)), F.get("b_last", F.lit(0)))))
        pairs = left.join(right, "key").where((F.col("b_first") <= shifted(F.col("a_last"), 1)) & (F.col("a_first") <= shifted(F.col("b_last"), 1))).dropDuplicates(["a_unit_no", "b_unit_no"])
    if exclusion == "fixed":
        pairs = pairs.where(~runs_excluded(F.col("a_first"), F.col("a_spread"), F.col("b_first"), F.col("b_spread")))
    elif exclusion == "fixed+spread":
        pairs = pairs.where(~ranges_excluded(F.col("a_first"), F.col("a_last"), F.col("a_spread"), F.col("b_first"), F.col("b_last"), F.col("b_spread")))
    elif exclusion != "none":
        raise ValueError(exclusion)
    return pairs.select(F.col("a_unit_no").alias("u"), F.col("b_unit_no").alias("v"))


def _near_boxes(catalog: DataFrame, other: DataFrame | None) -> DataFrame:
    """(u, v) in reach whose boxes of cells are at most one cell apart in every dimension: each pair once, under the least cell that both take in."""
    c = lambda f, s: f.select(*[F.col(x).alias(f"{s}_{x}") for x in f.columns])
    a, b = c(catalog, "a"), c(catalog if other is None else other, "b")
    k = min(KEY_DIMS, len(catalog.select("lo").first().lo)) if not catalog.isEmpty() else 1
    at = lambda name, i: F.get(name, F.lit(i))
    for i in range(k):
        a = a.withColumn(f"k{i}", F.explode(F.sequence(at("a_lo", i) - 1, at("a_hi", i) + 1)))
        b = b.withColumn(f"k{i}", F.explode(F.sequence(at("b_lo", i), at("b_hi", i))))
    met = a.join(b, [f"k{i}" for i in range(k)])
    for i in range(k):
        met = met.where(F.col(f"k{i}") == F.greatest(at("a_lo", i) - 1, at("b_lo", i)))
    met = met.where(F.col("b_first") <= shifted(F.col("a_last"), 1))
    met = met.where(F.col("a_unit_no") <= F.col("b_unit_no")) if other is None else met.where(F.col("a_first") <= shifted(F.col("b_last"), 1))
    apart = lambda x, y: F.exists(F.zip_with(x, y, lambda p, q: p - q), lambda g: g >= 2)
    met = met.where(~apart(F.col("a_lo"), F.col("b_hi")) & ~apart(F.col("b_lo"), F.col("a_hi")))
    return met.select(F.col("a_unit_no").alias("u"), F.col("b_unit_no").alias("v"))
