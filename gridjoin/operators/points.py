"""Point sets: one long id and unrolled double coordinates x0, x1, ..., which stay inside generated code."""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def dims_of(points: DataFrame) -> int:
    return sum(bool(re.fullmatch(r"x\d+", c)) for c in points.columns)


def coordinate(column: Column, kind: T.DataType) -> Column:
    """A coordinate as a double; times count in seconds since the epoch."""
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return F.unix_micros(column.cast("timestamp")) / F.lit(1e6)
    if isinstance(kind, T.DateType):
        return F.unix_date(column) * F.lit(86400.0)
    return column.cast("double")


def as_points(df: DataFrame, id_col: str = "id", v: str | None = None, coords: list[str] | None = None, dims: int | None = None, on_invalid: str = "drop", keep: tuple[str, ...] = ()) -> DataFrame:
    """(id, x0..): from an array column v, or from numeric, decimal, time or date columns coords.

    dims is taken from the first row if not given. Rows with a null, NaN or infinite coordinate, a wrong length or a
    null id take no part ("drop"), or end the job ("fail").
    """
    if coords is None:
        if dims is None:
            row = df.where(F.col(v).isNotNull()).select(F.size(v)).first()
            dims = row[0] if row else 1
        xs = [F.get(v, F.lit(i)).cast("double") for i in range(dims)]
        fits = F.size(v) == dims
    else:
        xs = [coordinate(F.col(c), df.schema[c].dataType) for c in coords]
        fits = F.lit(True)
    out = df.select(F.col(id_col).cast("bigint").alias("id"), *[x.alias(f"x{i}") for i, x in enumerate(xs)], *keep, fits.alias("_fits"))
    valid = F.coalesce(F.col("_fits") & F.col("id").isNotNull(), F.lit(False))
    for i in range(len(xs)):
        valid = valid & F.coalesce(F.abs(f"x{i}") < F.lit(float("inf")), F.lit(False))
    if on_invalid == "fail":
        return out.where(F.when(valid, True).otherwise(F.raise_error(F.lit("a point has an invalid coordinate")).cast("boolean"))).drop("_fits")
    return out.where(valid).drop("_fits")


def take_dims(points: DataFrame, order: list[int]) -> DataFrame:
    """The given dimensions in the given order, as x0, x1, ...."""
    rest = [c for c in points.columns if c != "id" and not re.fullmatch(r"x\d+", c)]
    return points.select("id", *[F.col(f"x{k}").alias(f"x{i}") for i, k in enumerate(order)], *rest)


def weighted(points: DataFrame, weights: list[float]) -> DataFrame:
    """Coordinates times the roots of the weights, so that a plain distance is the weighted one and the grid stays sound."""
    return points.select("id", *[(F.col(f"x{i}") * F.lit(float(w) ** 0.5)).alias(f"x{i}") for i, w in enumerate(weights)])


def min_max_scale(points: DataFrame) -> DataFrame:
    """Each dimension on [0, 1]; one small aggregate is collected."""
    d = dims_of(points)
    r = points.agg(*[f(f"x{i}").alias(f"{n}{i}") for i in range(d) for n, f in (("a", F.min), ("b", F.max))]).first()
    return points.select("id", *[((F.col(f"x{i}") - F.lit(r[f"a{i}"] or 0.0)) / F.lit((r[f"b{i}"] or 0.0) - (r[f"a{i}"] or 0.0) or 1.0)).alias(f"x{i}") for i in range(d)])


def z_score(points: DataFrame) -> DataFrame:
    d = dims_of(points)
    r = points.agg(*[f(f"x{i}").alias(f"{n}{i}") for i in range(d) for n, f in (("m", F.avg), ("s", F.stddev_pop))]).first()
    return points.select("id", *[((F.col(f"x{i}") - F.lit(r[f"m{i}"] or 0.0)) / F.lit(r[f"s{i}"] or 1.0)).alias(f"x{i}") for i in range(d)])


def unit_norm(points: DataFrame) -> DataFrame:
    d = dims_of(points)
    norm = F.sqrt(sum((F.col(f"x{i}") * F.col(f"x{i}") for i in range(1, d)), F.col("x0") * F.col("x0")))
    return points.select("id", *[(F.col(f"x{i}") / norm).alias(f"x{i}") for i in range(d)])


def sided(points: DataFrame, side: str) -> DataFrame:
    return points.select(*[F.col(c).alias(f"{side}_{c}") for c in points.columns])
