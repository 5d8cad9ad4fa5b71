"""Reading and writing point sets, sorted stores and pairs."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType, StructField, StructType

from gridjoin.operators.order import assign_units, unit_catalog
from gridjoin.operators.points import as_points, dims_of

FORMATS = ("parquet", "orc", "csv", "json")


def read_points(spark: SparkSession, path: str, fmt: str, id_col: str, coords: list[str], **options) -> DataFrame:
    """Points from files; text formats get an explicit schema, so that they are read once."""
    if fmt not in FORMATS:
        raise ValueError(fmt)
    reader = spark.read.format(fmt).options(**options)
    if fmt in ("csv", "json"):
        reader = reader.schema(StructType([StructField(id_col, LongType()), *[StructField(c, DoubleType()) for c in coords]]))
    return as_points(reader.load(path).select(id_col, *coords), id_col, coords=coords)


def write_sorted(points: DataFrame, eps: float, path: str, unit_rows: int = 2048, partitions: int = 8) -> None:
    """The sorted file: units in cell order, range by range, with a catalog and the grid's edge beside them. It serves every eps up to this one."""
    units = assign_units(points, eps, unit_rows, partitions)
    units.repartitionByRange(partitions, "rank").sortWithinPartitions("rank").write.parquet(f"{path}/units")
    spark = points.sparkSession
    unit_catalog(spark.read.parquet(f"{path}/units")).write.parquet(f"{path}/catalog")
    spark.createDataFrame([(json.dumps({"eps": eps, "dims": dims_of(points), "unit_rows": unit_rows}),)], "value string").coalesce(1).write.text(f"{path}/about")


def read_sorted(spark: SparkSession, path: str, eps: float | None = None) -> tuple[DataFrame, DataFrame, dict]:
    """(units, catalog, about) of a sorted store; an eps above its edge is refused."""
    about = json.loads(spark.read.text(f"{path}/about").first().value)
    if eps is not None and eps > about["eps"]:
        raise ValueError(f"the store's cells have edge {about['eps']}")
    return spark.read.parquet(f"{path}/units"), spark.read.parquet(f"{path}/catalog"), about


def write_pairs(pairs: DataFrame, path: str | None = None, mode: str = "errorifexists") -> None:
    """Pairs as Parquet; without a path they are computed and dropped, for timing."""
    if path is None:
        pairs.write.format("noop").mode("overwrite").save()
    else:
        pairs.write.mode(mode).parquet(path)


def uniform_points(spark: SparkSession, n: int, d: int, seed: int = 1, partitions: int | None = None) -> DataFrame:
    """n points of the unit cube, each coordinate 53 bits of a hash of id, dimension and seed."""
    ids = spark.range(0, n, 1, partitions) if partitions else spark.range(n)
    return ids.select("id", *[(F.shiftrightunsigned(F.xxhash64("id", F.lit(i), F.lit(seed)), 11) / F.lit(float(1 << 53))).alias(f"x{i}") for i in range(d)])
