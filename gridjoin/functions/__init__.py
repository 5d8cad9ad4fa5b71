"""The join's predicates in SQL text, and as vectorised Python functions."""

from __future__ import annotations

from itertools import product

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, DoubleType, LongType, StructField, StructType

SQL_FUNCTIONS = {
    "cell_of": ("v ARRAY<DOUBLE>, eps DOUBLE", "ARRAY<BIGINT>", "transform(v, x -> floor(x / eps))"),
    "cell_less": ("a ARRAY<BIGINT>, b ARRAY<BIGINT>", "BOOLEAN", "a < b"),
    "in_reach": ("a ARRAY<BIGINT>, b ARRAY<BIGINT>", "BOOLEAN", "b >= transform(a, c -> c - 1) AND b <= transform(a, c -> c + 1)"),
    "l2_distance": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>", "DOUBLE", "sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, t) -> s + t))"),
    "l2_within": ("a ARRAY<DOUBLE>, b ARRAY<DOUBLE>, eps DOUBLE", "BOOLEAN", "aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0D, (s, t) -> s + t) <= eps * eps"),
}


def register(spark: SparkSession) -> None:
    """Temporary SQL functions, inlined by the analyser, and the table function explode_neighbour_cells(cell, k)."""
    for name, (arguments, kind, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {kind} RETURN {body}")
    spark.udtf.register("explode_neighbour_cells", neighbour_cells)


@udtf(returnType=StructType([StructField("cell", ArrayType(LongType()))]))
class neighbour_cells:  # noqa: N801
    """The 3 ** k neighbours of a cell in its first k dimensions, cut to them."""

    def eval(self, cell: list, k: int):
        for step in product((-1, 0, 1), repeat=k):
            yield ([c + s for c, s in zip(cell, step)],)


@pandas_udf(DoubleType())
def l2(a: pd.Series, b: pd.Series) -> pd.Series:
    """Distances of two columns of vectors, in Arrow batches; for plans that hold arrays and cannot unroll them."""
    if not len(a):
        return pd.Series([], dtype=float)
    gap = np.stack(a.to_numpy()) - np.stack(b.to_numpy())
    return pd.Series(np.sqrt((gap * gap).sum(axis=1)))


def explain_rewrite(df: DataFrame) -> str | None:
    """Advice for a plan in which a distance predicate became a nested loop."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    if "BroadcastNestedLoopJoin" in plan or "CartesianProduct" in plan:
        return "a distance predicate runs as a nested loop; gridjoin.plans.join.similarity_join gives the same rows by an equi join on cells"
    return None
