"""Similarity joins: one entry point for two sets, one for a set with itself."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.operators.blocks import all_pairs
from gridjoin.operators.candidates import BUCKET_ROWS, PAGE_ROWS, STRATEGIES, bucketed, packed
from gridjoin.operators.distance import METRICS, distance, within
from gridjoin.operators.ordered_units import ordered_units
from gridjoin.operators.pages import by_cells, by_leaves, paged_pairs
from gridjoin.operators.points import dims_of, take_dims, weighted
from gridjoin.plans.planner import choose_strategy, dimension_order, prefix_length, profile

#: Bytes of points up to which the probing side is dealt out anew before a join; larger sets come in enough parts.
SPREAD_BYTES = 8 << 20
#: Pairs up to which a plain loop over a broadcast is quicker than chunks, and rows of candidates than pages.
LOOP_PAIRS = 4_000_000
#: Dimensions from which on cells have too many neighbours to copy points to them, so that pages meet in their place.
PAGE_DIMS = 8
HOW = ("inner", "left_semi", "left_anti", "left_outer", "full_outer")


def _paged(left: DataFrame, right: DataFrame | None, eps: float, strategy: str, options: dict) -> DataFrame:
    """What a strategy cuts a large set into, compared a page against many others at a time."""
    rows = options.get("page_rows", PAGE_ROWS)
    if strategy == "mbr_tree":
        return paged_pairs(left, right, eps, lambda f: by_leaves(f, lambda x: packed(x, rows)), ("top", "tile", "page"))
    if strategy == "bucket_index":
        return paged_pairs(left, right, eps, lambda f: by_leaves(f, lambda x: bucketed(x, rows, options.get("bucket_rows", BUCKET_ROWS)), "bucket"), ("top", "tile", "page", "bucket"))
    if strategy == "cell_probe":
        return paged_pairs(left, right, eps, lambda f: by_cells(f, eps, options["prefix"]))
    return paged_pairs(left, right, eps)


def _pairs(left: DataFrame, right: DataFrame | None, eps: float, strategy: str, metric: str, dim_order: str, weights, on, options: dict) -> DataFrame:
    if metric not in METRICS:
        raise ValueError(metric)
    if not eps > 0:
        raise ValueError("eps must be positive; join equal points by equality")
    if weights:
        left, right = weighted(left, weights), None if right is None else weighted(right, weights)
    plain = metric == "l2" and not on and not options.get("pivot")
    if strategy == "auto" or dim_order != "given" or strategy == "cell_probe" and options.get("prefix", "auto") == "auto":
        p = profile(left, eps)
        q = None if right is None else profile(right, eps)
        if dim_order != "given":
            order = dimension_order(p, dim_order)
            left, right = take_dims(left, order), None if right is None else take_dims(right, order)
        if strategy == "auto":
            strategy = choose_strategy(p, q, eps)
            if plain and p.n * (q.n if q else p.n) > LOOP_PAIRS:
                if strategy == "nested_loop":
                    return all_pairs(left, right, eps)
                if p.dims >= PAGE_DIMS:
                    return _paged(left, right, eps, "pages", options)
        options = {**options, "prefix": options.get("prefix") if isinstance(options.get("prefix"), int) else prefix_length(p)}
        if p.bytes <= SPREAD_BYTES and strategy != "ordered_units":  # it will be joined with a broadcast: let all cores take part, however few files it comes from
            cores = left.sparkSession.sparkContext.defaultParallelism
            left = left.repartition(2 * cores, "id")
    if strategy == "ordered_units":
        if on:
            raise ValueError("equality columns need another strategy")
        return ordered_units(left, right, eps, metric=metric, **options)
    d = dims_of(left)
    if plain and (strategy in ("mbr_tree", "bucket_index", "nested_loop") or strategy == "cell_probe" and d >= PAGE_DIMS and options.get("residual") is None and not options.get("slack")):
        if left.count() * (left if right is None else right).count() > LOOP_PAIRS:
            if strategy == "nested_loop":
                return all_pairs(left, right, eps)
            return _paged(left, right, eps, strategy, {"prefix": 2, **options})
    if options.get("pivot"):  # the distance to the origin is a column of each point, not worked out again for each pair
        norm = F.sqrt(sum((F.col(f"x{i}") * F.col(f"x{i}") for i in range(1, d)), F.col("x0") * F.col("x0")))
        left, right = left.withColumn("norm", norm), None if right is None else right.withColumn("norm", norm)
    met = STRATEGIES[strategy](left, right, eps, on=tuple(on), metric=metric, **options)
    if options.get("pivot"):
        met = met.where(F.abs(F.col("a_norm") - F.col("b_norm")) <= eps * (1 + 1e-12))
    met = met.where(within(d, eps, metric))
    a, b = F.col("a_id"), F.col("b_id")
    if right is None:
        a, b = F.least("a_id", "b_id"), F.greatest("a_id", "b_id")
    return met.select(a.alias("id_a"), b.alias("id_b"), distance(d, metric).alias("dist"))


def similarity_self_join(points: DataFrame, eps: float, *, strategy: str = "auto", metric: str = "l2", ordered: bool = True, include_self: bool = False, dim_order: str = "given", weights: list[float] | None = None, on: tuple[str, ...] = (), **options) -> DataFrame:
    """(id_a, id_b, dist) of all pairs of points within eps, id_a < id_b; with ordered=False both directions.

    Strategies: auto, ordered_units, cell_probe, interval, stripes, level_files, mbr_tree, bucket_index, nested_loop. Only the sort
    order of candidates and the work differ, never the result. Nothing runs before the result is used, but for
    statistics, range cuts, and the sorted file of ordered_units.
    """
    out = _pairs(points, None, eps, strategy, metric, dim_order, weights, on, options)
    if not ordered:
        out = out.unionAll(out.select(F.col("id_b").alias("id_a"), F.col("id_a").alias("id_b"), "dist"))
    if include_self:
        out = out.unionAll(points.select(F.col("id").alias("id_a"), F.col("id").alias("id_b"), F.lit(0.0).alias("dist")))
    return out


def similarity_join(left: DataFrame, right: DataFrame, eps: float, *, strategy: str = "auto", metric: str = "l2", how: str = "inner", dim_order: str = "given", weights: list[float] | None = None, on: tuple[str, ...] = (), **options) -> DataFrame:
    """Pairs (id_a of left, id_b of right, dist) within eps. left_semi and left_anti give (id_a) with and without a partner, the
    outer joins also the ids without one."""
    if how not in HOW:
        raise ValueError(how)
    pairs = _pairs(left, right, eps, strategy, metric, dim_order, weights, on, options)
    ids = left.select(F.col("id").alias("id_a"))
    if how == "inner":
        return pairs
    if how in ("left_semi", "left_anti"):
        return ids.join(pairs.select("id_a"), "id_a", how)
    out = ids.join(pairs, "id_a", "left")
    if how == "full_outer":
        lone = right.select(F.col("id").alias("id_b")).join(pairs.select("id_b"), "id_b", "left_anti")
        out = out.unionByName(lone.select(F.lit(None).cast("bigint").alias("id_a"), "id_b", F.lit(None).cast("double").alias("dist")))
    return out


def explain_strategy(points: DataFrame, eps: float) -> dict:
    """What auto would choose, and the figures behind it."""
    from gridjoin.plans.planner import estimate_cost

    p = profile(points, eps)
    return {"strategy": choose_strategy(p, None, eps), "prefix": prefix_length(p), "expected_pairs": p.sampled_pairs, "n": p.n, "cells": p.cells, "costs": {s: estimate_cost(p, eps, s) for s in ("nested_loop", "interval", "stripes", "cell_probe", "ordered_units")}}
