"""Range queries, nearest neighbours, and the choice of eps from distances to the k-th neighbour."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridjoin.operators.distance import distance, within
from gridjoin.operators.points import dims_of, sided
from gridjoin.plans.join import similarity_join, similarity_self_join
from gridjoin.runtime import settle


def range_query(points: DataFrame, queries: DataFrame, eps: float, method: str = "probe") -> DataFrame:
    """(query_id, id, dist) of the points within eps of each query point: each query probes the cells around it ("probe"), or all points are
    scanned for the query set ("scan", the baseline, for few queries)."""
    if method == "probe":
        found = similarity_join(queries, points, eps, strategy="cell_probe")
        return found.select(F.col("id_a").alias("query_id"), F.col("id_b").alias("id"), "dist")
    if method != "scan":
        raise ValueError(method)
    d = dims_of(points)
    met = sided(queries, "a").join(sided(points, "b"), within(d, eps))
    return met.select(F.col("a_id").alias("query_id"), F.col("b_id").alias("id"), distance(d).alias("dist"))


def knn(points: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """(query_id, id, rank, dist) of the k nearest points of each query, itself excluded, ties by id. Each query keeps k rows before anything is exchanged whole."""
    d = dims_of(points)
    met = sided(queries, "a").join(sided(points, "b"), F.col("a_id") != F.col("b_id"))
    near = met.select(F.col("a_id").alias("query_id"), F.col("b_id").alias("id"), distance(d).alias("dist"))
    best = near.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("dist", "id")))
    return best.where(F.col("rank") <= k).select("query_id", "id", "rank", "dist")


def k_distance_profile(points: DataFrame, k: int, eps0: float, rounds: int = 40, **options) -> DataFrame:
    """(id, k_dist) of every point: eps0 is doubled for those that have fewer than k partners within it, until all have; null where the set has no k others. Raises if the rounds do not suffice."""
    done, rest, eps = None, points, eps0
    n = points.count()
    if n <= k:
        return points.select("id", F.lit(None).cast("double").alias("k_dist"))
    for _ in range(rounds):
        pairs = similarity_self_join(points, eps, ordered=False, **options) if done is None else similarity_join(rest, points, eps, **options).where("id_a <> id_b")
        ranked = pairs.withColumn("r", F.row_number().over(Window.partitionBy("id_a").orderBy("dist", "id_b")))
        part = settle(ranked.where(F.col("r") == k).select(F.col("id_a").alias("id"), F.col("dist").alias("k_dist")), "kdist")
        done = part if done is None else done.unionAll(part)
        rest = settle(rest.join(part, "id", "left_anti"), "rest")
        if rest.isEmpty():
            return done
        eps *= 2
    raise RuntimeError(f"some points have no {k} partners after {rounds} doublings of eps0")


def suggest_eps(points: DataFrame, k: int, eps0: float, at: float | str = 0.9) -> float:
    """A quantile of the distances to the k-th neighbour, or their knee: the one furthest from the chord of the sorted curve (of up to 1000 quantiles)."""
    profile = k_distance_profile(points, k, eps0)
    if at != "knee":
        return profile.approxQuantile("k_dist", [float(at)], 0.001)[0]
    q = [i / 999 for i in range(1000)]
    y = profile.approxQuantile("k_dist", q, 0.0005)
    low, high = y[0], y[-1]
    gaps = [low + (high - low) * x - v for x, v in zip(q, y)]
    return y[max(range(1000), key=lambda i: gaps[i])]


def closest_pairs(points: DataFrame, k: int, eps: float, **options) -> DataFrame:
    """The k closest pairs among those within eps, ties by ids: a top-k without a full sort."""
    return similarity_self_join(points, eps, **options).orderBy("dist", "id_a", "id_b").limit(k)


def nearest_neighbour_chain(points: DataFrame, eps: float, **options) -> DataFrame:
    """(id, nn_id, dist, cluster_id): each point with its nearest partner within eps (tie: least id), clusters being the components of these links."""
    from gridjoin.mining.components import connect

    pairs = similarity_self_join(points, eps, ordered=False, **options)
    nearest = settle(pairs.groupBy(F.col("id_a").alias("id")).agg(F.min(F.struct("dist", F.col("id_b").alias("nn"))).alias("m")).select("id", F.col("m.nn").alias("nn_id"), F.col("m.dist").alias("dist")), "nearest")
    groups = connect(nearest.select(F.col("id").alias("id_a"), F.col("nn_id").alias("id_b")))
    return points.select("id").join(nearest, "id", "left").join(groups, "id", "left").select("id", "nn_id", "dist", F.coalesce("component", "id").alias("cluster_id"))
