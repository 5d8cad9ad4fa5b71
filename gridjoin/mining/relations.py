"""What stands near what: features close to clusters, and categories that occur together."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridjoin.plans.join import similarity_join, similarity_self_join


def proximity_features(points: DataFrame, clusters: DataFrame, features: DataFrame, eps: float, top: int, **options) -> DataFrame:
    """(cluster_id, feature_id, dist, rank): the `top` features nearest to each cluster (id, cluster_id) among those within eps of one of its points, ties by id."""
    pairs = similarity_join(points, features, eps, **options)
    own = clusters.where("cluster_id is not null").select(F.col("id").alias("id_a"), "cluster_id")
    near = pairs.join(own, "id_a").groupBy("cluster_id", F.col("id_b").alias("feature_id")).agg(F.min("dist").alias("dist"))
    ranked = near.withColumn("rank", F.row_number().over(Window.partitionBy("cluster_id").orderBy("dist", "feature_id")))
    return ranked.where(F.col("rank") <= top)


def common_features(proximity: DataFrame) -> DataFrame:
    """(feature_id, n_clusters): in how many clusters' lists a feature stands."""
    return proximity.groupBy("feature_id").agg(F.count("*").alias("n_clusters"))


def colocation_rules(points: DataFrame, categories: DataFrame, eps: float, min_support: int, min_confidence: float, **options) -> DataFrame:
    """(cat_a, cat_b, support, confidence): support counts the points of a with a partner of category b within eps, confidence is its share of a's points. categories: (id, category)."""
    pairs = similarity_self_join(points, eps, ordered=False, **options).select("id_a", "id_b")
    a = categories.select(F.col("id").alias("id_a"), F.col("category").alias("cat_a"))
    b = categories.select(F.col("id").alias("id_b"), F.col("category").alias("cat_b"))
    met = pairs.join(a, "id_a").join(b, "id_b").select("id_a", "cat_a", "cat_b").distinct().groupBy("cat_a", "cat_b").agg(F.count("*").alias("support"))
    sizes = a.groupBy("cat_a").agg(F.count("*").alias("size"))
    rules = met.join(sizes, "cat_a").select("cat_a", "cat_b", "support", (F.col("support") / F.col("size")).alias("confidence"))
    return rules.where((F.col("support") >= min_support) & (F.col("confidence") >= min_confidence))
