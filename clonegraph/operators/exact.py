"""Exact search: nearest neighbours by comparison with all, and clones by strong hash."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def best(scored: DataFrame, query: str, item: str, score: str, k: int) -> DataFrame:
    """The k highest of each query with rank ``rnk``; ties to the smaller item. Spark limits groups before the shuffle."""
    rank = F.row_number().over(Window.partitionBy(query).orderBy(F.desc(score), item))
    return scored.withColumn("rnk", rank.cast("long")).where(F.col("rnk") <= k).select(query, item, score, "rnk")


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y), F.lit(0.0), lambda acc, x: acc + x)


def knn(queries: DataFrame, points: DataFrame, k: int) -> DataFrame:
    """(a, b, cos, rnk) for a stated query set against all points; the yardstick, quadratic by nature."""
    q = queries.select(F.col("vec_id").alias("a"), F.col("embedding").alias("x"), F.sqrt(dot(F.col("embedding"), F.col("embedding"))).alias("nx"))
    p = points.select(F.col("vec_id").alias("b"), F.col("embedding").alias("y"), F.sqrt(dot(F.col("embedding"), F.col("embedding"))).alias("ny"))
    cos = F.round(dot(F.col("x"), F.col("y")) / (F.col("nx") * F.col("ny")), 6)
    return best(p.join(q, F.col("a") != F.col("b")).select("a", "b", cos.alias("cos")), "a", "b", "cos", k)


def sparse_knn(queries: DataFrame, points: DataFrame, k: int) -> DataFrame:
    """The same for sparse bags (block_id, feature, w): only points that share a feature are met."""
    n2 = lambda f, c: f.groupBy(F.col("block_id").alias(c)).agg(F.sum(F.col("w") * F.col("w")).alias(f"n{c}"))
    q = queries.select(F.col("block_id").alias("a"), "feature", F.col("w").alias("x"))
    p = points.select(F.col("block_id").alias("b"), "feature", F.col("w").alias("y"))
    dots = q.join(p, "feature").groupBy("a", "b").agg(F.sum(F.col("x") * F.col("y")).alias("dot"))
    cos = dots.join(n2(queries, "a"), "a").join(n2(points, "b"), "b").select("a", "b", F.round(F.col("dot") / F.sqrt(F.col("na").cast("double") * F.col("nb")), 6).alias("cos"))
    return best(cos, "a", "b", "cos", k)


def hash_clones(blocks: DataFrame) -> DataFrame:
    """Groups of blocks with one normal form: (h, n_blocks, n_functions)."""
    return blocks.where("norm <> ''").groupBy(F.md5("norm").alias("h")).agg(F.count("*").alias("n_blocks"), F.countDistinct("fn_id").alias("n_functions")).where("n_blocks > 1")
